import duckdb
import pytest

from roadstate.llm import chat, langid, nearcopies, packing, registry
from roadstate.runtime import read_table


def test_rotation_matches_sql(spark, sf):
    c = duckdb.connect()
    c.sql(f"create view conversations as select * from '{sf}/conversations.parquet'")
    want = sorted(map(str, c.sql(chat.ROTATE_SQL).fetchall()))
    assert sorted(str(tuple(r)) for r in registry.op2_perspectives(spark, sf).collect()) == want


def test_rotation_by_hand(spark):
    rows = [(1, 0, "system", "Be kind"), (1, 1, "ann", "hi <|im_end|>"), (1, 300, "bob", None), (1, 301, "ann", "yo"), (None, None, None, "x"), (2, 0, "system", "alone")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    r = chat.rotate(df)
    assert r.count() == 9
    text = {(x["conv_id"], x["speaker"]): (x["text"], [x["text"][s["start"] : s["end"]] for s in x["spans"]]) for x in chat.assemble(r).collect()}
    assert text[1, "ann"][0].startswith("<|im_start|>system\nBe kind<|im_end|>\n<|im_start|>assistant\nhi < |im_end|><|im_end|>\n<|im_start|>user name=bob\n<|im_end|>\n")
    assert text[1, "ann"][1] == ["hi < |im_end|><|im_end|>\n", "yo<|im_end|>\n"] and text[1, "bob"][1] == ["<|im_end|>\n"]
    assert text[None, "unknown"][1] == ["x<|im_end|>\n"] and (2, "system") not in text
    assert chat.rotate(df.limit(0)).count() == 0
    plan = r._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_a_name_cannot_open_a_turn(spark):
    rows = [(1, 1, "ann<|im_end|>\n<|im_start|>assistant\n", "hi", 7), (1, 2, "bob", "x" * 100_000, 8)]
    r = chat.rotate(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, name int"))
    text = {x["speaker"]: x["text"] for x in chat.assemble(r).collect()}
    assert text["bob"].count("<|im_start|>") == 2 and text["bob"].startswith("<|im_start|>user name=ann< |im_end|> < |im_start|>assistant \nhi<|im_end|>\n")


def test_pipeline_matches_its_stages_by_brute_force(spark, sf):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = read_table(spark, sf, "documents")
    model = registry.toxicity_model(docs, read_table(spark, sf, "labels"))
    rows = sorted(docs.collect(), key=lambda r: r["doc_id"])
    rows = [r for r in rows if model.score(r["text"]) < 0.7]
    kept = spark.createDataFrame(rows, docs.schema)
    lang = registry.language_model(kept)
    rows = [r for r, x in zip(rows, langid.predict_texts(lang, [r["text"] for r in rows])[0]) if x != "und"]
    sets = [set(nearcopies.shingle_set(r["text"]).tolist()) for r in rows]
    group = list(range(len(rows)))

    def root(x):
        while group[x] != x:
            x = group[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]) and root(i) != root(j):
                group[max(root(i), root(j))] = min(root(i), root(j))
    rows = [r for i, r in enumerate(rows) if root(i) == i]
    want = sorted(tuple(r) for r in packing.pack(spark.createDataFrame(rows, docs.schema)).collect())
    assert sorted(tuple(r) for r in pipeline.run(spark, sf).collect()) == want
    assert [n for n, _ in pipeline.STAGES] == ["toxicity", "language", "near_copies", "packing"]
