import random

import numpy as np
import pytest

from roadstate.llm import nearcopies


def groups_by_hand(texts):
    sets = [set(nearcopies.shingle_set(t).tolist()) for t in texts]
    top = list(range(len(texts)))

    def root(x):
        while top[x] != x:
            x = top[x]
        return x

    for i in range(len(sets)):
        for j in range(i):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]) and root(i) != root(j):
                top[max(root(i), root(j))] = min(root(i), root(j))
    return [root(i) for i in range(len(texts))]


@pytest.mark.parametrize("few", [0, 1000])
def test_edited_copies_match_brute_force(spark, monkeypatch, few):
    monkeypatch.setattr(nearcopies, "FEW", few)
    r = random.Random(3)
    words = [f"w{i}" for i in range(400)]
    texts = [None, "", "Only one", "only  one", "a b c d e", "a b c d f"]
    for _ in range(25):
        base = r.choices(words, k=r.randrange(5, 200))
        for _ in range(r.randrange(1, 5)):
            copy = list(base)
            for _ in range(r.randrange(4)):
                copy[r.randrange(len(copy))] = r.choice(words)
            texts.append(" ".join(["this line stands in every text of the table", *copy][r.randrange(2) :]))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    top = groups_by_hand(texts)
    assert len(set(top)) < len(texts) - 10
    assert sorted(x["doc_id"] for x in nearcopies.keep_first(df).collect()) == sorted(set(top))


def test_one_edited_word_is_a_near_copy_in_the_pipeline(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    words = [f"w{i}" for i in range(100)]
    rows = [(1, " ".join(words)), (2, " ".join([*words[:50], "x", *words[51:]])), (3, " ".join(reversed(words)))]
    kept = pipeline.without_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
    assert sorted(x["doc_id"] for x in kept.collect()) == [1, 3]


def test_bitmaps_rule_out_nothing_that_reaches(spark):
    r = np.random.default_rng(1)
    rows, want = [], []
    for n in [1, 2, 3, 9, 10, 31, 33, 100, 127, 129, 500, 2000]:
        for _ in range(6):
            a = np.unique(r.integers(-(1 << 62), 1 << 62, n))
            kept = a[: len(a) - r.integers(0, len(a) // 6 + 1)]
            b = np.unique(np.concatenate((kept, r.integers(-(1 << 62), 1 << 62, r.integers(0, len(a) // 8 + 1)))))
            rows.append((nearcopies.parities(a).tolist(), nearcopies.parities(b).tolist(), len(a), len(b)))
            want.append(5 * len(set(a) & set(b)) >= 4 * len(set(a) | set(b)))
        rows.append((nearcopies.parities(a).tolist(), nearcopies.parities(r.integers(-(1 << 62), 1 << 62, n)).tolist(), len(a), n))
        want.append(False)
    df = spark.createDataFrame([(i, *x) for i, x in enumerate(rows)], "i int, x array<long>, y array<long>, na long, nb long")
    got = {x["i"]: x["ok"] for x in df.withColumn("ok", nearcopies.may_reach("x", "y", "na", "nb")).collect()}
    assert all(got[i] for i, w in enumerate(want) if w) and sum(want) > 20
    assert not any(got[i] for i, x in enumerate(rows) if i % 7 == 6 and x[2] >= 31)  # unrelated sets of some size go


def test_a_worker_makes_sets_of_a_piece_at_a_time(spark, monkeypatch):
    import pyarrow as pa

    from roadstate.runtime import slices

    batch = pa.RecordBatch.from_pydict({"text": [str(i) for i in range(1000)]})
    parts = list(slices(iter([batch, batch.slice(0, 0)])))
    assert max(p.num_rows for p in parts) == 256 and [t for p in parts for t in p.column("text").to_pylist()] == batch.column("text").to_pylist()
    rows = spark.createDataFrame([(i, f"a b c d e f{i % 300} g") for i in range(700)], "node long, text string").coalesce(1)
    got = nearcopies.listed(rows, 5)
    assert "MapInArrow" in got._jdf.queryExecution().executedPlan().toString()
    assert got.count() == 700 and got.select("digest").distinct().count() == 300
