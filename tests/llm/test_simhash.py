import random

import pytest
import xxhash

from roadstate.llm import simhash as S
from roadstate.llm.components import components


def brute_fingerprint(text, words=3):
    import re

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return 0
    sh = [" ".join(w[i : i + words]) for i in range(len(w) - words + 1)] or [" ".join(w)]
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hs) * 2 > len(hs))


@pytest.mark.parametrize("t", [None, "", "  \n", "One", "ÀÉ b", "a b c", "The cat\x0bsat on THE mat " * 7, "x " * 5000])
def test_fingerprint(t):
    assert S.simhash64(t) == brute_fingerprint(t)


def test_spark_hash_is_the_same(spark):
    assert spark.sql("select xxhash64('a b c')").first()[0] % 2**64 == xxhash.xxh64_intdigest(b"a b c", 42)


def signed(x):
    return x - 2**64 if x >= 2**63 else x


def test_pairs_and_components_match_brute_force(spark):
    r = random.Random(4)
    fps = {0, 1, 7, 2**63, 2**64 - 1}
    for _ in range(60):
        base = r.getrandbits(64)
        fps.add(base)
        for _ in range(r.randrange(5)):
            base ^= sum(1 << b for b in r.sample(range(64), r.randrange(1, 5)))
            fps.add(base)
    fps = sorted(fps)
    df = spark.createDataFrame([(signed(f), i) for i, f in enumerate(fps)], "fp long, node long")
    links = S.near_pairs(df)
    got = {tuple(sorted(x)) for x in links.collect()}
    want = {(i, j) for i in range(len(fps)) for j in range(i) if (fps[i] ^ fps[j]).bit_count() <= 3}
    assert got == {tuple(sorted(x)) for x in want}
    top = list(range(len(fps)))

    def root(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in want:
        top[max(root(a), root(b))] = min(root(a), root(b))
    found = {x["node"]: x["component"] for x in components(links).collect()}
    assert found == {x: root(x) for pair in want for x in pair}


def test_long_chain(spark):
    n = 300
    order = random.Random(1).sample(range(n), n)
    links = spark.createDataFrame(list(zip(order, order[1:])), "a long, b long").repartition(8)
    assert {(r["node"], r["component"]) for r in components(links).collect()} == {(i, 0) for i in range(n)}


def test_null_empty_repeated_and_extra_columns(spark):
    rows = [(1, None, 1), (2, "", 2), (3, "a b c d e", 3), (3, "a b c d e", 3), (9, "A b C d e", 4), (None, "zz", 5)]
    out = S.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string, fp int")).collect()
    got = sorted((r["doc_id"] or -1, r["fingerprint"], r["component_id"]) for r in out)
    assert len(got) == 6 and [g[2] for g in got if g[0] in (1, 2)] == [1, 1] and [g[2] for g in got if g[0] in (3, 9)] == [3, 3, 3]
    assert got[1][1] == "0" * 16
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert S.near_duplicates(empty).count() == 0


def test_no_join_is_broadcast(spark, monkeypatch):
    import roadstate.llm.components as C

    plans = []
    real = S.materialize

    def seen(df, label="table"):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return real(df, label)

    monkeypatch.setattr(S, "materialize", seen)
    monkeypatch.setattr(C, "materialize", seen)
    rows = [(i, f"a b c d e {i % 7}") for i in range(40)]
    out = S.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))
    assert out.count() == 40
    plans.append(out._jdf.queryExecution().executedPlan().toString())
    assert sum("SortMergeJoin" in p for p in plans) >= 3
    assert not any("Broadcast" in p for p in plans)
