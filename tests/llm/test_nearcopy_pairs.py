import random

import pytest
from pyspark.sql import functions as F

from roadstate.llm import nearcopies
from test_nearcopies import groups_by_hand


def edited(r, base, words, times):
    copy = list(base)
    for at in r.sample(range(len(copy)), times):
        copy[at] = r.choice(words)
    return copy


def pairs_of(spark, monkeypatch, texts):
    """The rows that are kept, and the pairs that the exact join verifies."""
    seen, real = [], nearcopies.verified
    monkeypatch.setattr(nearcopies, "verified", lambda pairs, *a: (seen.append(pairs.count()), real(pairs, *a))[1])
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    kept = sorted(x["doc_id"] for x in nearcopies.keep_first(df).collect())
    return kept, sum(seen[1:])


@pytest.mark.parametrize("size", [40, 120])
def test_pairs_of_a_group_grow_with_its_members(spark, monkeypatch, size):
    r = random.Random(5)
    words = [f"w{i}" for i in range(5000)]
    base = r.choices(words, k=300)
    texts = [" ".join(edited(r, base, words, 6)) for _ in range(size)]
    texts.insert(size // 2, " ".join(base))
    kept, pairs = pairs_of(spark, monkeypatch, texts)
    assert kept == sorted(set(groups_by_hand(texts))) and len(kept) < 4
    assert pairs <= 3 * size  # all pairs are size * size / 2


def test_a_passage_that_the_sample_misses_makes_no_pairs(spark, monkeypatch):
    monkeypatch.setattr(nearcopies, "frequent", lambda rows, words, texts=None, real=nearcopies.frequent: real(rows, words, texts) if texts else real(rows, words)[:0])
    r = random.Random(6)
    words = [f"w{i}" for i in range(5000)]
    passage = r.choices(words, k=120)
    texts = [" ".join([*r.choices(words, k=150), *passage, *r.choices(words, k=150)]) for _ in range(40)]
    texts.append(" ".join(edited(r, texts[7].split(), words, 3)))
    kept, pairs = pairs_of(spark, monkeypatch, texts)
    assert kept == list(range(40)) and pairs <= 20


def test_lists_of_the_same_members_are_one(spark):
    rows = [(1, 10, [7, 1, 2, 3]), (2, 10, [1, 8, 2, 3]), (3, 10, [9, 3, 2])]
    got = nearcopies.folded(spark.createDataFrame(rows, "node long, n long, prefix array<long>"))
    lists = got.groupBy("key").agg(F.sort_array(F.collect_list(F.struct("node", "pos"))).alias("m")).select("m").collect()
    assert sorted([tuple(y) for y in x["m"]] for x in lists) == [[(1, 1), (2, 0)], [(1, 2), (2, 2), (3, 1)]]
    weight = {x["node"]: x["weight"] for x in got.collect()}
    assert weight == {1: 8 / 3, 2: 8 / 3, 3: 6 / 3}
