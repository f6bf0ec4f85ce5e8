"""Search through codes and candidate lists against brute force."""

import numpy as np
import pytest

from roadstate.llm import additive as A


def table(spark, x, ids=None):
    ids = range(len(x)) if ids is None else ids
    return spark.createDataFrame([(int(i), [float(c) for c in v]) for i, v in zip(ids, x)], "vec_id long, embedding array<float>")


@pytest.mark.parametrize("metric", ["ip", "l2"])
def test_recall_on_a_table_fifty_times_the_candidate_list(spark, metric):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(10_000, 24)).astype(np.float32)
    x *= rng.uniform(0.5, 2, (len(x), 1)).astype(np.float32)
    books = A.fit_codebooks(x[:4096], m=12, k=64, rounds=4)
    df = table(spark, x)
    got = A.search(df, df.where("vec_id % 200 = 0"), k=20, rerank=200, books=books, metric=metric).collect()
    y, hits = x.astype(np.float64), 0
    for q in range(0, len(x), 200):
        score = y @ y[q] if metric == "ip" else -((y - y[q]) ** 2).sum(1)
        score[q] = -np.inf
        rows = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q)
        assert [r[0] for r in rows] == list(range(1, 21))
        assert np.allclose([r[2] for r in rows], score[[r[1] for r in rows]]) and all(a[2] >= b[2] for a, b in zip(rows, rows[1:]))
        hits += len({r[1] for r in rows} & set(np.argsort(-score)[:20].tolist()))
    assert hits / len(got) >= 0.9


def test_blocks_of_rows_leave_the_same_candidates(spark, monkeypatch):
    x = np.random.default_rng(4).normal(size=(900, 8)).astype(np.float32)
    books = A.fit_codebooks(x, m=4, k=16, rounds=3)
    df = table(spark, x)
    find = lambda: sorted(map(tuple, A.search(df, df.where("vec_id % 30 = 0"), k=5, rerank=30, books=books).collect()))
    one = find()
    monkeypatch.setattr(A, "ROW_BLOCK", 200)
    monkeypatch.setattr(A, "ROW_STEP", 64)
    monkeypatch.setattr(A, "QUERY_STEP", 7)
    assert find() == one


def test_best_by_table_is_a_sort():
    x = np.random.default_rng(5).normal(size=(500, 8)).astype(np.float32)
    x[100:200] = x[:100]  # ties
    books = A.fit_codebooks(x, m=3, k=8, rounds=3)
    codes, norms = books.encode(x)
    near = books.scores(codes, x[:20]).T
    for i, (at, score) in enumerate(A.best_by_table(books, x[:20], np.arange(20), np.arange(500), codes, norms, 40, "ip")):
        near[i, i] = -np.inf
        assert sorted(at.tolist()) == sorted(np.lexsort((np.arange(500), -near[i]))[:40].tolist())


def test_repeated_ids(spark):
    x = [[1, 0], [0.9, 0.1], [0.5, 0.5], [0.8, 0.3]]
    df = table(spark, x, [0, 1, 1, 2])
    got = A.search(df, df.where("vec_id < 2"), k=5).collect()
    lists = sorted((r["query_id"], r["rank"], r["vec_id"]) for r in got)
    # the two rows of id 1 have a list each and are no candidates of their own id
    assert lists == sorted([(0, 1, 1), (0, 2, 2), (0, 3, 1), (1, 1, 0), (1, 2, 2), (1, 1, 2), (1, 2, 0)])


def test_a_dense_group_of_near_copies_is_put_in_order(spark):
    rng = np.random.default_rng(7)
    unit = lambda x: x / np.linalg.norm(x, axis=1, keepdims=True)
    x = unit(rng.normal(size=(3000, 32)))
    x[500:] = unit(x[0] + 1e-3 * rng.normal(size=(2500, 32)))
    x = x.astype(np.float32)
    books = A.fit_codebooks(x[::3], m=8, k=64, rounds=3)
    df = table(spark, x)
    got = A.search(df, df.where("vec_id % 100 = 0 and vec_id >= 500"), k=20, rerank=100, books=books).collect()
    y, hits = x.astype(np.float64), 0
    for q in range(500, 3000, 100):
        score = y @ y[q]
        score[q] = -np.inf
        hits += len({r["vec_id"] for r in got if r["query_id"] == q} & set(np.argsort(-score)[:20].tolist()))
    assert len(got) == 500 and hits / len(got) >= 0.9
