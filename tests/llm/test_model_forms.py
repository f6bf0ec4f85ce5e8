"""The byte network and the positive-unlabelled risk against naive loops; edges of their tables."""

import math

import numpy as np

from roadstate.llm import langid as G
from roadstate.llm import registry as R
from roadstate.llm import toxicity as X


def test_network_is_a_naive_convolution():
    rng = np.random.default_rng(2)
    windows = rng.integers(0, 255, (6, G.WINDOW)).astype(np.uint8)
    m = G.fit_windows(windows, np.array([0, 1, 2, 0, 1, 2]), list("abc"), 5, 6)
    got = m.log_probabilities(windows)
    for w, row in zip(windows, got):
        pooled = []
        for f in range(G.FILTERS):
            width = G.WIDTHS[f // G.PER_WIDTH]
            best = -math.inf
            for start in range(0, G.WINDOW - max(G.WIDTHS) + 1, 2):
                total = 0.0
                for k in range(width):
                    for d in range(G.DIM):
                        total += float(m.embedding[w[start + k], d]) * float(m.filters[k // 2, (k % 2) * G.DIM + d, f])
                best = max(best, total)
            pooled.append(max(best + float(m.shift[f]), 0.0))
        z = [sum(p * float(m.dense[f, c]) for f, p in enumerate(pooled)) + float(m.offset[c]) for c in range(3)]
        top = max(z)
        norm = top + math.log(sum(math.exp(x - top) for x in z))
        assert np.allclose(row, [x - norm for x in z], atol=1e-3)


def naive_risk(w, xp, xu, prior):
    """(positive part, negative part before it is held at zero) of the risk, by loops."""
    z = lambda x: sum(a * b for a, b in zip(x, w[:-1])) + w[-1]
    up = lambda t: math.log1p(math.exp(-t))  # noqa: E731  loss of calling t positive
    down = lambda t: math.log1p(math.exp(t))
    rp = sum(up(z(x)) for x in xp) / len(xp)
    negative = sum(down(z(x)) for x in xu) / len(xu) - prior * sum(down(z(x)) for x in xp) / len(xp)
    return prior * rp, negative


def test_training_follows_the_naive_risk():
    rng = np.random.default_rng(4)
    xp, xu = (rng.random((12, 3)) < 0.8).astype(np.float32), (rng.random((30, 3)) < 0.4).astype(np.float32)
    prior, rate, l2 = 0.3, 0.05, 2e-4
    w, first, second = np.array([0.0, 0.0, 0.0, -1.0]), np.zeros(4), np.zeros(4)
    for t in range(1, 41):
        def part(v, k):
            return naive_risk(v, xp.tolist(), xu.tolist(), prior)[k]

        def slope(k):
            return np.array([(part(w + 1e-5 * np.eye(4)[i], k) - part(w - 1e-5 * np.eye(4)[i], k)) / 2e-5 for i in range(4)])

        g = -slope(1) if part(w, 1) < 0 else slope(0) + slope(1)
        g = g + l2 * np.append(w[:-1], 0)
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g**2
        w = w - rate * first / (1 - 0.9**t) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
    m = X.fit_nnpu(xp, xu, {str(i): i for i in range(3)}, prior, rounds=40, rate=rate, l2=l2)
    assert np.allclose(np.append(m.weights, m.bias), w, atol=2e-3)


def test_tables_without_rows_repeated_ids_and_clashing_columns(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars int, score double, lang_pred string"
    rows = [(None, "the cat sat on the mat", "en", "s", 1, 1.0, "x"), (1, "der Hund und die Katze", "de", "s", 1, 1.0, "x"), (1, None, None, None, None, None, None),
            (2, "the dog " * 40_000, "en", "s", 1, 1.0, "x"), (3, "", "de", "s", 1, 1.0, "x")]
    for n, some in (("full", rows), ("empty", [])):
        spark.createDataFrame(some, schema).write.parquet(f"{tmp_path}/{n}/documents.parquet")
        spark.createDataFrame([(1, 0, 0), (2, 0, 1)] if some else [], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/{n}/labels.parquet")
    for query in (R.op7_langid, R.op9_toxicity):
        full = query(spark, f"{tmp_path}/full").collect()
        assert len(full) == 5 and sum(r["doc_id"] is None for r in full) == 1 and sum(r["doc_id"] == 1 for r in full) == 2
        assert all(r["held_out"] is not None and 0 <= r["score"] <= 1 for r in full)
        assert query(spark, f"{tmp_path}/empty").count() == 0
