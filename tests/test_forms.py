"""Forms of one step against each other and against brute force: frames and kernels, silent pairs, blocks, routes, weights."""

import itertools

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from roadstate.config import HOURLY
from roadstate.operators import kernels as K
from roadstate.operators import routing
from roadstate.operators import states as S
from roadstate.operators import timeline as L
from roadstate.operators import transitions as X
from roadstate.plans import experiments as E
from roadstate.plans.modelq import arr, planted_model
from roadstate.sources import tables as T

RNG = np.random.default_rng(6)


def soft(n, s):
    x = RNG.random((n, s)) ** 3
    return x / x.sum(1, keepdims=True)


def test_folds_frame_is_the_kernel(spark):
    costs = RNG.integers(0, 12, 200).astype(float).tolist()
    rows = spark.createDataFrame([(0, c) for c in costs], "edge_id int, cost double")
    c, w = np.unique(costs, return_counts=True)
    want = {(f, x): n for f, part in enumerate(K.fold_weights(w, 7)) for x, n in zip(c, part) if n}
    assert {(r["fold"], r["c"]): r["w"] for r in S.folds(rows, 7).collect()} == want


def test_reweighting_frame_is_the_kernel(spark, sf):
    mix = (np.array([0.6, 0.4]), np.array([20.0, 80.0]), np.array([225.0, 1600.0]))
    x = L.compact(L.sparse_series(L.assign(T.event_costs(spark, sf), HOURLY), HOURLY)).withColumn("n", F.col("n") + 10)  # every slot counts as dense
    for r in S.reweight_frame(x, *(arr(*m) for m in mix), 3, HOURLY).limit(50).collect():
        c, w = np.array([h["c"] for h in r["hist"]]), np.array([h["w"] for h in r["hist"]], float)
        got = np.array(r["w"]) * (r["n"] / w.sum()) ** 0
        want, n = mix[0], r["n"]
        for _ in range(3):
            d = want * np.exp(K.log_normal(c, mix[1], mix[2]))
            want = (w[:, None] * d / d.sum(1, keepdims=True)).sum(0) / n
        assert got == pytest.approx(want, abs=1e-9)


def test_elbow_and_choice_frames_are_the_kernel(spark):
    curves = [np.sort(RNG.random(RNG.integers(4, 9)))[::-1].tolist() for _ in range(20)]
    rows = spark.createDataFrame([(i, k + 1, v) for i, c in enumerate(curves) for k, v in enumerate(c)], "edge_id int, k int, objective double")
    assert {r["edge_id"]: r["k"] for r in S.elbow(rows, 0.05, 3).collect()} == {i: K.elbow(c, 0.05, 3) for i, c in enumerate(curves)}


def test_vectors_frame_is_plain_kmeans(spark):
    x = RNG.normal(size=(200, 5))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id int, v array<double>")
    centre = x[:4].copy()
    for _ in range(3):
        label = ((x[:, None] - centre) ** 2).sum(2).argmin(1)
        centre = np.stack([x[label == j].mean(0) for j in range(4)])
    want = ((x[:, None] - centre) ** 2).sum(2).argmin(1).tolist()
    got = S.kmeans_vectors(df, df.where("id < 4").select(F.col("id").alias("cluster"), "v"), 3).orderBy("id").collect()
    assert [r["cluster"] for r in got] == want


def test_blocks_do_not_change_an_exact_table(monkeypatch):
    nbrs, after, v = [soft(90, s) for s in (2, 3, 2)], soft(90, 3), RNG.integers(1, 5, 90).astype(float)
    for keep in (0.0, 0.05):
        monkeypatch.setattr(K, "WORKING_SET", 1 << 22)
        whole, step = K.exact_table(nbrs, after, keep, v), None
        step = K.exact_step(nbrs, whole[0], whole[2], np.full((90, 3), 1 / 3), keep)
        monkeypatch.setattr(K, "WORKING_SET", 100)
        parts = K.exact_table(nbrs, after, keep, v)
        again = K.exact_step(nbrs, parts[0], parts[2], np.full((90, 3), 1 / 3), keep)
        for a, b in zip((*whole, *step), (*parts, *again)):
            assert a == pytest.approx(b, abs=1e-12)
    # a weight counts as so many equal pairs
    many = np.repeat(np.arange(90), v.astype(int))
    twice = K.exact_table([b[many] for b in nbrs], after[many])
    for a, b in zip(K.exact_table(nbrs, after, 0.0, v), twice):
        assert a == pytest.approx(b)
    assert K.pair_table(nbrs[0], after, v) == pytest.approx(K.pair_table(nbrs[0][many], after[many]))
    assert K.mutual_information(nbrs[0], after, v) == pytest.approx(K.mutual_information(nbrs[0][many], after[many]))
    tables = [K.pair_table(b, after, v) for b in nbrs]
    assert K.theta_weights(nbrs, tables, after, 5, v) == pytest.approx(K.theta_weights([b[many] for b in nbrs], tables, after[many], 5))


def test_too_many_configurations_are_refused_and_learned_additively():
    nbrs, after = [soft(20, 5) for _ in range(28)], soft(20, 5)
    with pytest.raises(ValueError, match="configurations"):
        K.exact_table(nbrs, after)
    known = pd.DataFrame({"edge_id": 0, "nbr": range(28), "slot_state": [[0, 1] * 12] * 28, "states": 5})
    group = X.Group(0, pd.DataFrame(columns=["edge_id", "nbr", "abs_interval", "p"]), known, HOURLY)
    row = X.learn_group(0, group, X.calendar(HOURLY, 0, 3), HOURLY, "auto")
    assert row["mode"] == "additive" and sum(row["theta"]) == pytest.approx(1)


def test_silent_pairs_count_once_a_slot():
    p = HOURLY
    times = X.calendar(p, 0, 9)
    known = pd.DataFrame({"edge_id": 3, "nbr": [3, 4], "slot_state": [[0, 1] * 12, [1, 0, 0] * 8], "states": [2, 3]})
    u = {n: np.sort(RNG.choice(times, 15, replace=False)) for n in (3, 4)}
    p4 = {3: soft(15, 2), 4: soft(15, 3)}
    found = pd.DataFrame([(3, n, t, b) for n in (3, 4) for t, b in zip(u[n], p4[n])], columns=["edge_id", "nbr", "abs_interval", "p"])
    group = X.Group(3, found, known, p)
    old, new, v = group.pairs(times)
    assert v.sum() == len(times) - 1 and len(v) < 100
    whole = [group.at(j, times) for j in (0, 1)]
    a = K.exact_table([group.at(j, old) for j in (0, 1)], group.at(0, new), 0.0, v)
    b = K.exact_table([x[:-1] for x in whole], whole[0][1:])
    for x, y in zip(a, b):
        assert x == pytest.approx(y)


def test_configurations_of_many_states_are_unambiguous(spark):
    row = [(0, [12, 12], [1 * 12 + 11, 11 * 12 + 1], [0.5, 0.5], [[1.0], [1.0]])]
    df = spark.createDataFrame(row, "edge_id int, sizes array<int>, configs array<bigint>, mass array<double>, law array<array<double>>")
    assert sorted(r["config"] for r in X.config_rows(df).collect()) == ["1-11", "11-1"]


@pytest.mark.parametrize("kind", ["time", "eco"])
def test_routes_match_brute_force(spark, kind):
    edges = [(i, a, b) for i, (a, b) in enumerate([(0, 1), (1, 2), (0, 2), (2, 3), (1, 3), (3, 0)])]
    weights = {(e, u): (float(RNG.integers(20, 60)), float(RNG.integers(1, 9))) for e, *_ in edges for u in range(4)}
    # waiting never pays: an edge entered later is never left earlier
    weights = {(e, u): (t if kind == "eco" else weights[e, 0][0] + 7 * u, c) for (e, u), (t, c) in weights.items()}
    got = routing.shortest(
        spark.createDataFrame(edges, "edge_id int, src int, dst int"),
        spark.createDataFrame([(e, u, *w) for (e, u), w in weights.items()], "edge_id int, target_interval long, expected_cost double, eco_cost double"), 0, 0.0, 60.0, kind,
    ).collect()
    best = {0: (0.0, 0.0)}
    fresh = dict(best)
    while fresh:  # the same relaxation, one label a vertex
        step = {}
        for v, (reach, cost) in fresh.items():
            for e, a, b in edges:
                if a == v:
                    t, c = weights[e, min(int(reach // 60), 3)]
                    label = (reach + t, cost + (c if kind == "eco" else t))
                    key = (lambda x: (x[1], x[0])) if kind == "eco" else (lambda x: x)
                    step[b] = min(step.get(b, label), label, key=key)
        fresh = {b: x for b, x in step.items() if b not in best or (x[::-1] if kind == "eco" else x) < (best[b][::-1] if kind == "eco" else best[b])}
        best |= fresh
    assert {r["v"]: (r["reach"], r["cost"]) for r in got} == best
    if kind == "time":  # earliest arrival over all simple paths
        for end in (1, 2, 3):
            arrivals = []
            for n in range(1, 4):
                for path in itertools.permutations([x for x in range(1, 4) if x != end], n - 1):
                    at, here = 0.0, 0
                    for there in (*path, end):
                        e = [i for i, a, b in edges if (a, b) == (here, there)]
                        at, here = (at + weights[e[0], min(int(at // 60), 3)][0], there) if e else (np.inf, there)
                        if at == np.inf:
                            break
                    arrivals.append(at)
            assert best[end][0] == min(arrivals)


def test_weights_written_are_the_flagships(spark, sf):
    a = {r["edge_id"]: round(r["expected_cost"], 9) for r in E.flagship(spark, sf).collect()}
    b = {r["edge_id"]: round(r["expected_cost"], 9) for r in E.edge_weights(spark, sf).collect()}
    assert a == b and a


def test_audit_of_a_pruned_table(spark, sf):
    series = E.series_of(T.event_costs(spark, sf), HOURLY)
    model = planted_model(spark).withColumn("seconds", F.lit(0.0))
    from roadstate.operators import beliefs as B
    from roadstate.operators import network as N

    old, asked = series.where("period_id < 15"), series.where("period_id >= 15")
    found = E.Learned(old, asked, model, B.estimate(series, model, HOURLY.eps), {})
    r = E.audit(E.predict(found, N.first_order(N.grid(spark, sf)), HOURLY.but(prune=0.05), (0, 14), (15, 29), "exact")).first()
    assert r["asked"] == asked.count() and r["modelled"] == 1 and 0 < r["dropped"] < 1 and 0 < r["backoff"] < 1 and 0 <= r["chained"] <= 1 and 0 <= r["slot_covered"] <= 1
