"""The workloads run every setting, many at once, as they would one by one."""

import pytest

from roadstate.config import ModelParams
from roadstate.operators import network as N
from roadstate.plans import experiments as E


def test_sweep_has_every_alpha_and_lambda(monkeypatch):
    seen = []

    class Rows:
        def withColumn(self, *_):
            return self

        drop = withColumn

    monkeypatch.setattr(E, "sweep_rows", lambda s, d, kind, alpha: seen.append((kind, alpha)) or Rows())
    monkeypatch.setattr(E, "setting_of", lambda: None)
    for name in ("losses", "tagged"):
        monkeypatch.setattr(E, name, lambda rows, *a, **k: rows)
    monkeypatch.setattr(E, "stack", lambda x: x)
    monkeypatch.setattr(E, "materialize", lambda x, _: x)
    monkeypatch.setattr(E.F, "col", lambda c: 0)
    E.w2_alpha_lambda(None, "")
    assert sorted(seen) == sorted((k, a) for k in ("time", "emission") for a in (15, 30, 60)) and [round(x, 6) for x in E.LAMBDAS] == [i / 10 for i in range(11)]


def test_lanes_have_every_month():
    assert [t["months"] for t, _, _ in E.w5_settings()] == list(range(1, 12)) and all(a == (0, t["months"] - 1) and b == (t["months"], 11) for t, a, b in E.w5_settings())
    assert {(t["policy"], t["month"]) for t, _, _ in E.w7_settings()} == {(p, m) for p in ("cumulative", "last_two", "static") for m in range(2, 12)}
    assert {(t["season"], t["month"]) for t, _, _ in E.w8_settings()} == {(s, m) for s in ("summer", "winter", "last_two") for m in range(12) if s != "last_two" or m > 1}


@pytest.mark.parametrize("name, want", [("w10_order_sweep", range(5)), ("w11_approx_sweep", range(1, 11))])
def test_every_order(monkeypatch, name, want):
    class Done(Exception):
        pass

    def by_order(spark, sf_dir, orders, mode_of, most, thin_of=lambda n: None):
        assert list(orders) == list(want) and [thin_of(n) for n in orders if n <= 1] == [None] * sum(n <= 1 for n in want)
        raise Done

    monkeypatch.setattr(E, "by_order", by_order)
    with pytest.raises(Done):
        getattr(E, name)(None, "")


def rounded(rows, *by):
    return {tuple(r[c] for c in by): tuple(round(r[c], 6) for c in ("model", "x1", "x2", "x3", "x6")) for r in rows.collect()}


def test_settings_of_one_job_equal_single_runs(spark, sf):
    p, series, nbrs = E.lanes(spark, sf)
    spans = [(E.month_span(*a), E.month_span(*b)) for _, a, b in (E.w7_settings()[0], E.w5_settings()[4])]
    found = E.fit_spans(series, p, spans)
    many = E.predict(found, E.spread(nbrs, 2, "edge_id", "nbr"), p, *spans[0], mode="additive", spans=spans)
    got = rounded(E.losses(many.withColumn("k", E.setting_of()), "k"), "k")
    for k, (train, test) in enumerate(spans):
        one = E.predict(E.fit(series, p, train, test), nbrs, p, train, test, "additive")
        assert got[k,] == rounded(E.losses(one))[()]


def test_weights_of_one_sweep_equal_single_runs(spark, sf):
    got = rounded(E.losses(E.sweep_rows(spark, sf, "time", 60, (0.0, 0.3)).withColumn("k", E.setting_of()), "k"), "k")
    for k, lam in enumerate((0.0, 0.3)):
        p = ModelParams(alpha=60, lam=lam, **E.QUICK)
        assert got[k,] == rounded(E.losses(E.events_run(spark, sf, p, mode="additive")))[()]
    assert N.grid(spark, sf).count() < E.STRIDE
