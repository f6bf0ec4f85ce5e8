"""Queries of the model's steps: mixtures, points, states, beliefs, transitions, inference.

Learned tables come from iterative fits, so the SQL checks run on a planted model (two Gaussians, two states) or on planted
curves; the learned forms are checked by invariants and brute force in the tests.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadstate.config import HOURLY
from roadstate.functions import density as D
from roadstate.operators import beliefs as B
from roadstate.operators import inference as I
from roadstate.operators import kernels as K
from roadstate.operators import network as N
from roadstate.operators import states as S
from roadstate.operators import timeline as L
from roadstate.operators import transitions as X
from roadstate.plans.basics import r6
from roadstate.plans.sqltext import COSTS, NET, O1, PAIRS, PDF_A, PDF_B, PLANTED, THETA, assigned, sql
from roadstate.runtime import materialize, read_table, ship
from roadstate.sources import tables as T

DAYS = (0, 29)
LAST = 30 * 24 - 1
Q: dict = {}
O: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


def arr(*values: float):
    return F.array(*[F.lit(float(v)) for v in values])


def planted_model(spark: SparkSession, edges: int = 80, slots: int = 24) -> DataFrame:
    """Two Gaussians (20, 225), (80, 1600); outputs (0.9, 0.1), (0.1, 0.9); default state slot mod 2."""
    return spark.range(edges).select(
        F.col("id").cast("int").alias("edge_id"), arr(0.5, 0.5).alias("m"), arr(20, 80).alias("mu"), arr(225, 1600).alias("var"),
        F.transform(F.sequence(F.lit(0), F.lit(slots - 1)), lambda s: s % 2).alias("slot_state"), F.array(arr(0.9, 0.1), arr(0.1, 0.9)).alias("outputs"),
    )


def hourly_series(spark, sf_dir) -> DataFrame:
    return L.sparse_series(L.assign(T.event_costs(spark, sf_dir), HOURLY), HOURLY)


def planted_beliefs(spark, sf_dir) -> DataFrame:
    return B.estimate(hourly_series(spark, sf_dir), planted_model(spark), HOURLY.eps)


def planted_table(spark, sf_dir, order: int, mode: str) -> DataFrame:
    return X.learn(planted_beliefs(spark, sf_dir), planted_model(spark), N.nth_order(N.grid(spark, sf_dir), order), HOURLY, DAYS, mode)


# ---- mixtures ---------------------------------------------------------------------------------------------

@query("mix_density", f"SELECT rec_id, round(0.6 * {PDF_A} + 0.4 * {PDF_B}, 9) AS density, round(ln(0.6 * {PDF_A} + 0.4 * {PDF_B}), 6) AS log_density FROM (SELECT event_id AS rec_id, value AS cost FROM events)")
def mix_density(spark, sf_dir):
    c = F.col("cost")
    a = (arr(0.6, 0.4), arr(20, 80), arr(225, 1600))
    return T.event_costs(spark, sf_dir).select("rec_id", F.round(D.mix_density(c, *a), 9).alias("density"), F.round(D.log_density(c, *a), 6).alias("log_density"))


def cells(spark, sf_dir) -> DataFrame:
    return T.event_costs(spark, sf_dir).groupBy("edge_id", F.col("cost").alias("c")).agg(F.count("*").alias("w"))


def _em_round(i: int) -> str:
    f = lambda k: f"(m{k} * exp(-(cost - u{k}) * (cost - u{k}) / (2 * v{k})) / sqrt(2 * pi() * v{k}))"
    col = lambda k: f"sum(r{k}) / count(*) AS m{k}, sum(r{k} * cost) / sum(r{k}) AS u{k}, greatest(sum(r{k} * cost * cost) / sum(r{k}) - (sum(r{k} * cost) / sum(r{k})) ** 2, 1e-6) AS v{k}"
    return f"""em{i + 1} AS (SELECT edge_id, {col(0)}, {col(1)} FROM (
  SELECT c.edge_id, cost, {f(0)} / ({f(0)} + {f(1)}) AS r0, {f(1)} / ({f(0)} + {f(1)}) AS r1 FROM costs c JOIN em{i} e ON e.edge_id = c.edge_id) GROUP BY edge_id)"""


@query("em_fixed_k2", sql(COSTS, """em0 AS (SELECT edge_id, 0.5 AS m0, avg(cost) - sd AS u0, sd * sd AS v0, 0.5 AS m1, avg(cost) + sd AS u1, sd * sd AS v1
  FROM (SELECT *, sqrt(greatest(avg(cost * cost) OVER (PARTITION BY edge_id) - (avg(cost) OVER (PARTITION BY edge_id)) ** 2, 1e-12)) AS sd FROM costs) GROUP BY edge_id, sd)""",
    *[_em_round(i) for i in range(4)], final="SELECT edge_id, round(m0, 5) AS m0, round(u0, 4) AS u0, round(v0, 3) AS v0, round(m1, 5) AS m1, round(u1, 4) AS u1, round(v1, 3) AS v1 FROM em4"))
def em_fixed_k2(spark, sf_dir):
    x = S.em_frame(cells(spark, sf_dir), 2, 4)
    pick = lambda a, i, name, n: F.round(F.col(a)[i], n).alias(f"{name}{i}")
    return x.select("edge_id", *[pick(a, i, n, d) for i in (0, 1) for a, n, d in (("m", "m", 5), ("mu", "u", 4), ("var", "v", 3))])


@query("fold_sizes", sql(COSTS, final="SELECT edge_id, CAST(k % 10 AS INTEGER) AS fold, count(*) AS n, round(sum(cost), 6) AS total FROM (SELECT edge_id, cost, row_number() OVER (PARTITION BY edge_id ORDER BY cost, rec_id) - 1 AS k FROM costs) GROUP BY ALL"))
def fold_sizes(spark, sf_dir):
    x = S.folds(T.event_costs(spark, sf_dir), 10)
    return x.groupBy("edge_id", "fold").agg(F.sum("w").alias("n"), F.round(F.sum(F.col("c") * F.col("w")), 6).alias("total"))


#: Scores of an edge for k = 1 to 24: the events of hour k - 1, or those of it and all later hours (which can only fall with k).
HOUR_COUNTS = "counts AS (SELECT CAST(user_id % 80 AS INTEGER) AS edge_id, hour(ts) + 1 AS h, count(*) AS n FROM events GROUP BY ALL)"


def _curve_sql(op: str) -> str:
    return f"curve AS (SELECT edge_id, CAST(k AS INTEGER) AS k, CAST(sum(CASE WHEN h {op} k THEN n ELSE 0 END) AS DOUBLE) AS o FROM counts CROSS JOIN range(1, 25) r(k) GROUP BY ALL)"


def hour_curve(spark, sf_dir, name: str, later: bool) -> DataFrame:
    """(edge_id, k, name) as in ``_curve_sql``: the counts are made first, so 24 rows an edge and hour are spread, not 24 an event."""
    counts = T.event_costs(spark, sf_dir).groupBy("edge_id", (F.hour("ts") + 1).alias("h")).agg(F.count("*").alias("n"))
    each = counts.select("edge_id", "h", "n", F.explode(F.sequence(F.lit(1), F.lit(24))).alias("k"))
    hit = F.col("h") >= F.col("k") if later else F.col("h") == F.col("k")
    return each.groupBy("edge_id", "k").agg(F.sum(F.when(hit, F.col("n")).otherwise(0)).cast("double").alias(name))


@query("choose_k", sql(HOUR_COUNTS, _curve_sql("="), final="""SELECT edge_id, CAST(min(k) AS INTEGER) AS k FROM (
  SELECT a.edge_id, a.k FROM curve a LEFT JOIN curve b ON b.edge_id = a.edge_id AND b.k = a.k + 1 WHERE b.o IS NULL OR b.o <= a.o) GROUP BY edge_id"""))
def choose_k(spark, sf_dir):
    return S.choose_k(hour_curve(spark, sf_dir, "score", later=False))


@query("elbow", sql(HOUR_COUNTS, _curve_sql(">="), """d AS (SELECT a.edge_id, a.k, f.o AS first, CASE WHEN b.o IS NOT NULL AND f.o > 0 AND (a.o - b.o) / f.o < 0.05 THEN 1 ELSE 0 END AS small
  FROM curve a JOIN curve f ON f.edge_id = a.edge_id AND f.k = 1 LEFT JOIN curve b ON b.edge_id = a.edge_id AND b.k = a.k + 1),
h AS (SELECT a.edge_id, a.k, any_value(a.first) AS first, sum(b.small) AS hits FROM d a JOIN d b ON b.edge_id = a.edge_id AND b.k BETWEEN a.k AND a.k + 2 GROUP BY ALL)""", final="""
SELECT edge_id, CAST(coalesce(min(CASE WHEN first <= 1e-12 THEN 1 WHEN hits = 3 THEN k END), max(k)) AS INTEGER) AS k FROM h GROUP BY edge_id"""))
def elbow(spark, sf_dir):
    return S.elbow(hour_curve(spark, sf_dir, "objective", later=True), 0.05, 3)


@query("single_fit_loglik", sql(COSTS, final="""
SELECT edge_id, round(-n / 2 * (ln(2 * pi() * greatest(q - a * a, 1e-12)) + 1), 4) AS gaussian, round(-n * ln(greatest(hi - lo, 1e-12)), 4) AS uniform, round(-n * (ln(a) + 1), 4) AS exponential
FROM (SELECT edge_id, count(*) AS n, avg(cost) AS a, avg(cost * cost) AS q, min(cost) AS lo, max(cost) AS hi FROM costs GROUP BY edge_id)"""))
def single_fit_loglik(spark, sf_dir):
    return S.single_fit(cells(spark, sf_dir)).select("edge_id", *[F.round(c, 4).alias(c) for c in ("gaussian", "uniform", "exponential")])


# ---- slot points on planted Gaussians, edge weights (0.6, 0.4) ----------------------------------------------

def _slot_round(i: int) -> str:
    return f"""w{i + 1} AS (SELECT a.edge_id, a.slot, count(*) AS n, CASE WHEN count(*) > 5 THEN sum(w.m0 * {PDF_A} / (w.m0 * {PDF_A} + (1 - w.m0) * {PDF_B})) / count(*) ELSE 0.6 END AS m0
  FROM assigned a JOIN w{i} w ON w.edge_id = a.edge_id AND w.slot = a.slot GROUP BY ALL)"""


SLOT3 = (COSTS, assigned(60), "w0 AS (SELECT edge_id, slot, 0.6 AS m0 FROM assigned GROUP BY ALL)", *[_slot_round(i) for i in range(3)])


def slot_weights(spark, sf_dir) -> DataFrame:
    return S.reweight_frame(L.compact(hourly_series(spark, sf_dir)), arr(0.6, 0.4), arr(20, 80), arr(225, 1600), 3, HOURLY)


@query("slot_weights_3it", sql(*SLOT3, final="SELECT edge_id, slot, n, round(m0, 6) AS w0, round(1 - m0, 6) AS w1 FROM w3"))
def slot_weights_3it(spark, sf_dir):
    x = slot_weights(spark, sf_dir)
    return x.select("edge_id", "slot", "n", F.round(F.col("w")[0], 6).alias("w0"), F.round(F.col("w")[1], 6).alias("w1"))


@query("sparse_slots", sql(COSTS, assigned(60), final="SELECT edge_id, slot, count(*) AS n, CAST(count(*) > 5 AS INTEGER) AS dense_gt, CAST(count(*) >= 5 AS INTEGER) AS dense_ge FROM assigned GROUP BY ALL"))
def sparse_slots(spark, sf_dir):
    c = L.compact(hourly_series(spark, sf_dir))
    rule = lambda r: S.is_dense(F.col("n"), HOURLY.but(min_costs_rule=r)).cast("int")
    return c.select("edge_id", "slot", "n", rule("gt").alias("dense_gt"), rule("ge").alias("dense_ge"))


NODES, LOW, HIGH = 65, -300.0, 400.0
STEP = (HIGH - LOW) / (NODES - 1)


def divergences(spark, sf_dir) -> DataFrame:
    """(edge_id, slot, w0, d): divergence of a slot's mixture from the slot before, by the trapezoid rule on fixed nodes."""
    w = slot_weights(spark, sf_dir).select("edge_id", "slot", F.col("w")[0].alias("w0"))
    full = spark.range(80).select(F.col("id").cast("int").alias("edge_id"), F.explode(F.sequence(F.lit(0), F.lit(23))).alias("slot"))
    rows = full.join(w, ["edge_id", "slot"], "left").select("edge_id", "slot", F.coalesce("w0", F.lit(0.6)).alias("w0"))
    rows = rows.withColumn("before", F.lag("w0").over(Window.partitionBy("edge_id").orderBy("slot")))
    mix = lambda m, c: D.mix_density(c, F.array(m, 1 - m), arr(20, 80), arr(225, 1600))

    def add(a, i):
        c = LOW + STEP * i
        g, h = mix(F.col("before"), c), mix(F.col("w0"), c)
        edge = F.when((i == 0) | (i == NODES - 1), 0.5).otherwise(1.0)
        return a + edge * STEP * F.when(g > 0, g * F.log(g / F.greatest(h, F.lit(1e-300)))).otherwise(0.0)

    d = F.aggregate(F.sequence(F.lit(0), F.lit(NODES - 1)), F.lit(0.0), add)
    return rows.select("edge_id", "slot", "w0", F.when(F.col("before").isNull() | (F.col("before") == F.col("w0")), 0.0).otherwise(F.greatest(d, F.lit(0.0))).alias("d"))


_G = lambda m: f"({m} * exp(-(c - 20) * (c - 20) / 450) / sqrt(2 * pi() * 225) + (1 - {m}) * exp(-(c - 80) * (c - 80) / 3200) / sqrt(2 * pi() * 1600))"
DIV = (*SLOT3, f"""allw AS (SELECT CAST(e.e AS INTEGER) AS edge_id, CAST(s.s AS INTEGER) AS slot, coalesce(w.m0, 0.6) AS m0 FROM range(80) e(e) CROSS JOIN range(24) s(s) LEFT JOIN w3 w ON w.edge_id = e.e AND w.slot = s.s),
steps AS (SELECT *, lag(m0) OVER (PARTITION BY edge_id ORDER BY slot) AS b0 FROM allw),
nodes AS (SELECT i, {LOW} + {STEP} * i AS c, CASE WHEN i IN (0, {NODES - 1}) THEN 0.5 ELSE 1.0 END AS h FROM range({NODES}) r(i)),
divs AS (SELECT edge_id, slot, m0, CASE WHEN b0 IS NULL OR b0 = m0 THEN 0.0 ELSE greatest(0.0, (
  SELECT sum(h * {STEP} * CASE WHEN {_G('b0')} > 0 THEN {_G('b0')} * ln({_G('b0')} / greatest({_G('m0')}, 1e-300)) ELSE 0 END) FROM nodes)) END AS d FROM steps),
unit AS (SELECT edge_id, slot, m0, CASE WHEN max(d) OVER (PARTITION BY edge_id) > 0 THEN d / max(d) OVER (PARTITION BY edge_id) ELSE 0 END AS kl FROM divs)""")


def scaled(rows: DataFrame) -> DataFrame:
    top = F.max("d").over(Window.partitionBy("edge_id"))
    return rows.withColumn("kl", F.when(top > 0, F.col("d") / top).otherwise(0.0))


@query("slot_divergence", sql(*DIV, final="SELECT edge_id, slot, round(kl, 6) AS kl FROM unit"))
def slot_divergence(spark, sf_dir):
    return scaled(divergences(spark, sf_dir)).select("edge_id", "slot", *r6("kl"))


# ---- states -----------------------------------------------------------------------------------------------

LAM = 0.3


def points(spark, sf_dir) -> DataFrame:
    x = scaled(divergences(spark, sf_dir))
    return materialize(x.select("edge_id", F.col("slot").alias("id"), "w0", (1 - F.col("w0")).alias("w1"), "kl"), "points")


def starts(x: DataFrame) -> DataFrame:
    """Slots 0 and 12 as first centres."""
    return x.where("id in (0, 12)").select("edge_id", F.when(F.col("id") == 0, 0).otherwise(1).alias("cluster"), "w0", "w1", "kl")


SCALE = {"w0": LAM * 0.6, "w1": LAM * 0.4, "kl": 1 - LAM}
_GAP = f"({LAM * 0.6} * (p.w0 - c.w0) * (p.w0 - c.w0) + {LAM * 0.4} * (p.w1 - c.w1) * (p.w1 - c.w1) + {1 - LAM} * (p.kl - c.kl) * (p.kl - c.kl))"


def _km(i: int) -> str:
    return f"""a{i} AS (SELECT p.edge_id, p.slot, p.w0, p.w1, p.kl, c.cluster, {_GAP} AS gap, row_number() OVER (PARTITION BY p.edge_id, p.slot ORDER BY {_GAP}, c.cluster) AS k FROM pts p JOIN c{i} c ON c.edge_id = p.edge_id),
c{i + 1} AS (SELECT edge_id, cluster, avg(w0) AS w0, avg(w1) AS w1, avg(kl) AS kl FROM a{i} WHERE k = 1 GROUP BY ALL)"""


KM = (*DIV, "pts AS (SELECT edge_id, slot, m0 AS w0, 1 - m0 AS w1, kl FROM unit)", "c0 AS (SELECT edge_id, CASE WHEN slot = 0 THEN 0 ELSE 1 END AS cluster, w0, w1, kl FROM pts WHERE slot IN (0, 12))", _km(0), _km(1), _km(2))


@query("kmeans_2it", sql(*KM, final="SELECT edge_id, cluster, round(w0, 6) AS w0, round(w1, 6) AS w1, round(kl, 6) AS kl FROM c2"))
def kmeans_2it(spark, sf_dir):
    x = points(spark, sf_dir)
    return S.kmeans_frame(x, starts(x), 2, ["w0", "w1", "kl"], ["edge_id"], SCALE).select("edge_id", "cluster", *r6("w0", "w1", "kl"))


@query("total_distance", sql(*KM, final="SELECT edge_id, round(sum(gap), 6) AS total FROM a2 WHERE k = 1 GROUP BY edge_id"))
def total_distance(spark, sf_dir):
    x = points(spark, sf_dir)
    c = S.kmeans_frame(x, starts(x), 2, ["w0", "w1", "kl"], ["edge_id"], SCALE)
    return S.nearest(x, c, ["w0", "w1", "kl"], ["edge_id"], SCALE).groupBy("edge_id").agg(F.round(F.sum("gap"), 6).alias("total"))


def _against_first(spark, sf_dir):
    x = points(spark, sf_dir)
    c = x.where("id = 0").select("edge_id", F.array("w0", "w1").alias("cw"), F.col("kl").alias("ck"))
    return x.join(c, "edge_id").withColumn("w", F.array("w0", "w1"))


_FIRST = (*DIV, "pts AS (SELECT edge_id, slot, m0 AS w0, 1 - m0 AS w1, kl FROM unit)", "j AS (SELECT p.*, c.w0 AS cw0, c.w1 AS cw1, c.kl AS ck FROM pts p JOIN pts c ON c.edge_id = p.edge_id AND c.slot = 0)")
_DC, _DT = "(0.6 * (w0 - cw0) * (w0 - cw0) + 0.4 * (w1 - cw1) * (w1 - cw1))", "((kl - ck) * (kl - ck))"


def _distance(name: str, expr: str, build):
    query(name, sql(*_FIRST, final=f"SELECT edge_id, slot AS id, round({expr}, 6) AS distance FROM j"))(
        lambda spark, sf_dir: _against_first(spark, sf_dir).select("edge_id", "id", F.round(build(), 6).alias("distance")))


_distance("dist_cost", _DC, lambda: S.dist_cost(F.col("w"), F.col("cw"), arr(0.6, 0.4)))
_distance("dist_time", _DT, lambda: S.dist_time(F.col("kl"), F.col("ck")))
_distance("dist_combined", f"{LAM} * {_DC} + {1 - LAM} * {_DT}", lambda: S.dist(F.col("w"), F.col("cw"), F.col("kl"), F.col("ck"), arr(0.6, 0.4), LAM))


@query("output_weights", sql(*KM, final="SELECT edge_id, cluster AS state, round(avg(w0), 6) AS w0, round(avg(w1), 6) AS w1, count(*) AS n FROM a2 WHERE k = 1 GROUP BY ALL"))
def output_weights(spark, sf_dir):
    x = points(spark, sf_dir)
    c = S.kmeans_frame(x, starts(x), 2, ["w0", "w1", "kl"], ["edge_id"], SCALE)
    named = S.nearest(x, c, ["w0", "w1", "kl"], ["edge_id"], SCALE)
    at = named.select("edge_id", F.col("cluster").alias("state"), F.posexplode(F.array("w0", "w1")).alias("pos", "v"))
    means = at.groupBy("edge_id", "state", "pos").agg(F.avg("v").alias("v"), F.count("*").alias("n"))
    out = means.groupBy("edge_id", "state").agg(F.array_sort(F.collect_list(F.struct("pos", "v"))).alias("a"), F.max("n").alias("n"))
    return out.select("edge_id", "state", F.round(F.col("a")[0]["v"], 6).alias("w0"), F.round(F.col("a")[1]["v"], 6).alias("w1"), "n")


# ---- beliefs ----------------------------------------------------------------------------------------------

@query("evidence_loglik", sql(*PLANTED[:3], final="SELECT edge_id, abs_interval, round(l0, 6) AS l0, round(l1, 6) AS l1 FROM loglik"))
def evidence_loglik(spark, sf_dir):
    x = B.evidence(hourly_series(spark, sf_dir), planted_model(spark))
    return x.select("edge_id", "abs_interval", F.round(F.col("ll")[0], 6).alias("l0"), F.round(F.col("ll")[1], 6).alias("l1"))


@query("slot_prior", sql(COSTS, """marks AS (SELECT edge_id, hour(ts) AS h, CASE WHEN 2 * count(*) FILTER (WHERE cost >= 50) > count(*) THEN 1 ELSE 0 END AS x FROM costs GROUP BY ALL)""", final="""
SELECT e.edge_id, CAST(s AS INTEGER) AS slot, CASE WHEN coalesce(x, 0) = 0 THEN 0.98 ELSE 0.02 END::DOUBLE AS p0, CASE WHEN coalesce(x, 0) = 1 THEN 0.98 ELSE 0.02 END::DOUBLE AS p1
FROM (SELECT DISTINCT edge_id FROM costs) e CROSS JOIN range(24) b(s) LEFT JOIN marks m ON m.edge_id = e.edge_id AND m.h = s"""))
def slot_prior(spark, sf_dir):
    """Of the edges with events: an hour's default state is 1 if more than half of its costs are 50 or more, else (and without any) 0."""
    hours = T.event_costs(spark, sf_dir).groupBy("edge_id", F.hour("ts").alias("h")).agg((2 * F.count_if(F.col("cost") >= 50) > F.count("*")).alias("high"))
    high = hours.groupBy("edge_id").agg(F.collect_set(F.when(F.col("high"), F.col("h"))).alias("high"))
    state = F.transform(F.sequence(F.lit(0), F.lit(23)), lambda h: F.exists("high", lambda x: x == h).cast("int"))
    model = high.select("edge_id", state.alias("slot_state"), F.array(arr(0.9, 0.1), arr(0.1, 0.9)).alias("outputs"))
    return B.slot_prior(model, HOURLY.eps).select("edge_id", "slot", F.round(F.col("p")[0], 6).alias("p0"), F.round(F.col("p")[1], 6).alias("p1"))


@query("beliefs", sql(*PLANTED[:4], final="SELECT edge_id, abs_interval, slot, period_id, round(p0, 6) AS p0, round(1 - p0, 6) AS p1 FROM seen"))
def beliefs(spark, sf_dir):
    return planted_beliefs(spark, sf_dir).select("edge_id", "abs_interval", "slot", "period_id", F.round(F.col("p")[0], 6).alias("p0"), F.round(F.col("p")[1], 6).alias("p1"))


@query("beliefs_hard", sql(*PLANTED[:4], final="SELECT edge_id, abs_interval, CASE WHEN p0 >= 0.5 THEN 1.0 ELSE 0.0 END::DOUBLE AS p0, CASE WHEN p0 >= 0.5 THEN 0.0 ELSE 1.0 END::DOUBLE AS p1 FROM seen"))
def beliefs_hard(spark, sf_dir):
    return B.harden(planted_beliefs(spark, sf_dir)).select("edge_id", "abs_interval", F.col("p")[0].alias("p0"), F.col("p")[1].alias("p1"))


@query("initial_probs", sql(*PLANTED, final="SELECT edge_id, round(avg(p0), 6) AS t0, round(1 - avg(p0), 6) AS t1 FROM dense WHERE u % 24 = 0 GROUP BY edge_id"))
def initial_probs(spark, sf_dir):
    x = B.initial(planted_beliefs(spark, sf_dir), planted_model(spark), HOURLY.eps, 30)
    return x.select("edge_id", F.round(F.col("tau")[0], 6).alias("t0"), F.round(F.col("tau")[1], 6).alias("t1"))


# ---- transitions ------------------------------------------------------------------------------------------

def _configs(table: DataFrame) -> DataFrame:
    return X.config_rows(table).select("edge_id", "config", F.round("mass", 5).alias("mass"), F.round(F.col("next")[0], 6).alias("next0"))


@query("transitions_o0", sql(*PLANTED, final="SELECT b.edge_id, CAST(b.x AS VARCHAR) AS config, round(sum(b.p), 5) AS mass, round(sum(b.p * d.p0) / sum(b.p), 6) AS next0 FROM b JOIN dense d ON d.edge_id = b.edge_id AND d.u = b.u + 1 GROUP BY ALL"))
def transitions_o0(spark, sf_dir):
    return _configs(planted_table(spark, sf_dir, 0, "exact"))


@query("transitions_o1", sql(*NET, *PLANTED, O1, final="SELECT edge_id, config, round(mass, 5) AS mass, round(next0, 6) AS next0 FROM o1"))
def transitions_o1(spark, sf_dir):
    return _configs(planted_table(spark, sf_dir, 1, "exact"))


PRUNE = 0.01


@query("transitions_pruned", sql(*NET, *PLANTED, O1.replace("ON n.edge_id = g.edge_id AND n.pos = g.pos + 1 JOIN b ON b.edge_id = n.nbr AND b.u = g.u", f"ON n.edge_id = g.edge_id AND n.pos = g.pos + 1 JOIN b ON b.edge_id = n.nbr AND b.u = g.u WHERE g.w * b.p >= {PRUNE}").replace("WHERE n.pos = 1", f"WHERE n.pos = 1 AND b.p >= {PRUNE}"),
    final="SELECT edge_id, count(*) AS configs, round(sum(mass), 5) AS mass, round(1 - sum(mass) / 719, 6) AS dropped FROM o1 GROUP BY edge_id"))
def transitions_pruned(spark, sf_dir):
    t = X.learn(planted_beliefs(spark, sf_dir), planted_model(spark), N.nth_order(N.grid(spark, sf_dir), 1), HOURLY.but(prune=PRUNE), DAYS, "exact")
    return t.select("edge_id", F.size("configs").cast("bigint").alias("configs"), F.round(D.total(F.col("mass")), 5).alias("mass"), *r6("dropped"))


@query("pairwise_transitions", sql(*NET, *PLANTED, PAIRS, final="SELECT edge_id, nbr, prev, round(next0, 6) AS next0 FROM pairs"))
def pairwise_transitions(spark, sf_dir):
    return X.pair_rows(planted_table(spark, sf_dir, 1, "product")).select("edge_id", "nbr", "prev", F.round(F.col("next")[0], 6).alias("next0"))


@query("coupling_weights", sql(*NET, *PLANTED, PAIRS, *THETA, final="SELECT edge_id, nbr, round(th, 6) AS theta FROM theta"))
def coupling_weights(spark, sf_dir):
    return X.pair_rows(planted_table(spark, sf_dir, 1, "additive")).where("prev = 0").select("edge_id", "nbr", *r6("theta"))


MI = """joint AS (SELECT n.edge_id, n.nbr, b.x AS prev, sum(b.p * d.p0) / 719 AS j0, sum(b.p * (1 - d.p0)) / 719 AS j1
  FROM nb1 n JOIN b ON b.edge_id = n.nbr JOIN dense d ON d.edge_id = n.edge_id AND d.u = b.u + 1 GROUP BY ALL),
marg AS (SELECT *, sum(j0) OVER (PARTITION BY edge_id, nbr) AS a0, sum(j1) OVER (PARTITION BY edge_id, nbr) AS a1 FROM joint),
mi AS (SELECT edge_id, nbr, sum(j0 * ln(j0 / ((j0 + j1) * a0)) + j1 * ln(j1 / ((j0 + j1) * a1))) AS info FROM marg GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY edge_id ORDER BY CASE WHEN nbr = edge_id THEN 0 ELSE 1 END, round(info, 9) DESC, nbr) AS k FROM mi)"""


@query("thin_neighbors", sql(*NET, *PLANTED, MI, final="SELECT edge_id, nbr, round(info, 6) AS info FROM ranked WHERE k <= 3"))
def thin_neighbors(spark, sf_dir):
    t = X.learn(planted_beliefs(spark, sf_dir), planted_model(spark), N.nth_order(N.grid(spark, sf_dir), 1), HOURLY, DAYS, "product", thin=2)
    return X.pair_rows(t).where("prev = 0").select("edge_id", "nbr", *r6("info"))


@query("param_space", sql(*NET, final="SELECT edge_id, count(*) AS k, round(log10(2 + edge_id % 3) + sum(log10(2 + nbr % 3)), 6) AS log10_exact, CAST(sum((2 + edge_id % 3) * (2 + nbr % 3)) AS BIGINT) AS linear FROM nb1 GROUP BY edge_id"))
def param_space(spark, sf_dir):
    nb = N.first_order(N.grid(spark, sf_dir))
    counts = N.grid(spark, sf_dir).select("edge_id", (2 + F.col("edge_id") % 3).alias("states"))
    return X.parameter_space(nb, counts).select("edge_id", "k", *r6("log10_exact"), F.col("linear").cast("bigint").alias("linear"))


# ---- inference --------------------------------------------------------------------------------------------

def _now(spark, sf_dir) -> DataFrame:
    return I.at_interval(planted_beliefs(spark, sf_dir), planted_model(spark), LAST, HOURLY)


def _stepped(spark, sf_dir, order: int, mode: str, uniform: bool = False) -> DataFrame:
    t = planted_table(spark, sf_dir, order, mode)
    if uniform:
        t = t.withColumn("mode", F.lit("additive")).withColumn("theta", F.transform("nbrs", lambda _: 1.0 / F.size("nbrs")))
    return I.step(_now(spark, sf_dir), t, HOURLY)


def _p0(x: DataFrame) -> DataFrame:
    return x.select("edge_id", F.round(F.col("p")[0], 6).alias("p0"))


@query("infer_step_o0", sql(*PLANTED, "t AS (SELECT b.edge_id, b.x, sum(b.p * d.p0) / sum(b.p) AS next0 FROM b JOIN dense d ON d.edge_id = b.edge_id AND d.u = b.u + 1 GROUP BY ALL)", final=f"SELECT b.edge_id, round(sum(b.p * t.next0), 6) AS p0 FROM b JOIN t ON t.edge_id = b.edge_id AND t.x = b.x WHERE b.u = {LAST} GROUP BY b.edge_id"))
def infer_step_o0(spark, sf_dir):
    return _p0(_stepped(spark, sf_dir, 0, "exact"))


@query("infer_step_o1", sql(*NET, *PLANTED, O1, final=f"SELECT w.edge_id, round(sum(w.w * o.next0) / sum(w.w), 6) AS p0 FROM whole w JOIN o1 o ON o.edge_id = w.edge_id AND o.config = w.config WHERE w.u = {LAST} GROUP BY w.edge_id"))
def infer_step_o1(spark, sf_dir):
    return _p0(_stepped(spark, sf_dir, 1, "exact"))


@query("infer_step_additive", sql(*NET, *PLANTED, PAIRS, "k AS (SELECT edge_id, count(*) AS k FROM nb1 GROUP BY edge_id)", final=f"SELECT p.edge_id, round(sum(b.p * p.next0) / any_value(k.k), 6) AS p0 FROM pairs p JOIN b ON b.edge_id = p.nbr AND b.x = p.prev AND b.u = {LAST} JOIN k ON k.edge_id = p.edge_id GROUP BY p.edge_id"))
def infer_step_additive(spark, sf_dir):
    return _p0(_stepped(spark, sf_dir, 1, "product", uniform=True))


@query("product_form", sql(*NET, *PLANTED, PAIRS, "base AS (SELECT edge_id, avg(p0) AS b0 FROM dense WHERE u > 0 GROUP BY edge_id)",
    f"""lw AS (SELECT p.edge_id, p.nbr, sum(b.p * p.next0) AS l0, sum(b.p * (1 - p.next0)) AS l1 FROM pairs p JOIN b ON b.edge_id = p.nbr AND b.x = p.prev AND b.u = {LAST} GROUP BY ALL)""",
    final="SELECT l.edge_id, round(1 / (1 + exp(sum(ln(l1)) - sum(ln(l0)) - (count(*) - 1) * (ln(1 - any_value(b0)) - ln(any_value(b0))))), 6) AS p0 FROM lw l JOIN base USING (edge_id) GROUP BY l.edge_id"))
def product_form(spark, sf_dir):
    return _p0(_stepped(spark, sf_dir, 1, "product"))


_ROLL = ("""q AS MATERIALIZED (SELECT t.edge_id, t.nbr, t.th, max(CASE WHEN prev = 0 THEN next0 END) AS n0, max(CASE WHEN prev = 1 THEN next0 END) AS n1
  FROM theta t JOIN pairs p ON p.edge_id = t.edge_id AND p.nbr = t.nbr GROUP BY ALL)""", f"r0 AS (SELECT edge_id, p0 AS r FROM dense WHERE u = {LAST})",
    *[f"r{i + 1} AS (SELECT q.edge_id, sum(th * (r * n0 + (1 - r) * n1)) AS r FROM q JOIN r{i} ON r{i}.edge_id = q.nbr GROUP BY q.edge_id)" for i in range(3)])


@query("infer_roll3", sql(*NET, *PLANTED, PAIRS, *THETA, *_ROLL, final=" UNION ALL ".join(f"SELECT edge_id, {i} AS ahead, round(r, 6) AS p0 FROM r{i}" for i in (1, 2, 3))))
def infer_roll3(spark, sf_dir):
    t = materialize(planted_table(spark, sf_dir, 1, "additive"), "table")
    return I.roll(_now(spark, sf_dir), t, HOURLY, 3).select("edge_id", "ahead", F.round(F.col("p")[0], 6).alias("p0"))


#: Laws of order zero, by edge: the chance of state 0 after state 0 and after state 1.
_OWN = """own AS MATERIALIZED (SELECT b.edge_id, sum(CASE WHEN b.x = 0 THEN b.p * d.p0 END) / sum(CASE WHEN b.x = 0 THEN b.p END) AS n0,
  sum(CASE WHEN b.x = 1 THEN b.p * d.p0 END) / sum(CASE WHEN b.x = 1 THEN b.p END) AS n1 FROM b JOIN dense d ON d.edge_id = b.edge_id AND d.u = b.u + 1 GROUP BY b.edge_id)"""


@query("infer_cold", sql(*PLANTED, _OWN, "c0 AS (SELECT edge_id, avg(p0) AS r FROM dense WHERE u % 24 = 0 GROUP BY edge_id)",
    *[f"c{i + 1} AS (SELECT edge_id, r * n0 + (1 - r) * n1 AS r FROM c{i} JOIN own USING (edge_id))" for i in range(2)],
    final=" UNION ALL ".join(f"SELECT edge_id, {i} AS ahead, round(r, 6) AS p0 FROM c{i}" for i in range(3))))
def infer_cold(spark, sf_dir):
    t = materialize(planted_table(spark, sf_dir, 0, "exact"), "table")
    tau = B.initial(planted_beliefs(spark, sf_dir), planted_model(spark), HOURLY.eps, 30)
    return I.cold_start(tau, t, HOURLY, 2).select("edge_id", "ahead", F.round(F.col("p")[0], 6).alias("p0"))


def _filtered(i: int) -> str:
    """Belief of one interval: what was predicted, corrected by the evidence if there is any."""
    u = LAST - 3 + i
    told = f"SELECT CAST(e AS INTEGER) AS edge_id, {0.98 if u % 2 == 0 else 0.02} AS q FROM range(80) r(e)" if i == 0 else f"SELECT edge_id, r * n0 + (1 - r) * n1 AS q FROM f{i - 1} JOIN own USING (edge_id)"
    return f"""f{i} AS (SELECT t.edge_id, CASE WHEN l.l0 IS NULL THEN q ELSE 1 / (1 + exp(ln(1 - q) + l.l1 - ln(q) - l.l0)) END AS r
  FROM ({told}) t LEFT JOIN loglik l ON l.edge_id = t.edge_id AND l.abs_interval = {u})"""


@query("filter_forward", sql(*PLANTED, _OWN, *[_filtered(i) for i in range(4)],
    final=" UNION ALL ".join(f"SELECT edge_id, CAST({LAST - 3 + i} AS BIGINT) AS abs_interval, round(r, 6) AS p0 FROM f{i}" for i in range(4))))
def filter_forward(spark, sf_dir):
    t = materialize(planted_table(spark, sf_dir, 0, "exact"), "table")
    return I.forward(hourly_series(spark, sf_dir), planted_model(spark), t, HOURLY, LAST - 3, 4).select("edge_id", "abs_interval", F.round(F.col("p")[0], 6).alias("p0"))


@query("expected_cost", sql(*PLANTED[:4], final="SELECT edge_id, abs_interval, round(p0 * (0.9 * 20 + 0.1 * 80) + (1 - p0) * (0.1 * 20 + 0.9 * 80), 5) AS expected_cost, round(m * (225 + 400) + (1 - m) * (1600 + 6400) - (m * 20 + (1 - m) * 80) ** 2, 4) AS cost_variance FROM (SELECT *, p0 * 0.9 + (1 - p0) * 0.1 AS m FROM seen)"))
def expected_cost(spark, sf_dir):
    x = I.cost_distribution(planted_beliefs(spark, sf_dir), planted_model(spark))
    return x.select("edge_id", "abs_interval", F.round("expected_cost", 5).alias("expected_cost"), F.round("cost_variance", 4).alias("cost_variance"))


def _phi(z: str) -> str:
    """The rational approximation of the normal distribution function that the library uses."""
    t = f"(1 / (1 + 0.2316419 * abs({z})))"
    poly = f"{t} * (0.319381530 + {t} * (-0.356563782 + {t} * (1.781477937 + {t} * (-1.821255978 + {t} * 1.330274429))))"
    upper = f"(exp(-({z}) * ({z}) / 2) / sqrt(2 * pi()) * {poly})"
    return f"(CASE WHEN {z} >= 0 THEN 1 - {upper} ELSE {upper} END)"


_BELOW = f"(m * {_phi('(((lo + hi) / 2 - 20) / 15)')} + (1 - m) * {_phi('(((lo + hi) / 2 - 80) / 40)')} < q)"


@query("cost_quantile", sql(*PLANTED, f"""halves(edge_id, m, q, lo, hi, i) AS (
  SELECT edge_id, 0.1 + 0.8 * p0, q, -320.0::DOUBLE, 480.0::DOUBLE, 0 FROM dense CROSS JOIN (VALUES (0.5::DOUBLE), (0.9::DOUBLE)) v(q) WHERE u = {LAST}
  UNION ALL SELECT edge_id, m, q, CASE WHEN {_BELOW} THEN (lo + hi) / 2 ELSE lo END, CASE WHEN {_BELOW} THEN hi ELSE (lo + hi) / 2 END, i + 1 FROM halves WHERE i < 50)""",
    final="SELECT edge_id, max(CASE WHEN q = 0.5 THEN round((lo + hi) / 2, 4) END) AS median, max(CASE WHEN q = 0.9 THEN round((lo + hi) / 2, 4) END) AS p90 FROM halves WHERE i = 50 GROUP BY edge_id"))
def cost_quantile(spark, sf_dir):
    x = I.cost_distribution(_now(spark, sf_dir), planted_model(spark))
    return x.select("edge_id", F.round(I.quantile("dist", 0.5), 4).alias("median"), F.round(I.quantile("dist", 0.9), 4).alias("p90"))


# ---- the kernels that formulation runs, at fixed rounds --------------------------------------------------------

def per_edge(rows: DataFrame, run, schema: str) -> DataFrame:
    ship(rows.sparkSession)
    return rows.groupBy("edge_id").applyInPandas(run, schema)


def _em_start(name: str, source: str) -> tuple[str, ...]:
    """Two components from the halves of the mass of each group ``g`` of ``source`` (g, c, w)."""
    return (
        f"""{name}_s AS MATERIALIZED (SELECT *, sum(w) OVER (PARTITION BY g) AS n, sum(w * c) OVER (PARTITION BY g) / sum(w) OVER (PARTITION BY g) AS a,
  least(floor((sum(w) OVER (PARTITION BY g ORDER BY c) - 0.5 * w) / sum(w) OVER (PARTITION BY g) * 2), 1) AS part FROM {source})""",
        f"""{name}_0 AS MATERIALIZED (SELECT g, any_value(n) AS n, any_value(a) AS a, greatest(1e-4 * sum(w * (c - a) * (c - a)) / any_value(n), 1e-12) AS fl, sum(w * (c - a) * (c - a)) / any_value(n) AS pool,
  0.5 AS m0, 0.5 AS m1, sum(CASE WHEN part = 0 THEN w * c END) / sum(CASE WHEN part = 0 THEN w END) AS u0, sum(CASE WHEN part = 1 THEN w * c END) / sum(CASE WHEN part = 1 THEN w END) AS u1,
  greatest(sum(w * (c - a) * (c - a)) / any_value(n) / 4, greatest(1e-4 * sum(w * (c - a) * (c - a)) / any_value(n), 1e-12)) AS v0, greatest(sum(w * (c - a) * (c - a)) / any_value(n) / 4, 1e-12) AS v1 FROM {name}_s GROUP BY g)""",
    )


def _logit(c: str = "c") -> str:
    """Log odds of component 1 against component 0 at a cost."""
    return f"least(ln(m1) - ln(m0) - 0.5 * (ln(v1) - ln(v0)) - ({c} - u1) * ({c} - u1) / (2 * v1) + ({c} - u0) * ({c} - u0) / (2 * v0), 700)"


def _em_step(name: str, i: int) -> str:
    return f"""{name}_{i + 1} AS MATERIALIZED (SELECT g, any_value(n) AS n, any_value(a) AS a, any_value(fl) AS fl, any_value(pool) AS pool, sum(w * r0) / any_value(n) AS m0, sum(w * (1 - r0)) / any_value(n) AS m1,
  sum(w * r0 * c) / sum(w * r0) AS u0, sum(w * (1 - r0) * c) / sum(w * (1 - r0)) AS u1,
  greatest(sum(w * r0 * c * c) / sum(w * r0) - (sum(w * r0 * c) / sum(w * r0)) ** 2, any_value(fl)) AS v0,
  greatest(sum(w * (1 - r0) * c * c) / sum(w * (1 - r0)) - (sum(w * (1 - r0) * c) / sum(w * (1 - r0))) ** 2, any_value(fl)) AS v1
  FROM (SELECT e.*, s.c, s.w, 1 / (1 + exp({_logit("s.c")})) AS r0 FROM {name}_s s JOIN {name}_{i} e ON e.g = s.g) GROUP BY g)"""


def _em_sql(name: str, source: str, rounds: int) -> tuple[str, ...]:
    return (*_em_start(name, source), *[_em_step(name, i) for i in range(rounds)])


CELLS = "cells AS MATERIALIZED (SELECT edge_id AS g, cost AS c, count(*) AS w FROM costs GROUP BY ALL)"


@query("em_kernel_k2", sql(COSTS, CELLS, *_em_sql("k", "cells", 4), final="""
SELECT g AS edge_id, round(CASE WHEN u0 <= u1 THEN m0 ELSE m1 END, 5) AS m0, round(least(u0, u1), 4) AS u0, round(greatest(u0, u1), 4) AS u1,
  round(CASE WHEN u0 <= u1 THEN v0 ELSE v1 END, 3) AS v0, round(CASE WHEN u0 <= u1 THEN v1 ELSE v0 END, 3) AS v1 FROM k_4"""))
def em_kernel_k2(spark, sf_dir):
    """The mixture kernel of formulation, two components and four rounds from the halves of the mass."""
    p = HOURLY.but(em_iters=4, em_tol=0.0)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("c")
        m, mu, var, _ = K.em(part["c"].to_numpy(), part["w"].to_numpy(float), 2, p)
        return pd.DataFrame([(part["edge_id"].iloc[0], m[0], mu[0], mu[1], var[0], var[1])], columns=["edge_id", "m0", "u0", "u1", "v0", "v1"])

    x = per_edge(cells(spark, sf_dir), run, "edge_id int, m0 double, u0 double, u1 double, v0 double, v1 double")
    return x.select("edge_id", *[F.round(c, n).alias(c) for c, n in (("m0", 5), ("u0", 4), ("u1", 4), ("v0", 3), ("v1", 3))])


CV = 3
_FOLDS = ("dealt AS MATERIALIZED (SELECT edge_id, cost, (row_number() OVER (PARTITION BY edge_id ORDER BY cost, rec_id) - 1) % 3 AS fold FROM costs)",
    "rest AS MATERIALIZED (SELECT d.edge_id * 3 + f.f AS g, d.cost AS c, count(*) AS w FROM dealt d JOIN range(3) f(f) ON d.fold <> f.f GROUP BY ALL)")
_DENSITY = lambda i: f"(m{i} * exp(-(cost - u{i}) * (cost - u{i}) / (2 * v{i})) / sqrt(2 * pi() * v{i}))"


@query("cv_kernel", sql(COSTS, *_FOLDS, *_em_sql("k", "rest", CV), f"""scores AS (
  SELECT d.edge_id, sum(-0.5 * (ln(2 * pi() * greatest(pool, fl)) + (cost - a) * (cost - a) / greatest(pool, fl))) AS s1, sum(ln({_DENSITY(0)} + {_DENSITY(1)})) AS s2
  FROM dealt d JOIN k_{CV} e ON e.g = d.edge_id * 3 + d.fold GROUP BY d.edge_id)""",
    final="SELECT edge_id, round(s1, 4) AS score1, round(s2, 4) AS score2, CASE WHEN s2 > s1 THEN 2 ELSE 1 END AS k FROM scores"))
def cv_kernel(spark, sf_dir):
    """Held-out scores of one and two components over three folds of the sorted records, and the count chosen, by the kernel of formulation."""
    p = HOURLY.but(em_iters=CV, em_tol=0.0, folds=3, fold_rule="sorted", k_mix_max=2)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("c")
        m, _, _, curve = K.choose_mixture(part["c"].to_numpy(), part["w"].to_numpy(np.int64), p)
        return pd.DataFrame([(part["edge_id"].iloc[0], *curve, len(m))], columns=["edge_id", "score1", "score2", "k"])

    x = per_edge(cells(spark, sf_dir), run, "edge_id int, score1 double, score2 double, k int")
    return x.select("edge_id", F.round("score1", 4).alias("score1"), F.round("score2", 4).alias("score2"), "k")


#: Simpson's rule on 65 nodes between the outermost eight deviations of the planted Gaussians.
SIMPSON = (*SLOT3, f"""allw AS MATERIALIZED (SELECT CAST(e.e AS INTEGER) AS edge_id, CAST(s.s AS INTEGER) AS slot, coalesce(w.m0, 0.6) AS m0, coalesce(w.n, 0) AS n FROM range(80) e(e) CROSS JOIN range(24) s(s) LEFT JOIN w3 w ON w.edge_id = e.e AND w.slot = s.s WHERE e.e IN (SELECT edge_id FROM costs)),
steps AS MATERIALIZED (SELECT *, lag(m0) OVER (PARTITION BY edge_id ORDER BY slot) AS b0 FROM allw),
nodes AS MATERIALIZED (SELECT i, -240.0 + 10 * i AS c, CASE WHEN i IN (0, 64) THEN 1 WHEN i % 2 = 1 THEN 4 ELSE 2 END * 10.0 / 3 AS h FROM range(65) r(i)),
divs AS MATERIALIZED (SELECT edge_id, slot, m0, n, CASE WHEN b0 IS NULL OR b0 = m0 THEN 0.0 ELSE greatest(0.0, (SELECT sum(h * {_G('b0')} * (ln({_G('b0')}) - ln({_G('m0')}))) FROM nodes)) END AS d FROM steps),
pts AS MATERIALIZED (SELECT edge_id, slot, n, m0 AS w0, 1 - m0 AS w1, CASE WHEN max(d) OVER (PARTITION BY edge_id) > 0 THEN d / max(d) OVER (PARTITION BY edge_id) ELSE 0 END AS kl FROM divs)""")
KERNEL = HOURLY.but(em_iters=3, em_tol=0.0, kl_nodes=65)
PLANTED_MIX = (np.array([0.6, 0.4]), np.array([20.0, 80.0]), np.array([225.0, 1600.0]))


@query("points_kernel", sql(*SIMPSON, final="SELECT edge_id, slot, round(w0, 6) AS w0, round(kl, 5) AS kl, CAST(n > 5 AS INTEGER) AS fitted FROM pts"))
def points_kernel(spark, sf_dir):
    """Slot points by the kernel of formulation on the planted Gaussians: three rounds of re-weighting, Simpson's rule, unit scaling."""
    def run(part: pd.DataFrame) -> pd.DataFrame:
        w, kl, fitted = K.slot_points(S.slots_of(part), *PLANTED_MIX, KERNEL)
        return pd.DataFrame({"edge_id": part["edge_id"].iloc[0], "slot": range(24), "w0": w[:, 0], "kl": kl, "fitted": fitted.astype(int)})

    x = per_edge(L.compact(hourly_series(spark, sf_dir)).select("edge_id", "slot", "hist"), run, "edge_id int, slot int, w0 double, kl double, fitted int")
    return x.select("edge_id", "slot", F.round("w0", 6).alias("w0"), F.round("kl", 5).alias("kl"), "fitted")


_KGAP = f"({LAM * 0.6} * (p.w0 - c.w0) ** 2 + {LAM * 0.4} * (p.w1 - c.w1) ** 2 + {1 - LAM} * (p.kl - c.kl) ** 2)"


def _farthest() -> tuple[str, ...]:
    return (
        "mid AS (SELECT edge_id, avg(w0) AS w0, avg(w1) AS w1, avg(kl) AS kl FROM pts GROUP BY edge_id)",
        f"one AS MATERIALIZED (SELECT p.* FROM pts p JOIN mid c ON c.edge_id = p.edge_id QUALIFY row_number() OVER (PARTITION BY p.edge_id ORDER BY round({_KGAP}, 12), p.slot) = 1)",
        f"two AS MATERIALIZED (SELECT p.* FROM pts p JOIN one c ON c.edge_id = p.edge_id QUALIFY row_number() OVER (PARTITION BY p.edge_id ORDER BY round({_KGAP}, 12) DESC, p.slot) = 1)",
        "c0 AS (SELECT edge_id, 0 AS cluster, w0, w1, kl FROM one UNION ALL SELECT edge_id, 1, w0, w1, kl FROM two)",
        *[f"""a{i} AS MATERIALIZED (SELECT p.*, c.cluster FROM pts p JOIN c{i} c ON c.edge_id = p.edge_id QUALIFY row_number() OVER (PARTITION BY p.edge_id, p.slot ORDER BY {_KGAP}, c.cluster) = 1),
c{i + 1} AS MATERIALIZED (SELECT edge_id, cluster, avg(w0) AS w0, avg(w1) AS w1, avg(kl) AS kl FROM a{i} GROUP BY ALL)""" for i in range(2)],
    )


@query("states_kernel", sql(*SIMPSON, *_farthest(), "obj AS (SELECT p.edge_id, sum(" + _KGAP + ") AS o FROM a1 p JOIN c2 c ON c.edge_id = p.edge_id AND c.cluster = p.cluster GROUP BY p.edge_id)",
    final="""SELECT edge_id, CAST(dense_rank() OVER (PARTITION BY edge_id ORDER BY cluster) - 1 AS INTEGER) AS cluster, n, w0, kl, objective FROM (
  SELECT edge_id, cluster, count(*) AS n, round(avg(w0), 5) AS w0, round(avg(kl), 5) AS kl, round(any_value(o), 5) AS objective FROM a1 JOIN obj USING (edge_id) GROUP BY ALL)"""))
def states_kernel(spark, sf_dir):
    """Two states from slot points by the weighted clustering kernel of formulation: farthest-first start, two rounds."""
    scale = np.append(LAM * PLANTED_MIX[0], 1 - LAM)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        w, kl, _ = K.slot_points(S.slots_of(part), *PLANTED_MIX, KERNEL)
        label, centre, total = K.kmeans(np.column_stack((w, kl)), 2, scale, rounds=2)
        used = np.unique(label)
        return pd.DataFrame({"edge_id": part["edge_id"].iloc[0], "cluster": range(len(used)), "n": np.bincount(label, minlength=2)[used], "w0": centre[used, 0], "kl": centre[used, 2], "objective": total})

    x = per_edge(L.compact(hourly_series(spark, sf_dir)).select("edge_id", "slot", "hist"), run, "edge_id int, cluster int, n bigint, w0 double, kl double, objective double")
    return x.select("edge_id", "cluster", "n", *[F.round(c, 5).alias(c) for c in ("w0", "kl", "objective")])


# ---- learned forms ----------------------------------------------------------------------------------------

def learned(spark, sf_dir) -> DataFrame:
    return materialize(S.formulate(L.compact(hourly_series(spark, sf_dir)), HOURLY.but(k_mix_max=4, s_max=6, folds=5)), "model")


@query("mixtures")
def mixtures(spark, sf_dir):
    return S.mixtures(learned(spark, sf_dir))


@query("cv_curve")
def cv_curve(spark, sf_dir):
    return S.cv_curve(learned(spark, sf_dir))


@query("slot_points")
def slot_points(spark, sf_dir):
    return S.slot_points(learned(spark, sf_dir))


@query("state_sets")
def state_sets(spark, sf_dir):
    return S.state_sets(learned(spark, sf_dir))


@query("state_cardinality")
def state_cardinality(spark, sf_dir):
    return S.cardinality(learned(spark, sf_dir))


@query("abl_slot_mixture")
def abl_slot_mixture(spark, sf_dir):
    return S.per_slot_mixture(L.compact(hourly_series(spark, sf_dir)).where("n > 5"), HOURLY)


@query("kmeans_costs")
def kmeans_costs(spark, sf_dir):
    """(edge_id, k, mu): fixed-k mixtures started from K-means, the simple way when k is known."""
    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("c")
        m, mu, var, _ = K.em(part["c"].to_numpy(), part["w"].to_numpy(float), 3, HOURLY, start="kmeans")
        return pd.DataFrame({"edge_id": part["edge_id"].iloc[0], "k": range(3), "m": m, "mu": mu, "var": var})

    return per_edge(cells(spark, sf_dir), run, "edge_id int, k int, m double, mu double, var double")


VECTORS = "v AS MATERIALIZED (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE embedding IS NOT NULL)"


def _vector_round(i: int) -> str:
    return f"""va{i} AS MATERIALIZED (SELECT v.vec_id, v.label, v.e, arg_min(c.cluster, list_distance(v.e, c.e)) AS cluster FROM v CROSS JOIN vc{i} c GROUP BY ALL),
vc{i + 1} AS MATERIALIZED (SELECT cluster, list(m ORDER BY d) AS e FROM (SELECT cluster, d, avg(x) AS m FROM (SELECT cluster, unnest(e) AS x, generate_subscripts(e, 1) AS d FROM va{i}) GROUP BY ALL) GROUP BY cluster)"""


@query("kmeans_embeddings", sql(VECTORS, "vc0 AS MATERIALIZED (SELECT CAST(vec_id AS INTEGER) AS cluster, e FROM v WHERE vec_id < 10)", *[_vector_round(i) for i in range(3)], final="SELECT cluster, label, count(*) AS n FROM va2 GROUP BY ALL"))
def kmeans_embeddings(spark, sf_dir):
    """(cluster, label, n): clusters of all vectors after two rounds of distributed K-means from the first ten."""
    e = read_table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"), "label").where("v is not null")
    starts = e.where("vec_id < 10").select(F.col("vec_id").cast("int").alias("cluster"), "v")
    return S.kmeans_vectors(e, starts, 2).groupBy("cluster", "label").agg(F.count("*").alias("n"))
