"""The experiment workloads on the given tables, and the whole pipeline they share.

Each returns tidy rows: setting columns, measures. Losses of the model stand beside those of the slot mean (X1), the
independent model (X2), the cluster chain (X3) and the edge mean (X6): costs of the given events are near i.i.d., so a gain
over X1 alone says nothing about learned dynamics; claims about coupling are tested on planted data.

Settings that need models of their own run in one job: an edge id is ``setting * STRIDE + edge``, so every step sees one larger network
of separate copies. Settings that differ in the weight of the distances share mixtures and slot points.
"""

from __future__ import annotations

import datetime
import time
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.config import HOURLY, LANES, ModelParams
from roadstate.functions import density as D
from roadstate.operators import baselines as B
from roadstate.operators import beliefs as BL
from roadstate.operators import inference as I
from roadstate.operators import metrics as M
from roadstate.operators import network as N
from roadstate.operators import routing
from roadstate.operators import states as S
from roadstate.operators import timeline as L
from roadstate.operators import transitions as X
from roadstate.plans.basics import chain_round, reach
from roadstate.plans.sqltext import COSTS, NET, O1, PLANTED, SERIES, assigned, sql
from roadstate.runtime import materialize, read_table, shared_dir
from roadstate.sources import tables as T
from roadstate.streaming import online

Q: dict = {}
O: dict[str, str] = {}
#: Mixtures and states of the workloads, which fit hundreds of models: fewer components and folds than the defaults.
QUICK = {"k_mix_max": 4, "s_max": 6, "folds": 5, "em_iters": 60}
#: Distance between the edge ids of two settings.
STRIDE = 10_000
#: Clusters of the cluster chain.
CHAIN = 3
Span = tuple[int, int]


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


@dataclass
class Learned:
    """What one training run leaves: tables in the shared folder, the series' training and test parts and the seconds of its phases."""

    old: DataFrame
    asked: DataFrame
    model: DataFrame
    beliefs: DataFrame
    seconds: dict[str, float]


def series_of(records: DataFrame, p: ModelParams) -> DataFrame:
    return materialize(L.sparse_series(L.assign(records, p), p), "series")


def fit(series: DataFrame, p: ModelParams, train: Span, test: Span | None = None, sweep: list[ModelParams] | None = None) -> Learned:
    """A model of the training periods and beliefs of the training and test periods under it; ``sweep`` for settings that share a mixture."""
    old, asked = (series.where(F.col("period_id").between(*(x or train))) for x in (train, test))
    return learned(old, asked, old.unionByName(asked) if test else old, p, sweep)


def fit_spans(series: DataFrame, p: ModelParams, spans: list[tuple[Span, Span]]) -> Learned:
    """Models of many training spans at once, setting ``i`` under edge ids from ``i * STRIDE`` on."""
    rows = series.sparkSession.createDataFrame([(i, *a, *b) for i, (a, b) in enumerate(spans)], "k int, a int, b int, c int, d int")
    x = series.join(F.broadcast(rows), F.col("period_id").between(F.col("a"), F.col("b")) | F.col("period_id").between(F.col("c"), F.col("d")))
    x = materialize(x.withColumn("edge_id", (F.col("edge_id") + F.col("k") * STRIDE).cast("int")), "spans")
    part = lambda a, b: x.where(F.col("period_id").between(F.col(a), F.col(b))).select(*series.columns)
    return learned(part("a", "b"), part("c", "d"), x.select(*series.columns), p)


def learned(old: DataFrame, asked: DataFrame, both: DataFrame, p: ModelParams, sweep: list[ModelParams] | None = None) -> Learned:
    clock = time.time()
    model = materialize(S.formulate(L.compact(old), p, sweep, STRIDE), "model")
    formed = time.time()
    if sweep:
        old, asked, both = (spread(x, len(sweep), "edge_id") for x in (old, asked, both))
    beliefs = materialize(BL.estimate(both, model, p.eps), "beliefs")
    return Learned(old, asked, model, beliefs, {"formulation": formed - clock, "beliefs": time.time() - formed})


def spread(rows: DataFrame, settings: int, *ids: str) -> DataFrame:
    """``rows`` once per setting, its id columns moved by the setting's stride."""
    x = rows.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(settings - 1))))
    return x.select(*[(F.col(c) + F.col("_k") * STRIDE).cast("int").alias(c) if c in ids else F.col(c) for c in rows.columns])


def setting_of(column: str = "edge_id"):
    return F.floor(F.col(column) / STRIDE).cast("int")


def predict(
    found: Learned, nbrs: DataFrame, p: ModelParams, train: Span, test: Span, mode: str = "auto", thin: int | None = None,
    spans: list[tuple[Span, Span]] | None = None, chain: DataFrame | None = None,
) -> DataFrame:
    """The test intervals with costs: truth, the model's estimate, the baselines', and what the audit needs.

    ``chain`` is the cluster chain's prediction where it is at hand.
    """
    told = X.learn_predict(found.beliefs, found.model, nbrs, p, train, test, mode, thin, spans, STRIDE)
    costs = told.join(found.model.select("edge_id", "outputs", "mu", F.col("seconds").alias("form_s")), "edge_id")
    cost = lambda q: D.expected_cost(F.col(q), F.col("outputs"), F.col("mu"))
    costs = costs.select("edge_id", "abs_interval", cost("p").alias("estimate"), cost("alone").alias("independent"), "backoff", "dropped", "form_s", "learn_s", "infer_s")
    asked = found.asked.select("edge_id", "abs_interval", "slot", "period_id", (F.col("total") / F.col("n")).alias("truth"))
    rows = asked.join(costs, ["edge_id", "abs_interval"], "left").join(B.edge_mean(found.old), "edge_id", "left")
    means = found.old.groupBy("edge_id", "slot").agg((F.sum("total") / F.sum("n")).alias("own_slot"))
    rows = rows.join(means, ["edge_id", "slot"], "left").withColumn("slot_mean", F.coalesce("own_slot", "edge_mean"))
    chain = B.cluster_predict(found.old, found.asked, CHAIN) if chain is None else chain
    return rows.join(chain.withColumnRenamed("estimate", "chain"), ["edge_id", "abs_interval"], "left")


def losses(rows: DataFrame, *by: str) -> DataFrame:
    """(by, model, x1, x2, x3, x6, edges, ratios): overall losses, each the unweighted mean over edges, over the intervals that have a model."""
    rows = rows.where("estimate is not null")
    square = lambda c: F.avg((F.col(c) - F.col("truth")) ** 2)
    named = {"model": "estimate", "x1": "slot_mean", "x2": "independent", "x3": "chain", "x6": "edge_mean"}
    edge = rows.groupBy("edge_id", *by).agg(*[square(c).alias(k) for k, c in named.items()])
    out = edge.groupBy(*by).agg(*[F.avg(k).alias(k) for k in named], F.count("*").alias("edges"))
    for k in ("x1", "x2", "x3", "x6"):
        out = out.withColumn(f"ratio_{k}", F.try_divide("model", k))
    return out


def audit(rows: DataFrame, *by: str) -> DataFrame:
    """What stands behind a loss: intervals asked for, shares that each method answers itself, mass lost by pruning and back-off."""
    share = lambda c, name: F.avg(c.cast("double")).alias(name)
    return rows.groupBy(*by).agg(
        F.count("*").alias("asked"), share(F.col("estimate").isNotNull(), "modelled"), share(F.col("own_slot").isNotNull(), "slot_covered"),
        share(F.coalesce("chained", F.lit(False)), "chained"), F.avg("backoff").alias("backoff"), F.max("dropped").alias("dropped"),
    )


def seconds(rows: DataFrame, *by: str) -> DataFrame:
    """(by, form_s, learn_s, infer_s, s_per_interval): seconds of formulation, learning and inference over the edges, as measured inside their groups."""
    edge = rows.where("estimate is not null").groupBy("edge_id", *by).agg(F.max("form_s").alias("f"), F.max("learn_s").alias("l"), F.max("infer_s").alias("i"), F.count("*").alias("n"))
    return edge.groupBy(*by).agg(F.sum("f").alias("form_s"), F.sum("l").alias("learn_s"), F.sum("i").alias("infer_s"), F.avg("l").alias("learn_s_per_edge"), F.try_divide(F.sum("i"), F.sum("n")).alias("s_per_interval"))


def stack(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def tagged(rows: DataFrame, **tags) -> DataFrame:
    return rows.select(*[F.lit(v).alias(k) for k, v in tags.items()], "*")


TRAIN, TEST = (0, 14), (15, 29)
#: Interval lengths and weights of the sweep.
ALPHAS, LAMBDAS = (15, 30, 60), tuple(i / 10 for i in range(11))


def events_run(spark: SparkSession, sf_dir: str, p: ModelParams, kind: str = "time", order: int = 1, mode: str = "auto", found: Learned | None = None, thin: int | None = None) -> DataFrame:
    found = found or fit(series_of(T.event_costs(spark, sf_dir, kind), p), p, TRAIN, TEST)
    return predict(found, N.nth_order(N.grid(spark, sf_dir), order), p, TRAIN, TEST, mode, thin)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected cost of every grid edge in the interval after the last: formulation, learning, one step."""
    p = HOURLY.but(**QUICK)
    found = fit(series_of(T.event_costs(spark, sf_dir), p), p, (0, 29))
    nbrs = N.first_order(N.grid(spark, sf_dir)).join(found.model.select("edge_id"), "edge_id", "left_semi")
    table = X.learn(found.beliefs, found.model, nbrs, p, (0, 29), "additive")
    now = I.at_interval(found.beliefs, found.model, 30 * 24 - 1, p)
    told = I.cost_distribution(I.step(now, table, p), found.model)
    return told.select("edge_id", F.lit(30 * 24).cast("bigint").alias("target_interval"), "expected_cost", "cost_variance", "dist")


@query("edge_weights")
def edge_weights(spark, sf_dir):
    """The flagship result, written as a weight table and read back."""
    target = f"{shared_dir(spark)}/roadstate/edge-weights-{uuid.uuid4().hex}"
    I.update_weights(flagship(spark, sf_dir), target)
    return spark.read.parquet(target).select("edge_id", "expected_cost", "cost_variance", F.col("target_interval").cast("bigint").alias("target_interval"))


def sweep_rows(spark: SparkSession, sf_dir: str, kind: str, alpha: int, lams: tuple[float, ...] = LAMBDAS) -> DataFrame:
    """Predictions of the additive model for every weight of the distances, edge ids by setting."""
    ps = [ModelParams(alpha=alpha, lam=lam, **QUICK) for lam in lams]
    series = series_of(T.event_costs(spark, sf_dir, kind), ps[0])
    found = fit(series, ps[0], TRAIN, TEST, ps)
    nbrs = spread(N.first_order(N.grid(spark, sf_dir)), len(ps), "edge_id", "nbr")
    chain = B.cluster_predict(*(series.where(F.col("period_id").between(*x)) for x in (TRAIN, TEST)), CHAIN)
    return predict(found, nbrs, ps[0], TRAIN, TEST, "additive", chain=spread(chain, len(ps), "edge_id"))


@query("w2_alpha_lambda")
def w2_alpha_lambda(spark, sf_dir):
    """Loss ratios by interval length, weight of the distances and kind of cost."""
    out = []
    for kind in ("time", "emission"):
        for alpha in ALPHAS:
            rows = losses(sweep_rows(spark, sf_dir, kind, alpha).withColumn("k", setting_of()), "k")
            out.append(tagged(rows, cost_kind=kind, alpha=alpha).withColumn("lam", F.col("k") / 10).drop("k"))
    return materialize(stack(out), "w2")


@query("loss_ratio")
def loss_ratio(spark, sf_dir):
    return losses(events_run(spark, sf_dir, ModelParams(alpha=60, **QUICK)))


@query("audit")
def audit_query(spark, sf_dir):
    """Coverage, back-off and pruned mass behind ``loss_ratio``, with a pruned exact table."""
    return audit(events_run(spark, sf_dir, ModelParams(alpha=60, prune=1e-4, **QUICK), mode="exact"))


@query("w3_hourly")
def w3_hourly(spark, sf_dir):
    """Losses by hour of day at the published interval length, for both kinds of cost."""
    p = ModelParams(alpha=15, **QUICK)
    out = [tagged(losses(events_run(spark, sf_dir, p, kind, mode="additive").withColumn("hour", M.hour_of(p)), "hour"), cost_kind=kind) for kind in ("time", "emission")]
    return materialize(stack(out), "w3").orderBy("cost_kind", "hour")


@query("w4_efficiency")
def w4_efficiency(spark, sf_dir):
    """Seconds of formulation, beliefs, learning with inference, and inference per test interval, by alpha: of the job, and summed over edges."""
    out = []
    for alpha in ALPHAS:
        p = ModelParams(alpha=alpha, **QUICK)
        found = fit(series_of(T.event_costs(spark, sf_dir), p), p, TRAIN, TEST)
        clock = time.time()
        rows = materialize(events_run(spark, sf_dir, p, found=found, mode="additive"), "predicted")
        took, n = time.time() - clock, found.asked.count()
        tags = {"alpha": alpha, "formulation_s": found.seconds["formulation"], "beliefs_s": found.seconds["beliefs"], "learn_infer_s": took, "test_intervals": n}
        out.append(tagged(seconds(rows).withColumnsRenamed({"form_s": "edges_form_s", "learn_s": "edges_learn_s", "infer_s": "edges_infer_s"}), **tags))
    return materialize(stack(out), "w4")


# ---- lanes by month ---------------------------------------------------------------------------------------

#: Months of the year of the monthly experiments and the weekly periods in which they begin (from 1995-01-02).
MONTHS = [(1996, m) for m in range(4, 13)] + [(1997, m) for m in range(1, 4)]


def first_week(year: int, month: int) -> int:
    return -(-(datetime.date(year, month, 1) - datetime.date(1995, 1, 2)).days // 7)


WEEKS = [first_week(y, m) for y, m in MONTHS] + [first_week(1997, 4)]


def month_span(a: int, b: int) -> tuple[int, int]:
    """Weekly periods of months ``a`` to ``b`` (0-based, inclusive)."""
    return WEEKS[a], WEEKS[b + 1] - 1


def lanes(spark, sf_dir, kind: str = "quantity") -> tuple[ModelParams, DataFrame, DataFrame]:
    p = LANES.but(**QUICK)
    x = L.sparse_series(L.assign(T.lane_costs(spark, sf_dir, kind), p), p).where(F.col("period_id").between(WEEKS[0], WEEKS[-1] - 1))
    return p, materialize(x, "lane-series"), materialize(N.first_order(N.lane_edges(read_table(spark, sf_dir, "region"))), "lane-nbrs")


def lane_settings(spark, sf_dir, settings: list[tuple[dict, Span, Span]], label: str) -> DataFrame:
    """Losses and seconds of every setting (tags, training months, test months), for both kinds of cost, one job a kind."""
    tags = spark.createDataFrame([(i, *t.values()) for i, (t, _, _) in enumerate(settings)], ["k", *settings[0][0]])
    spans = [(month_span(*a), month_span(*b)) for _, a, b in settings]
    out = []
    for kind in ("quantity", "price"):
        p, series, nbrs = lanes(spark, sf_dir, kind)
        found = fit_spans(series, p, spans)
        rows = predict(found, spread(nbrs, len(spans), "edge_id", "nbr"), p, *spans[0], mode="additive", spans=spans)
        rows = materialize(rows.withColumn("k", setting_of()), "predicted")
        both = losses(rows, "k").join(seconds(rows, "k").select("k", (F.col("form_s") + F.col("learn_s")).alias("training_s")), "k")
        out.append(tagged(both.join(F.broadcast(tags.withColumn("k", F.col("k").cast("int"))), "k").drop("k"), cost_kind=kind))
    return materialize(stack(out), label)


def w5_settings() -> list:
    return [({"months": i}, (0, i - 1), (i, 11)) for i in range(1, 12)]


@query("w5_training_size")
def w5_training_size(spark, sf_dir):
    """Losses on the months after the training months, by their number."""
    return lane_settings(spark, sf_dir, w5_settings(), "w5")


@query("w6_small_training")
def w6_small_training(spark, sf_dir):
    """Losses of a model of the first month on all that follow."""
    return lane_settings(spark, sf_dir, w5_settings()[:1], "w6")


def w7_settings() -> list:
    policies = lambda m: (("cumulative", (0, m - 1)), ("last_two", (m - 2, m - 1)), ("static", (0, 1)))
    return [({"policy": name, "month": m}, span, (m, m)) for m in range(2, 12) for name, span in policies(m)]


@query("w7_policies")
def w7_policies(spark, sf_dir):
    """Loss and training seconds per test month: cumulative, last two months, static first two."""
    return lane_settings(spark, sf_dir, w7_settings(), "w7")


def w8_settings() -> list:
    seasons = lambda m: (("summer", (2, 3)), ("winter", (8, 9)), ("last_two", (m - 2, m - 1)))
    return [({"season": name, "month": m}, span, (m, m)) for m in range(12) for name, span in seasons(m) if span[0] >= 0]


@query("w8_seasons")
def w8_seasons(spark, sf_dir):
    """Models of June-July, of December-January, and of the two months before (from the third month on), per test month."""
    return lane_settings(spark, sf_dir, w8_settings(), "w8")


# ---- orders -----------------------------------------------------------------------------------------------

@query("w9_neighborhood_growth", sql(*NET, reach(10), "near AS (SELECT edge_id, nbr, min(d) AS d FROM reach GROUP BY ALL)", final="""
SELECT CAST(ord AS INTEGER) AS ord, avg(k) AS avg_size, CAST(max(k) AS BIGINT) AS max_size FROM (
  SELECT o.ord, n.edge_id, count(*) AS k FROM range(11) o(ord) JOIN near n ON n.d <= o.ord GROUP BY ALL) GROUP BY ord"""))
def w9_neighborhood_growth(spark, sf_dir):
    return N.cardinality(N.grid(spark, sf_dir), range(11))


@query("w9_multi_state")
def w9_multi_state(spark, sf_dir):
    """Neighborhood sizes by order over the edges of two states or more."""
    p = ModelParams(alpha=60, **QUICK)
    found = fit(series_of(T.event_costs(spark, sf_dir), p), p, TRAIN)
    return N.cardinality(N.grid(spark, sf_dir), range(11), materialize(S.multi_state_edges(found.model), "edges"))


def multi_state(found: Learned, most: int | None = None, seed: int = 1) -> DataFrame:
    """Edges of two states or more; at most ``most`` of them in hash order (a sample that the workload states)."""
    edges = S.multi_state_edges(found.model)
    return edges if most is None else edges.orderBy(F.xxhash64("edge_id", F.lit(seed)), "edge_id").limit(most)


def by_order(spark, sf_dir, orders, mode_of, most: int | None, thin_of=lambda n: None) -> DataFrame:
    """Losses and seconds by order, for both kinds of cost; one model a kind serves every order."""
    p = ModelParams(alpha=60, **(QUICK | {"s_max": 3}))
    grid = materialize(N.grid(spark, sf_dir), "grid")
    near = materialize(N.distances(grid, orders[-1], cut=True), "distances")
    out = []
    for kind in ("time", "emission"):
        found = fit(series_of(T.event_costs(spark, sf_dir, kind), p), p, TRAIN, TEST)
        chosen = materialize(multi_state(found, most), "edges")
        chain = materialize(B.cluster_predict(found.old, found.asked, CHAIN), "chain")
        for n in orders:
            mode, prune = mode_of(n)
            nbrs = near.where(F.col("d") <= n).select("edge_id", "nbr").join(chosen, "edge_id", "left_semi")
            rows = predict(found, nbrs, p.but(prune=prune), TRAIN, TEST, mode, thin_of(n), chain=chain).join(chosen, "edge_id", "left_semi")
            rows = materialize(rows.withColumn("ord", F.lit(n)), "order")
            out.append(tagged(losses(rows, "ord").join(seconds(rows, "ord").select("ord", "learn_s_per_edge", "s_per_interval"), "ord").join(audit(rows, "ord").select("ord", "backoff", "dropped"), "ord"), cost_kind=kind))
    return materialize(stack(out), "orders")


@query("w10_order_sweep")
def w10_order_sweep(spark, sf_dir):
    """Exact laws by order on 50 multi-state edges, pruned beyond order one and thinned to the eight best neighbors beyond that."""
    rows = by_order(spark, sf_dir, range(5), lambda n: ("exact", 0.0 if n <= 1 else 1e-4), 50, lambda n: None if n <= 1 else 8)
    base = rows.where("ord = 0").select("cost_kind", F.col("model").alias("m0"))
    return rows.join(F.broadcast(base), "cost_kind").withColumn("couple_ratio", F.col("model") / F.col("m0")).drop("m0")  # a row a kind


@query("w11_approx_sweep")
def w11_approx_sweep(spark, sf_dir):
    """Additive laws by order on all multi-state edges."""
    rows = by_order(spark, sf_dir, range(1, 11), lambda n: ("additive", 0.0), None)
    base = rows.where("ord = 1").select("cost_kind", F.col("model").alias("m1"))
    return rows.join(F.broadcast(base), "cost_kind").withColumn("approx_ratio", F.col("model") / F.col("m1")).drop("m1")  # a row a kind


@query("couple_ratio")
def couple_ratio(spark, sf_dir):
    return w10_order_sweep(spark, sf_dir).select("cost_kind", "ord", "couple_ratio")


@query("approx_ratio")
def approx_ratio(spark, sf_dir):
    return w11_approx_sweep(spark, sf_dir).select("cost_kind", "ord", "approx_ratio")


@query("cluster_chain_loss", sql(COSTS, assigned(60, 360, 1200), SERIES, """pts AS (SELECT edge_id, abs_interval, total / n AS y FROM series WHERE period_id < 15),
s0 AS (SELECT edge_id, CAST(i AS INTEGER) AS cluster, min(y) + (max(y) - min(y)) * (i + 0.5) / 3 AS y FROM pts CROSS JOIN range(3) r(i) GROUP BY edge_id, i)""", *[chain_round(i) for i in range(6)], """
chain AS (SELECT edge_id, prev, next, count(*) AS n FROM (
  SELECT edge_id, cluster AS prev, lead(cluster) OVER w AS next, lead(abs_interval) OVER w - abs_interval AS gap FROM c5 WHERE k = 1 WINDOW w AS (PARTITION BY edge_id ORDER BY abs_interval)) WHERE gap = 1 GROUP BY ALL),
laws AS (SELECT c.edge_id, c.prev, sum(c.n * s.y) / sum(c.n) AS e FROM chain c JOIN s5 s ON s.edge_id = c.edge_id AND s.cluster = c.next GROUP BY ALL),
test AS (SELECT edge_id, abs_interval, total / n AS y FROM series WHERE period_id >= 15),
named AS (SELECT t.*, c.cluster, row_number() OVER (PARTITION BY t.edge_id, t.abs_interval ORDER BY (t.y - c.y) * (t.y - c.y), c.cluster) AS k FROM test t JOIN s5 c ON c.edge_id = t.edge_id),
told AS (SELECT n.edge_id, n.abs_interval + 1 AS abs_interval, l.e FROM named n JOIN laws l ON l.edge_id = n.edge_id AND l.prev = n.cluster WHERE n.k = 1),
em AS (SELECT edge_id, sum(total) / sum(n) AS m FROM series WHERE period_id < 15 GROUP BY edge_id),
gaps AS (SELECT t.edge_id, avg((coalesce(o.e, em.m) - t.y) ** 2) AS loss FROM test t LEFT JOIN told o ON o.edge_id = t.edge_id AND o.abs_interval = t.abs_interval LEFT JOIN em ON em.edge_id = t.edge_id GROUP BY t.edge_id)""",
    final="SELECT round(avg(loss), 4) AS loss, count(*) AS edges FROM gaps"))
def cluster_chain_loss(spark, sf_dir):
    """Overall loss of the cluster chain (X3) on the test intervals."""
    p = ModelParams(alpha=60)
    series = materialize(L.sparse_series(L.assign(T.event_costs(spark, sf_dir), p), p), "series")
    train, test = B.split(series, p, 15)
    rows = M.test_intervals(test).join(B.cluster_predict(train, test, 3), ["edge_id", "abs_interval"])
    return M.overall_loss(M.edge_loss(rows)).select(F.round("loss", 4).alias("loss"), "edges")


@query("w12_showcase")
def w12_showcase(spark, sf_dir):
    """State formulation of the busiest edge: mixture, score curve, states."""
    records = T.event_costs(spark, sf_dir)
    top = records.groupBy("edge_id").count().orderBy(F.desc("count"), "edge_id").limit(1)
    p = HOURLY
    x = records.join(F.broadcast(top.select("edge_id")), "edge_id")
    return S.formulate(L.compact(L.sparse_series(L.assign(x, p), p)), p)


def day_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(edge_id, target_interval, expected_cost, eco_cost): inferred weights for the 24 hours after the last day's intervals."""
    last = 30 * 24 - 1
    out = []
    for kind in ("time", "emission"):
        p = HOURLY.but(**QUICK)
        found = fit(series_of(T.event_costs(spark, sf_dir, kind), p), p, (0, 29))
        nbrs = N.first_order(N.grid(spark, sf_dir)).join(found.model.select("edge_id"), "edge_id", "left_semi")
        table = materialize(X.learn(found.beliefs, found.model, nbrs, p, (0, 29), "additive"), "table")
        out.append(online.weights_between(found.beliefs, found.model, table, last - 23, last, p).select("edge_id", "target_interval", "expected_cost"))
    x = out[0].join(out[1].withColumnRenamed("expected_cost", "eco_cost"), ["edge_id", "target_interval"])
    return materialize(x.withColumn("target_interval", F.col("target_interval") - (last - 22)), "weights")


def _routes(spark, sf_dir, kind):
    return routing.shortest(N.grid(spark, sf_dir), day_weights(spark, sf_dir), 0, 0.0, 60.0, kind)


@query("route_time")
def route_time(spark, sf_dir):
    """Earliest arrivals from vertex 0 over the inferred weights of the day's hours."""
    return _routes(spark, sf_dir, "time")


@query("route_eco")
def route_eco(spark, sf_dir):
    """Least emissions from vertex 0 over the inferred weights of the day's hours."""
    return _routes(spark, sf_dir, "eco")


# ---- the planted model, against SQL ---------------------------------------------------------------------------

def _planted_sql() -> str:
    o1 = O1.replace("AND d.u = g.u + 1 GROUP BY ALL", "AND d.u = g.u + 1 WHERE g.u < 359 GROUP BY ALL")
    own = """own AS MATERIALIZED (SELECT b.edge_id, b.x, sum(b.p * d.p0) / sum(b.p) AS next0 FROM b JOIN dense d ON d.edge_id = b.edge_id AND d.u = b.u + 1 WHERE b.u < 359 GROUP BY ALL),
tau AS (SELECT edge_id, avg(p0) AS q FROM dense WHERE u < 360 AND u % 24 = 0 GROUP BY edge_id),
told AS (SELECT w.edge_id, w.u + 1 AS u, 1 AS ord, sum(w.w * o.next0) / sum(w.w) AS q FROM whole w JOIN o1 o ON o.edge_id = w.edge_id AND o.config = w.config WHERE w.u >= 360 AND w.u < 719 GROUP BY ALL
  UNION ALL SELECT b.edge_id, b.u + 1, 0, sum(b.p * o.next0) FROM b JOIN own o ON o.edge_id = b.edge_id AND o.x = b.x WHERE b.u >= 360 AND b.u < 719 GROUP BY ALL
  UNION ALL SELECT edge_id, 360, k, q FROM tau CROSS JOIN (VALUES (0), (1)) v(k)),
truths AS (SELECT edge_id, abs_interval AS u, slot, avg(cost) AS t FROM assigned WHERE period_id >= 15 GROUP BY ALL),
em AS (SELECT edge_id, avg(cost) AS x6 FROM assigned WHERE period_id < 15 GROUP BY edge_id),
sm AS (SELECT edge_id, slot, avg(cost) AS x1 FROM assigned WHERE period_id < 15 GROUP BY ALL),
gaps AS (SELECT t.edge_id, o.ord, avg((o.q * 26 + (1 - o.q) * 74 - t.t) ** 2) AS m, avg((z.q * 26 + (1 - z.q) * 74 - t.t) ** 2) AS x2, avg((coalesce(sm.x1, em.x6) - t.t) ** 2) AS x1, avg((em.x6 - t.t) ** 2) AS x6
  FROM truths t JOIN told o ON o.edge_id = t.edge_id AND o.u = t.u JOIN told z ON z.edge_id = t.edge_id AND z.u = t.u AND z.ord = 0
  LEFT JOIN em ON em.edge_id = t.edge_id LEFT JOIN sm ON sm.edge_id = t.edge_id AND sm.slot = t.slot GROUP BY ALL)"""
    return sql(*NET, *PLANTED, o1, own, final="""SELECT ord, round(avg(m), 4) AS model, round(avg(x1), 4) AS x1, round(avg(x2), 4) AS x2, round(avg(x6), 4) AS x6, count(*) AS edges,
  round(avg(m) / avg(x1), 6) AS ratio_x1, round(avg(m) / avg(x2), 6) AS ratio_x2, round(avg(m) / avg(x6), 6) AS ratio_x6 FROM gaps GROUP BY ord""")


@query("planted_loss", _planted_sql())
def planted_loss(spark, sf_dir):
    """Losses and ratios of the exact laws of order 0 and 1 on the planted model: learning, inference and measures against SQL."""
    from roadstate.plans.modelq import planted_model

    series = series_of(T.event_costs(spark, sf_dir), HOURLY)
    model = materialize(planted_model(spark).withColumn("seconds", F.lit(0.0)), "model")
    old, asked = (series.where(F.col("period_id").between(*x)) for x in (TRAIN, TEST))
    found = Learned(old, asked, model, materialize(BL.estimate(series, model, HOURLY.eps), "beliefs"), {})
    grid = N.grid(spark, sf_dir)
    chain = asked.select("edge_id", "abs_interval", F.lit(0.0).alias("estimate"), F.lit(False).alias("chained"))
    out = [tagged(losses(predict(found, N.nth_order(grid, n), HOURLY, TRAIN, TEST, "exact", chain=chain)), ord=n) for n in (0, 1)]
    x = stack(out)
    return x.select("ord", "edges", *[F.round(c, 4).alias(c) for c in ("model", "x1", "x2", "x6")], *[F.round(c, 6).alias(c) for c in ("ratio_x1", "ratio_x2", "ratio_x6")])
