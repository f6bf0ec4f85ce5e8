"""Queries of the network, the timeline, the baselines and the measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.config import ModelParams
from roadstate.operators import baselines as B
from roadstate.operators import metrics as M
from roadstate.operators import network as N
from roadstate.operators import timeline as L
from roadstate.plans.sqltext import COSTS, EDGES, NB1, NET, SERIES, VERTICES, assigned, sql
from roadstate.runtime import read_table
from roadstate.sources import positions as P
from roadstate.sources import tables as T

DAY = ModelParams(alpha=60, period=(0, 1440))
HOURS = ModelParams(alpha=60)  # 06-20 h
TEST_DAY = 15  # days 1-15 train
Q: dict = {}
O: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


def r6(*names: str):
    return [F.round(n, 6).alias(n) for n in names]


def series(spark: SparkSession, sf_dir: str, p: ModelParams, kind: str = "time") -> DataFrame:
    return L.sparse_series(L.assign(T.event_costs(spark, sf_dir, kind), p), p)


# ---- network ----------------------------------------------------------------------------------------------

@query("net_edges", sql(VERTICES, EDGES, final="SELECT edge_id, CAST(src AS INTEGER) AS src, CAST(dst AS INTEGER) AS dst FROM edges"))
def net_edges(spark, sf_dir):
    return N.grid(spark, sf_dir)


@query("lane_edges", "SELECT CAST(row_number() OVER (ORDER BY a.r_regionkey, b.r_regionkey) - 1 AS INTEGER) AS edge_id, CAST(a.r_regionkey AS INTEGER) AS src, CAST(b.r_regionkey AS INTEGER) AS dst FROM region a JOIN region b ON a.r_regionkey <> b.r_regionkey")
def lane_edges(spark, sf_dir):
    return N.lane_edges(read_table(spark, sf_dir, "region"))


@query("nbr_first", sql(*NET, final="SELECT edge_id, nbr FROM nb1"))
def nbr_first(spark, sf_dir):
    return N.first_order(N.grid(spark, sf_dir))


def reach(n: int) -> str:
    return f"""reach(edge_id, nbr, d) AS (SELECT edge_id, edge_id, 0 FROM edges UNION SELECT r.edge_id, b.nbr, r.d + 1 FROM reach r JOIN nb1 b ON b.edge_id = r.nbr WHERE r.d < {n})"""


@query("nbr_order2", sql(*NET, reach(2), final="SELECT DISTINCT edge_id, nbr FROM reach"))
def nbr_order2(spark, sf_dir):
    return N.nth_order(N.grid(spark, sf_dir), 2)


@query("nbr_order3", sql(*NET, reach(3), final="SELECT DISTINCT edge_id, nbr FROM reach"))
def nbr_order3(spark, sf_dir):
    return N.nth_order(N.grid(spark, sf_dir), 3)


@query("nbr_dependents", sql(*NET, final="SELECT nbr AS edge_id, string_agg(CAST(edge_id AS VARCHAR), ',' ORDER BY edge_id) AS readers FROM nb1 GROUP BY nbr"))
def nbr_dependents(spark, sf_dir):
    d = N.dependents(N.first_order(N.grid(spark, sf_dir)))
    return d.select("edge_id", F.array_join(F.col("readers").cast("array<string>"), ",").alias("readers"))


@query("card_by_order", sql(*NET, reach(4), "near AS (SELECT edge_id, nbr, min(d) AS d FROM reach GROUP BY ALL)", final="""
SELECT CAST(ord AS INTEGER) AS ord, avg(k) AS avg_size, CAST(max(k) AS BIGINT) AS max_size FROM (
  SELECT o.ord, n.edge_id, count(*) AS k FROM range(5) o(ord) JOIN near n ON n.d <= o.ord GROUP BY ALL) GROUP BY ord"""))
def card_by_order(spark, sf_dir):
    return N.cardinality(N.grid(spark, sf_dir), range(5))


# ---- timeline ---------------------------------------------------------------------------------------------

def _intervals(alpha: int):
    p = ModelParams(alpha=alpha)

    def f(spark, sf_dir):
        return L.assign(T.event_costs(spark, sf_dir), p).select("rec_id", "edge_id", "abs_interval", "slot", "period_id")

    query(f"intervals_{alpha}", sql(COSTS, assigned(alpha, 360, 1200), final="SELECT rec_id, edge_id, abs_interval, slot, period_id FROM assigned"))(f)


for _a in (15, 30, 60):
    _intervals(_a)


@query("sparse_series", sql(COSTS, assigned(60), final="SELECT edge_id, abs_interval, slot, period_id, cost AS c, count(*) AS w FROM assigned GROUP BY ALL"))
def sparse_series(spark, sf_dir):
    return series(spark, sf_dir, DAY).select("edge_id", "abs_interval", "slot", "period_id", F.explode("hist").alias("h")).select("edge_id", "abs_interval", "slot", "period_id", "h.c", "h.w")


@query("dense_series", sql(VERTICES, EDGES, COSTS, assigned(60), final="""
SELECT e.edge_id, CAST(u.u AS BIGINT) AS abs_interval, count(a.cost) AS n FROM edges e CROSS JOIN range(48) u(u)
LEFT JOIN assigned a ON a.edge_id = e.edge_id AND a.abs_interval = u.u GROUP BY ALL"""))
def dense_series(spark, sf_dir):
    return L.densify(series(spark, sf_dir, DAY), N.grid(spark, sf_dir), 0, 47)


@query("compact_series", sql(COSTS, assigned(60), final="SELECT edge_id, slot, cost AS c, count(*) AS w FROM assigned GROUP BY ALL"))
def compact_series(spark, sf_dir):
    return L.compact(series(spark, sf_dir, DAY)).select("edge_id", "slot", F.explode("hist").alias("h")).select("edge_id", "slot", "h.c", "h.w")


def _sparse(alpha: int) -> str:
    return f"""SELECT {alpha} AS alpha, count(*) AS filled, CAST({80 * 30 * 840 // alpha} AS BIGINT) AS possible, round(1 - count(*) / {80 * 30 * 840 // alpha}.0, 6) AS sparsity
FROM (SELECT DISTINCT edge_id, abs_interval FROM a{alpha})"""


@query("sparsity_by_alpha", sql(COSTS, *[assigned(a, 360, 1200, name=f"a{a}") for a in (15, 30, 60)], final=" UNION ALL ".join(_sparse(a) for a in (15, 30, 60))))
def sparsity_by_alpha(spark, sf_dir):
    costs = T.event_costs(spark, sf_dir)
    parts = []
    for a in (15, 30, 60):
        p = ModelParams(alpha=a)
        filled = L.assign(costs, p).select("edge_id", "abs_interval").distinct()
        parts.append(M.sparsity(filled, 80, 30, p))
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).select("alpha", "filled", "possible", *r6("sparsity"))


@query("busy_edges", sql(COSTS, final="SELECT edge_id, count(*) AS n FROM costs GROUP BY edge_id HAVING count(*) >= 100"))
def busy_edges(spark, sf_dir):
    return L.busy_edges(T.event_costs(spark, sf_dir), 100).groupBy("edge_id").agg(F.count("*").alias("n"))


@query("cost_share", sql(COSTS, final="""
SELECT edge_id, CAST(floor(cost / 10) * 10 AS DOUBLE) AS bar, round(100.0 * count(*) / sum(count(*)) OVER (PARTITION BY edge_id), 6) AS share FROM costs GROUP BY edge_id, floor(cost / 10)"""))
def cost_share(spark, sf_dir):
    return L.cost_share(T.event_costs(spark, sf_dir)).select("edge_id", "bar", *r6("share"))


@query("slot_profile", sql(COSTS, assigned(60), final="SELECT edge_id, slot, count(*) AS n, round(avg(cost), 6) AS mean_cost, round(stddev_pop(cost), 4) AS spread FROM assigned GROUP BY ALL"))
def slot_profile(spark, sf_dir):
    return L.slot_profile(series(spark, sf_dir, DAY)).select("edge_id", "slot", "n", *r6("mean_cost"), F.round("spread", 4).alias("spread"))


@query("traversal_time", """
WITH e AS (SELECT user_id AS trip_id, ts, CAST(event_id % 3 AS INTEGER) AS edge_id FROM events),
m AS (SELECT *, CASE WHEN edge_id = lag(edge_id) OVER (PARTITION BY trip_id ORDER BY ts, edge_id) THEN 0 ELSE 1 END AS f FROM e),
r AS (SELECT *, sum(f) OVER (PARTITION BY trip_id ORDER BY ts, edge_id ROWS UNBOUNDED PRECEDING) AS run FROM m)
SELECT edge_id, trip_id AS rec_id, count(*) AS positions, round((epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6, 6) AS cost FROM r GROUP BY edge_id, trip_id, run""")
def traversal_time(spark, sf_dir):
    e = T.events(spark, sf_dir).select(F.col("user_id").alias("trip_id"), "ts", (F.col("event_id") % 3).cast("int").alias("edge_id"))
    found = P.traversals(e)
    ends = found.withColumn("last", F.timestamp_micros(F.unix_micros("ts") + F.round(F.col("cost") * 1e6).cast("bigint")))
    # the number of positions of a traversal, by the range of its times
    n = ends.join(e, (e["trip_id"] == ends["rec_id"]) & (e["edge_id"] == ends["edge_id"]) & e["ts"].between(ends["ts"], ends["last"]))
    n = n.groupBy(ends["edge_id"], "rec_id", ends["ts"], "cost").agg(F.count("*").alias("positions"))
    return n.select("edge_id", "rec_id", "positions", *r6("cost"))


COEF_POS = [[-3.0, 0.3, -0.02, 0.001], [0.1, 0.02, 0.001, 0.0], [-0.002, 0.0005, 0.0, 0.0], [0.00001, 0.0, 0.0, 0.0]]
COEF_NEG = [[-3.2, -0.2, 0.01, 0.0], [0.08, -0.01, 0.0, 0.0], [-0.001, 0.0, 0.0, 0.0], [0.00001, 0.0, 0.0, 0.0]]


def _poly(c) -> str:
    return " + ".join(f"({x}) * pow(speed, {i}) * pow(accel, {j})" for i, row in enumerate(c) for j, x in enumerate(row))


@query("emission_cost", f"""
WITH p AS (SELECT event_id AS rec_id, (value % 30) AS speed, (event_id % 21 - 10) / 10.0 AS accel FROM events)
SELECT rec_id, round(exp(CASE WHEN accel >= 0 THEN {_poly(COEF_POS)} ELSE {_poly(COEF_NEG)} END), 6) AS rate FROM p""")
def emission_cost(spark, sf_dir):
    e = T.events(spark, sf_dir).select(F.col("event_id").alias("rec_id"), (F.col("value") % 30).alias("speed"), ((F.col("event_id") % 21 - 10) / 10.0).alias("accel"))
    return P.emission(e, COEF_POS, COEF_NEG).select("rec_id", *r6("rate"))


@query("synthetic_traversals", f"""
WITH e AS (SELECT user_id AS trip_id, ts, CAST(event_id % 3 AS INTEGER) AS edge_id, value % 30 AS speed, (event_id % 21 - 10) / 10.0 AS accel FROM events),
m AS (SELECT *, exp(CASE WHEN accel >= 0 THEN {_poly(COEF_POS)} ELSE {_poly(COEF_NEG)} END) AS rate, CASE WHEN edge_id = lag(edge_id) OVER (PARTITION BY trip_id ORDER BY ts, edge_id) THEN 0 ELSE 1 END AS f FROM e),
r AS (SELECT *, sum(f) OVER (PARTITION BY trip_id ORDER BY ts, edge_id ROWS UNBOUNDED PRECEDING) AS run FROM m),
g AS (SELECT edge_id, trip_id AS rec_id, epoch_us(min(ts)) AS start, (epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6 AS seconds, sum(rate) AS emitted FROM r GROUP BY edge_id, trip_id, run)
SELECT edge_id, start, 'time' AS cost_kind, seconds AS cost, rec_id FROM g UNION ALL SELECT edge_id, start, 'emission', round(emitted, 4), rec_id FROM g""")
def synthetic_traversals(spark, sf_dir):
    """Travel times and emissions of the traversals of the users' events, taken as positions with speed and acceleration."""
    e = T.events(spark, sf_dir).select(
        F.col("user_id").alias("trip_id"), "ts", (F.col("event_id") % 3).cast("int").alias("edge_id"), (F.col("value") % 30).alias("speed"), ((F.col("event_id") % 21 - 10) / 10.0).alias("accel")
    )
    emitted = P.emission_records(P.emission(e, COEF_POS, COEF_NEG)).withColumn("cost", F.round("cost", 4))
    return P.traversals(e).unionByName(emitted).select("edge_id", F.unix_micros("ts").alias("start"), "cost_kind", "cost", "rec_id")


@query("sensor_records", "SELECT CAST(user_id % 80 AS INTEGER) AS edge_id, 'sensor' AS cost_kind, value AS cost, event_id AS rec_id FROM events WHERE event_type = (SELECT min(event_type) FROM events)")
def sensor_records(spark, sf_dir):
    e = T.events(spark, sf_dir)
    kind = e.agg(F.min("event_type").alias("event_type"))
    readings = e.join(F.broadcast(kind), "event_type").select((F.col("user_id") % 80).alias("sensor_edge"), "ts", F.col("value").alias("reading"), F.col("event_id").alias("rec_id"))
    return P.from_sensors(readings).drop("ts")


@query("snap_nearest", sql(VERTICES, EDGES, """mid AS (
  SELECT edge_id, (a.c + b.c) / 2.0 AS x, (a.r + b.r) / 2.0 AS y FROM edges JOIN vertices a ON a.v = src JOIN vertices b ON b.v = dst),
pts AS (SELECT event_id AS point_id, (event_id % 41) / 10.0 AS x, (event_id % 37) / 9.25 AS y FROM events)""", final="""
SELECT point_id, edge_id, round(gap2, 6) AS gap2 FROM (
  SELECT point_id, edge_id, gap2, row_number() OVER (PARTITION BY point_id ORDER BY gap2, edge_id) AS k
  FROM (SELECT p.point_id, m.edge_id, (p.x - m.x) * (p.x - m.x) + (p.y - m.y) * (p.y - m.y) AS gap2 FROM pts p JOIN mid m ON abs(p.x - m.x) <= 2 AND abs(p.y - m.y) <= 2)) WHERE k = 1"""))
def snap_nearest(spark, sf_dir):
    v = N.vertices(read_table(spark, sf_dir, "nation"))
    e = N.grid(spark, sf_dir)
    a, b = v.select(F.col("v").alias("src"), F.col("row").alias("r1"), F.col("col").alias("c1")), v.select(F.col("v").alias("dst"), F.col("row").alias("r2"), F.col("col").alias("c2"))
    mid = e.join(a, "src").join(b, "dst").select("edge_id", ((F.col("c1") + F.col("c2")) / 2.0).alias("x"), ((F.col("r1") + F.col("r2")) / 2.0).alias("y"))
    pts = T.events(spark, sf_dir).select(F.col("event_id").alias("point_id"), ((F.col("event_id") % 41) / 10.0).alias("x"), ((F.col("event_id") % 37) / 9.25).alias("y"))
    return P.snap(pts, mid).select("point_id", "edge_id", *r6("gap2"))


# ---- baselines and measures -------------------------------------------------------------------------------

TRAIN = "train AS (SELECT * FROM series WHERE period_id < 15), test AS (SELECT * FROM series WHERE period_id >= 15)"
EVAL = """slots AS (SELECT edge_id, slot, sum(total) / sum(n) AS sm FROM train GROUP BY ALL), means AS (SELECT edge_id, sum(total) / sum(n) AS em FROM train GROUP BY ALL),
told AS (SELECT t.edge_id, t.abs_interval, t.slot, t.total / t.n AS truth, coalesce(s.sm, m.em) AS estimate, m.em
  FROM test t LEFT JOIN slots s ON s.edge_id = t.edge_id AND s.slot = t.slot LEFT JOIN means m ON m.edge_id = t.edge_id)"""
BASE = (COSTS, assigned(60, 360, 1200), SERIES, TRAIN, EVAL)


def told(spark, sf_dir) -> DataFrame:
    train, test = B.split(series(spark, sf_dir, HOURS), HOURS, TEST_DAY)
    return B.slot_mean(train, M.test_intervals(test))


@query("baseline_slot_mean", sql(*BASE, final="SELECT edge_id, abs_interval, slot, round(truth, 6) AS truth, round(estimate, 6) AS estimate FROM told"))
def baseline_slot_mean(spark, sf_dir):
    return told(spark, sf_dir).select("edge_id", "abs_interval", "slot", *r6("truth", "estimate"))


@query("baseline_edge_mean", sql(*BASE, final="SELECT edge_id, round(em, 6) AS edge_mean FROM means"))
def baseline_edge_mean(spark, sf_dir):
    train, _ = B.split(series(spark, sf_dir, HOURS), HOURS, TEST_DAY)
    return B.edge_mean(train).select("edge_id", *r6("edge_mean"))


@query("test_intervals", sql(*BASE, final="SELECT edge_id, abs_interval, slot, round(total / n, 6) AS truth FROM test"))
def test_intervals(spark, sf_dir):
    return M.test_intervals(B.split(series(spark, sf_dir, HOURS), HOURS, TEST_DAY)[1]).select("edge_id", "abs_interval", "slot", *r6("truth"))


LOSS = "losses AS (SELECT edge_id, avg((estimate - truth) * (estimate - truth)) AS loss, count(*) AS n FROM told WHERE estimate IS NOT NULL GROUP BY edge_id)"


@query("edge_loss_baseline", sql(*BASE, LOSS, final="SELECT edge_id, round(loss, 4) AS loss, n FROM losses"))
def edge_loss_baseline(spark, sf_dir):
    return M.edge_loss(told(spark, sf_dir).where("estimate is not null")).select("edge_id", F.round("loss", 4).alias("loss"), "n")


@query("overall_loss_baseline", sql(*BASE, LOSS, final="SELECT round(avg(loss), 4) AS loss, count(*) AS edges FROM losses"))
def overall_loss_baseline(spark, sf_dir):
    return M.overall_loss(M.edge_loss(told(spark, sf_dir).where("estimate is not null"))).select(F.round("loss", 4).alias("loss"), "edges")


@query("hourly_loss_baseline", sql(*BASE, final="""
SELECT hour, round(avg(loss), 4) AS loss, count(*) AS edges FROM (
  SELECT edge_id, CAST(slot + 6 AS INTEGER) AS hour, avg((estimate - truth) * (estimate - truth)) AS loss FROM told WHERE estimate IS NOT NULL GROUP BY ALL) GROUP BY hour"""))
def hourly_loss_baseline(spark, sf_dir):
    return M.hourly_loss(told(spark, sf_dir).where("estimate is not null"), HOURS).select("hour", F.round("loss", 4).alias("loss"), "edges")


def chain_round(i: int) -> str:
    return f"""c{i} AS (SELECT p.edge_id, p.abs_interval, p.y, c.cluster, row_number() OVER (PARTITION BY p.edge_id, p.abs_interval ORDER BY (p.y - c.y) * (p.y - c.y), c.cluster) AS k FROM pts p JOIN s{i} c ON c.edge_id = p.edge_id),
s{i + 1} AS (SELECT edge_id, cluster, avg(y) AS y FROM c{i} WHERE k = 1 GROUP BY ALL)"""


@query("cluster_chain_counts", sql(COSTS, assigned(60, 360, 1200), SERIES, """pts AS (SELECT edge_id, abs_interval, total / n AS y FROM series WHERE period_id < 15),
s0 AS (SELECT edge_id, CAST(i AS INTEGER) AS cluster, min(y) + (max(y) - min(y)) * (i + 0.5) / 3 AS y FROM pts CROSS JOIN range(3) r(i) GROUP BY edge_id, i)""", *[chain_round(i) for i in range(4)], final="""
SELECT edge_id, prev, next, count(*) AS n FROM (
  SELECT edge_id, cluster AS prev, lead(cluster) OVER w AS next, lead(abs_interval) OVER w - abs_interval AS gap FROM c3 WHERE k = 1 WINDOW w AS (PARTITION BY edge_id ORDER BY abs_interval))
WHERE gap = 1 GROUP BY ALL"""))
def cluster_chain_counts(spark, sf_dir):
    return B.cluster_chain(B.split(series(spark, sf_dir, HOURS), HOURS, TEST_DAY)[0], 3, 3)
