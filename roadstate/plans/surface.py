"""Queries of the operators around the methods: joins, windows, sets, scalars, streaming windows in batch form."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadstate.functions import sqlfns
from roadstate.operators import metrics as M
from roadstate.operators import timeline as L
from roadstate.plans import basics
from roadstate.plans.basics import DAY, r6, series, told
from roadstate.plans.sqltext import COSTS, SERIES, assigned, sql
from roadstate.sources import tables as T

Q: dict = {}
O: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


def costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.event_costs(spark, sf_dir)


@query("scan_events", "SELECT event_id, user_id, event_type, value FROM events WHERE value > 100")
def scan_events(spark, sf_dir):
    return T.events(spark, sf_dir).where("value > 100").select("event_id", "user_id", "event_type", "value")


@query("period_filter", sql(COSTS, assigned(15, 360, 1200), final="SELECT edge_id, count(*) AS n FROM assigned GROUP BY edge_id"))
def period_filter(spark, sf_dir):
    return L.assign(costs(spark, sf_dir), DAY.but(alpha=15, period=(360, 1200))).groupBy("edge_id").agg(F.count("*").alias("n"))


LANES = """lanes AS (
  SELECT CAST(a.n_regionkey * 4 + b.n_regionkey - CASE WHEN b.n_regionkey > a.n_regionkey THEN 1 ELSE 0 END AS INTEGER) AS edge_id, l_shipdate AS ts, l_quantity AS cost
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  JOIN nation a ON s_nationkey = a.n_nationkey JOIN nation b ON c_nationkey = b.n_nationkey WHERE a.n_regionkey <> b.n_regionkey)"""


@query("lane_records", sql(LANES, final="SELECT edge_id, CAST(year(ts) * 100 + month(ts) AS INTEGER) AS ym, count(*) AS n, round(sum(cost), 4) AS total FROM lanes GROUP BY ALL"))
def lane_records(spark, sf_dir):
    x = T.lane_costs(spark, sf_dir)
    return x.groupBy("edge_id", (F.year("ts") * 100 + F.month("ts")).alias("ym")).agg(F.count("*").alias("n"), F.round(F.sum("cost"), 4).alias("total"))


@query("model_validity_join", sql(LANES, final="""
SELECT v.model_id, l.edge_id, count(*) AS n FROM lanes l JOIN (SELECT CAST(i AS INTEGER) AS model_id, DATE '1996-01-01' + INTERVAL (i) MONTH AS a, DATE '1996-01-01' + INTERVAL (i + 2) MONTH AS b FROM range(12) r(i)) v
ON l.ts >= v.a AND l.ts < v.b GROUP BY ALL"""))
def model_validity_join(spark, sf_dir):
    """Records with the models valid at their time: an equi-join on the months that a model covers, then the range."""
    v = spark.range(12).select(F.col("id").cast("int").alias("model_id"), F.add_months(F.lit("1996-01-01").cast("date"), F.col("id").cast("int")).alias("a"), F.add_months(F.lit("1996-01-01").cast("date"), F.col("id").cast("int") + 2).alias("b"))
    v = v.withColumn("ym", F.explode(F.transform(F.sequence(F.lit(0), F.lit(1)), lambda i: F.date_format(F.add_months("a", i), "yyyyMM"))))
    x = T.lane_costs(spark, sf_dir).withColumn("ym", F.date_format("ts", "yyyyMM"))
    return x.join(F.broadcast(v), "ym").where("ts >= a and ts < b").groupBy("model_id", "edge_id").agg(F.count("*").alias("n"))


@query("asof_latest", sql(COSTS, final="""
SELECT q.edge_id, q.t, x.rec_id, round(x.cost, 6) AS cost FROM (SELECT CAST(e AS INTEGER) AS edge_id, TIMESTAMP '2024-01-03' + INTERVAL (d * 2) DAY AS t FROM range(80) a(e) CROSS JOIN range(10) b(d)) q
ASOF JOIN costs x ON x.edge_id = q.edge_id AND x.ts <= q.t"""))
def asof_latest(spark, sf_dir):
    """The latest record at or before each asked time: one sort of both together, the last record carried on."""
    q = spark.range(80).select(F.col("id").cast("int").alias("edge_id"), F.explode(F.sequence(F.lit(0), F.lit(9))).alias("d"))
    q = q.select("edge_id", F.expr("timestamp'2024-01-03 00:00:00' + make_dt_interval(d * 2)").alias("ts"), F.lit(None).cast("struct<rec_id:bigint,cost:double>").alias("x"), F.lit(1).alias("ask"))
    both = costs(spark, sf_dir).select("edge_id", "ts", F.struct("rec_id", "cost").alias("x"), F.lit(0).alias("ask")).unionByName(q)
    last = F.last("x", ignorenulls=True).over(Window.partitionBy("edge_id").orderBy("ts", "ask").rowsBetween(Window.unboundedPreceding, 0))
    rows = both.withColumn("x", last).where("ask = 1 and x is not null")
    return rows.select("edge_id", F.col("ts").cast("timestamp_ntz").alias("t"), "x.rec_id", F.round("x.cost", 6).alias("cost"))


@query("idle_edges", sql(COSTS, assigned(60), final="SELECT CAST(e AS INTEGER) AS edge_id, CAST(u AS BIGINT) AS abs_interval FROM range(80) a(e) CROSS JOIN range(24) b(u) WHERE NOT EXISTS (SELECT 1 FROM assigned s WHERE s.edge_id = e AND s.abs_interval = u)"))
def idle_edges(spark, sf_dir):
    grid = spark.range(80).select(F.col("id").cast("int").alias("edge_id"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(23).cast("bigint"))).alias("abs_interval"))
    return grid.join(series(spark, sf_dir, DAY), ["edge_id", "abs_interval"], "left_anti")


@query("agg_costs", sql(COSTS, final="SELECT edge_id, count(*) AS n, count(DISTINCT CAST(floor(cost) AS BIGINT)) AS whole, round(sum(cost), 4) AS total, round(min(cost), 6) AS lo, round(max(cost), 6) AS hi FROM costs GROUP BY edge_id"))
def agg_costs(spark, sf_dir):
    return costs(spark, sf_dir).groupBy("edge_id").agg(F.count("*").alias("n"), F.countDistinct(F.floor("cost")).alias("whole"), F.round(F.sum("cost"), 4).alias("total"), F.round(F.min("cost"), 6).alias("lo"), F.round(F.max("cost"), 6).alias("hi"))


@query("loss_rollup", sql(*basics.BASE, final="""
SELECT edge_id, CAST(slot + 6 AS INTEGER) AS hour, round(avg((estimate - truth) * (estimate - truth)), 4) AS loss, count(*) AS n FROM told WHERE estimate IS NOT NULL
GROUP BY ROLLUP (edge_id, CAST(slot + 6 AS INTEGER))"""))
def loss_rollup(spark, sf_dir):
    x = told(spark, sf_dir).where("estimate is not null").withColumn("hour", M.hour_of(basics.HOURS)).withColumn("e", (F.col("estimate") - F.col("truth")) ** 2)
    return x.rollup("edge_id", "hour").agg(F.round(F.avg("e"), 4).alias("loss"), F.count("*").alias("n"))


@query("loss_cube", sql(*basics.BASE, final="SELECT CAST(edge_id % 4 AS INTEGER) AS part, CAST(slot + 6 AS INTEGER) AS hour, count(*) AS n FROM told GROUP BY CUBE (CAST(edge_id % 4 AS INTEGER), CAST(slot + 6 AS INTEGER))"))
def loss_cube(spark, sf_dir):
    x = told(spark, sf_dir).select((F.col("edge_id") % 4).alias("part"), M.hour_of(basics.HOURS).alias("hour"))
    return x.cube("part", "hour").agg(F.count("*").alias("n"))


@query("lag_pairs", sql(COSTS, assigned(60), SERIES, final="""
SELECT edge_id, abs_interval, round(y, 6) AS y, round(before, 6) AS before, k, q FROM (
  SELECT edge_id, abs_interval, total / n AS y, lag(total / n) OVER w AS before, abs_interval - lag(abs_interval) OVER w AS gap, CAST(row_number() OVER w AS INTEGER) AS k, CAST(ntile(4) OVER w AS INTEGER) AS q
  FROM series WINDOW w AS (PARTITION BY edge_id ORDER BY abs_interval)) WHERE gap = 1"""))
def lag_pairs(spark, sf_dir):
    w = Window.partitionBy("edge_id").orderBy("abs_interval")
    y = F.col("total") / F.col("n")
    x = series(spark, sf_dir, DAY).select("edge_id", "abs_interval", y.alias("y"))
    x = x.select("*", F.lag("y").over(w).alias("before"), (F.col("abs_interval") - F.lag("abs_interval").over(w)).alias("gap"), F.row_number().over(w).alias("k"), F.ntile(4).over(w).alias("q"))
    return x.where("gap = 1").select("edge_id", "abs_interval", *r6("y", "before"), "k", "q")


@query("moving_avg", sql(COSTS, assigned(60), SERIES, final="""
SELECT edge_id, abs_interval, round(avg(total / n) OVER (PARTITION BY edge_id ORDER BY abs_interval ROWS 2 PRECEDING), 6) AS last3,
  CAST(sum(n) OVER (PARTITION BY edge_id ORDER BY abs_interval RANGE BETWEEN 23 PRECEDING AND CURRENT ROW) AS BIGINT) AS day_n FROM series"""))
def moving_avg(spark, sf_dir):
    w = Window.partitionBy("edge_id").orderBy("abs_interval")
    x = series(spark, sf_dir, DAY)
    return x.select("edge_id", "abs_interval", F.round(F.avg(F.col("total") / F.col("n")).over(w.rowsBetween(-2, 0)), 6).alias("last3"), F.sum("n").over(w.rangeBetween(-23, 0)).alias("day_n"))


@query("topk_busy", sql(COSTS, final="SELECT edge_id, count(*) AS n, arg_max(rec_id, ts) AS latest FROM costs GROUP BY edge_id ORDER BY n DESC, edge_id LIMIT 10"))
def topk_busy(spark, sf_dir):
    return costs(spark, sf_dir).groupBy("edge_id").agg(F.count("*").alias("n"), F.max_by("rec_id", "ts").alias("latest")).orderBy(F.desc("n"), "edge_id").limit(10)


@query("edge_set_ops", sql(COSTS, assigned(60), """a AS (SELECT DISTINCT edge_id FROM assigned WHERE period_id < 2), b AS (SELECT DISTINCT edge_id FROM assigned WHERE period_id BETWEEN 2 AND 3)""", final="""
SELECT 'both' AS part, edge_id FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'first', edge_id FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'any', edge_id FROM (SELECT * FROM a UNION SELECT * FROM b)"""))
def edge_set_ops(spark, sf_dir):
    x = L.assign(costs(spark, sf_dir), DAY)
    a, b = x.where("period_id < 2").select("edge_id").distinct(), x.where("period_id between 2 and 3").select("edge_id").distinct()
    tag = lambda name, d: d.select(F.lit(name).alias("part"), "edge_id")
    return tag("both", a.intersect(b)).unionByName(tag("first", a.exceptAll(b))).unionByName(tag("any", a.unionByName(b).distinct()))


@query("math_fns", "SELECT event_id, round(exp(-value / 100), 9) AS e, round(ln(value + 1), 9) AS l, round(sqrt(value), 9) AS s, CAST(floor(value) AS BIGINT) AS f, event_id % 7 AS m, greatest(value, 50.0) AS g FROM events")
def math_fns(spark, sf_dir):
    e = T.events(spark, sf_dir)
    v = F.col("value")
    return e.select("event_id", F.round(F.exp(-v / 100), 9).alias("e"), F.round(F.log(v + 1), 9).alias("l"), F.round(F.sqrt(v), 9).alias("s"), F.floor(v).alias("f"), F.pmod("event_id", F.lit(7)).cast("bigint").alias("m"), F.greatest(v, F.lit(50.0)).alias("g"))


@query("date_fns", "SELECT event_id, CAST(hour(ts) AS INTEGER) AS h, CAST(month(ts) AS INTEGER) AS mo, CAST(isodow(ts) AS INTEGER) AS dow, epoch(date_trunc('hour', ts))::BIGINT AS hour_start, strftime(ts + INTERVAL 15 MINUTE, '%Y-%m-%d %H:%M') AS later FROM events")
def date_fns(spark, sf_dir):
    e = T.events(spark, sf_dir)
    return e.select("event_id", F.hour("ts").alias("h"), F.month("ts").alias("mo"), (F.weekday("ts") + 1).alias("dow"), F.unix_timestamp(F.date_trunc("hour", "ts")).alias("hour_start"), F.date_format(F.expr("ts + interval 15 minutes"), "yyyy-MM-dd HH:mm").alias("later"))


@query("array_fns", sql(COSTS, final="""
SELECT edge_id, CAST(len(a) AS INTEGER) AS n, round(list_sum(list_transform(a, lambda x: x * 2)), 4) AS doubled, CAST(len(list_filter(a, lambda x: x > 50)) AS INTEGER) AS over50, round(a[1], 6) AS least
FROM (SELECT edge_id, list_sort(list(cost)) AS a FROM costs GROUP BY edge_id)"""))
def array_fns(spark, sf_dir):
    x = costs(spark, sf_dir).groupBy("edge_id").agg(F.array_sort(F.collect_list("cost")).alias("a"))
    return x.select("edge_id", F.size("a").alias("n"), F.round(F.aggregate(F.transform("a", lambda v: v * 2), F.lit(0.0), lambda s, v: s + v), 4).alias("doubled"), F.size(F.filter("a", lambda v: v > 50)).alias("over50"), F.round(F.col("a")[0], 6).alias("least"))


@query("json_cost", "SELECT event_id AS rec_id, CAST(user_id % 80 AS INTEGER) AS edge_id, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS cost, 'edge-' || lpad(CAST(user_id % 80 AS VARCHAR), 3, '0') AS label FROM events")
def json_cost(spark, sf_dir):
    x = T.event_costs(spark, sf_dir, "emission")
    return x.select("rec_id", "edge_id", "cost", F.format_string("edge-%03d", "edge_id").alias("label"))


@query("approx_quantile")
def approx_quantile(spark, sf_dir):
    return costs(spark, sf_dir).groupBy("edge_id").agg(F.approx_count_distinct("cost").alias("distinct_costs"), F.percentile_approx("cost", [0.25, 0.5, 0.75], 1000).alias("quartiles"))


@query("win_tumbling", "SELECT CAST(user_id % 80 AS INTEGER) AS edge_id, (epoch_us(ts) // 3600000000) * 3600 AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def win_tumbling(spark, sf_dir):
    x = costs(spark, sf_dir).groupBy("edge_id", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"), F.round(F.sum("cost"), 4).alias("total"))
    return x.select("edge_id", F.unix_timestamp("w.start").alias("start"), "n", "total")


@query("win_sliding", "SELECT CAST(user_id % 80 AS INTEGER) AS edge_id, (epoch_us(ts) // 3600000000 - k) * 3600 AS start, count(*) AS n FROM events CROSS JOIN range(2) r(k) GROUP BY ALL")
def win_sliding(spark, sf_dir):
    x = costs(spark, sf_dir).groupBy("edge_id", F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return x.select("edge_id", F.unix_timestamp("w.start").alias("start"), "n")


@query("win_session", """
WITH g AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) < 7200000000 THEN 0 ELSE 1 END AS f FROM events),
s AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, epoch_us(min(ts))::BIGINT AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def win_session(spark, sf_dir):
    x = T.events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count("*").alias("n"))
    return x.select("user_id", F.unix_micros("w.start").alias("start"), "n")


@query("sql_surface", """
SELECT event_id, round(0.6 * exp(-(value - 20) * (value - 20) / 450) / sqrt(2 * pi() * 225) + 0.4 * exp(-(value - 80) * (value - 80) / 3200) / sqrt(2 * pi() * 1600), 9) AS density,
  CASE WHEN event_id % 2 = 0 THEN 0.98 ELSE 0.02 END::DOUBLE AS prior0 FROM events""")
def sql_surface(spark, sf_dir):
    sqlfns.register(spark)
    T.events(spark, sf_dir).createOrReplaceTempView("roadstate_events")
    return spark.sql("""SELECT event_id, round(mix_density(value, array(0.6D, 0.4D), array(20D, 80D), array(225D, 1600D)), 9) AS density,
      round(smoothed_prior(CAST(event_id % 2 AS INT), 2, 0.02D)[0], 6) AS prior0 FROM roadstate_events""")


@query("expand_configs", """
WITH u AS (SELECT user_id, count(*) AS n, count(*) FILTER (WHERE value < 50) AS a, count(*) FILTER (WHERE event_id % 3 = 0) AS x, count(*) FILTER (WHERE event_id % 3 = 1) AS y FROM events GROUP BY user_id),
b AS (SELECT user_id, unnest(['0', '1']) AS c, unnest([a / n, (n - a) / n]) AS w FROM u), t AS (SELECT user_id, unnest(['0', '1', '2']) AS c, unnest([x / n, y / n, (n - x - y) / n]) AS w FROM u)
SELECT user_id, b.c || t.c AS config, b.w * t.w AS weight FROM b JOIN t USING (user_id)""")
def expand_configs(spark, sf_dir):
    """Configurations of two and three states through the table function: of every user, shares of low values and of event kinds."""
    sqlfns.register(spark)
    share = lambda c: F.count_if(c).cast("double") / F.count("*")
    low, kind = F.col("value") < 50, F.col("event_id") % 3
    two = F.array(share(low), (F.count("*") - F.count_if(low)) / F.count("*"))
    three = F.array(share(kind == 0), share(kind == 1), (F.count("*") - F.count_if(kind == 0) - F.count_if(kind == 1)) / F.count("*"))
    T.events(spark, sf_dir).groupBy("user_id").agg(F.array(two, three).alias("beliefs")).createOrReplaceTempView("roadstate_beliefs")
    return spark.sql("SELECT user_id, config, weight FROM roadstate_beliefs, LATERAL expand_configs(beliefs)")
