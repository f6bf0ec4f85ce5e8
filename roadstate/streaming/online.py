"""Online inference: a stream of cost records to evidence per interval, beliefs and edge weights.

A stateful aggregation keeps, per edge and open interval, one sum per state (never the costs). The intervals that a batch finishes
go through ``on_batch``: posteriors, slot priors for silent edges, the coupled step, expected costs, weights written by target
interval, so a repeated batch overwrites its own result. The step needs the neighbors' beliefs of one interval together,
which a state store keyed by edge cannot see; that is why it runs in the batch function.
"""

from __future__ import annotations

import uuid

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.config import HOURLY, ModelParams
from roadstate.functions import density as D
from roadstate.operators import beliefs as B
from roadstate.operators import inference as I
from roadstate.operators import timeline as L
from roadstate.plans.sqltext import NET, PAIRS, PLANTED, THETA, sql
from roadstate.runtime import read_table, shared_dir

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
Q: dict = {}
O: dict[str, str] = {}


def read_costs(spark: SparkSession, path: str, files_per_batch: int = 4) -> DataFrame:
    """Stream of grid cost records (edge_id, ts, cost, rec_id) from Parquet files of events."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return rows.select((F.col("user_id") % 80).cast("int").alias("edge_id"), F.col("ts").cast("timestamp").alias("ts"), F.col("value").alias("cost"), F.col("event_id").alias("rec_id"))


def attach_outputs(costs: DataFrame, model: DataFrame) -> DataFrame:
    """Records with ``ll``: each cost's log density under every state of its edge (stream-static join)."""
    rows = costs.join(model.select("edge_id", "outputs", "mu", "var"), "edge_id")
    return rows.withColumn("ll", F.transform("outputs", lambda m: D.log_density(F.col("cost"), m, F.col("mu"), F.col("var"))))


def window_evidence(rows: DataFrame, p: ModelParams, late: str | None = "1 hour") -> DataFrame:
    """(edge_id, window, state, ll, n): summed log-likelihoods by tumbling interval; works on a batch as on a stream."""
    if rows.isStreaming and late:
        rows = rows.withWatermark("ts", late)
    x = rows.select("edge_id", "ts", F.posexplode("ll").alias("state", "ll"))
    return x.groupBy("edge_id", F.window("ts", f"{p.alpha} minutes").alias("window"), "state").agg(F.sum("ll").alias("ll"), F.count("*").alias("n"))


def evidence_beliefs(evidence: DataFrame, model: DataFrame, p: ModelParams) -> DataFrame:
    """(edge_id, abs_interval, slot, p): posteriors from the evidence rows of whole intervals."""
    u = F.floor(L.minutes_since(F.col("window.start"), p.cycle_start) / p.alpha)
    x = evidence.groupBy("edge_id", u.alias("abs_interval")).agg(F.array_sort(F.collect_list(F.struct("state", "ll"))).alias("a"))
    x = x.select("edge_id", "abs_interval", F.transform("a", lambda s: s["ll"]).alias("ll"))
    slot = F.pmod("abs_interval", F.lit(p.cycle // p.alpha)) - p.period[0] // p.alpha
    x = x.withColumn("slot", slot.cast("int")).join(model.select("edge_id", "slot_state", "outputs"), "edge_id")
    before = D.smoothed_prior(F.element_at("slot_state", F.col("slot") + 1), F.size("outputs"), p.eps)
    return x.select("edge_id", "abs_interval", "slot", D.belief(before, F.col("ll")).alias("p"))


def beliefs_between(seen: DataFrame, model: DataFrame, first: int, last: int, p: ModelParams) -> DataFrame:
    """(edge_id, abs_interval, p) of every edge and interval of the period from ``first`` to ``last``: posteriors, else the slots' priors."""
    per, start = p.cycle // p.alpha, p.period[0] // p.alpha
    times = model.sparkSession.range(first, last + 1).select(F.col("id").alias("abs_interval"), (F.pmod("id", F.lit(per)) - start).cast("int").alias("slot"))
    prior = B.slot_prior(model, p.eps).withColumnRenamed("p", "q")
    rows = prior.join(F.broadcast(times), "slot").join(seen.select("edge_id", "abs_interval", "p"), ["edge_id", "abs_interval"], "left")
    return rows.select("edge_id", "abs_interval", F.coalesce("p", "q").alias("p"))


def weights_between(seen: DataFrame, model: DataFrame, table: DataFrame, first: int, last: int, p: ModelParams) -> DataFrame:
    """(edge_id, target_interval, expected_cost, cost_variance) for the interval after each finished one; targets outside the period have none."""
    told = I.cost_distribution(I.step_many(beliefs_between(seen, model, first, last, p), table, p), model)
    minute = F.pmod(F.col("abs_interval") * p.alpha, F.lit(p.cycle))
    inside = (minute >= p.period[0]) & (minute < p.period[1])
    return told.where(inside).select("edge_id", F.col("abs_interval").alias("target_interval"), "expected_cost", "cost_variance")


def written_until(spark: SparkSession, path: str) -> int | None:
    """The last target interval that has weights."""
    try:
        return spark.read.parquet(path).agg(F.max("target_interval")).first()[0]
    except AnalysisException:
        return None


def on_batch(model: DataFrame, table: DataFrame, p: ModelParams, path: str):
    """The batch function: weights after every interval that the batch finished, silent ones since the last batch included.

    A repeated batch covers the same intervals, or more, and writes them anew, so restarts lose and double nothing.
    """

    def run(batch: DataFrame, _: int) -> None:
        seen = evidence_beliefs(batch, model, p)
        first, last = seen.agg(F.min("abs_interval"), F.max("abs_interval")).first()
        if last is None:
            return
        done = written_until(batch.sparkSession, path)
        first = first if done is None else min(first, done)
        I.update_weights(weights_between(seen, model, table, first, last, p), path)

    return run


def late_rows(query) -> int:
    """Rows that the query dropped because they came behind the watermark, as far as its progress is kept."""
    return sum(o["numRowsDroppedByWatermark"] for r in query.recentProgress for o in r["stateOperators"])


def deal_files(events: DataFrame, folder: str, cuts: list[str]) -> None:
    """Write events as one file per time range, one after another, so that the file source meets them in order of time."""
    for low, high in zip([None, *cuts], [*cuts, None]):
        part = events if low is None else events.where(F.col("ts") >= F.lit(low).cast("timestamp_ntz"))
        part = part if high is None else part.where(F.col("ts") < F.lit(high).cast("timestamp_ntz"))
        part.coalesce(1).write.mode("append").parquet(folder)


def start(costs: DataFrame, model: DataFrame, table: DataFrame, p: ModelParams, path: str, checkpoint: str, late: str = "1 hour"):
    """Start the query (available data, then stop); returns it."""
    stream = window_evidence(attach_outputs(costs, model), p, late)
    return stream.writeStream.outputMode("append").foreachBatch(on_batch(model, table, p, path)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def query(name: str, oracle: str | None = None):
    def add(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


@query("stream_evidence", sql(*PLANTED[:3], final="""
SELECT edge_id, abs_interval * 3600 + epoch(TIMESTAMP '2024-01-01 00:00:00')::BIGINT AS start, x AS state, round(CASE WHEN x = 0 THEN l0 ELSE l1 END, 6) AS ll, n
FROM loglik JOIN (SELECT edge_id, abs_interval, count(*) AS n FROM assigned GROUP BY ALL) USING (edge_id, abs_interval) CROSS JOIN (VALUES (0), (1)) s(x)"""))
def stream_evidence(spark, sf_dir):
    """Batch form of the stream's aggregation over the whole table, on the planted model."""
    from roadstate.plans.modelq import planted_model
    from roadstate.sources import tables as T

    x = window_evidence(attach_outputs(T.event_costs(spark, sf_dir), planted_model(spark)), HOURLY)
    return x.select("edge_id", F.unix_timestamp("window.start").alias("start"), "state", F.round("ll", 6).alias("ll"), "n")


#: Where the events are cut into files, and the record long after all others that lets the last intervals finish.
CUTS = [f"2024-01-{d:02} 00:00:00" for d in (6, 11, 16, 21, 26)]
LAST_RECORD = "select -1L event_id, timestamp_ntz'2024-03-01 00:00:00' ts, 0L user_id, 'end' event_type, 0D value, '{}' props"


def day_files(spark: SparkSession, sf_dir: str, folder: str) -> None:
    e = read_table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props")
    deal_files(e, folder, CUTS)
    spark.sql(LAST_RECORD).write.mode("append").parquet(folder)


@query("w14_stream", sql(*NET, *PLANTED, PAIRS, *THETA, "ends AS (SELECT min(abs_interval) AS a, max(abs_interval) AS b FROM seen)", final="""
SELECT edge_id, CAST(u + 1 AS BIGINT) AS target_interval, round(18 * 0 + q * 26 + (1 - q) * 74, 5) AS expected_cost,
  round((0.1 + 0.8 * q) * (225 + 400) + (0.9 - 0.8 * q) * (1600 + 6400) - (q * 26 + (1 - q) * 74) ** 2, 3) AS cost_variance
FROM (SELECT t.edge_id, b.u, sum(t.th * b.p * p.next0) AS q FROM theta t JOIN pairs p ON p.edge_id = t.edge_id AND p.nbr = t.nbr
  JOIN b ON b.edge_id = t.nbr AND b.x = p.prev CROSS JOIN ends WHERE b.u BETWEEN ends.a AND ends.b GROUP BY ALL)""".replace("18 * 0 + ", "")))
def w14_stream(spark, sf_dir):
    """The events as a file stream through online inference on the planted model: weights after every finished interval."""
    from roadstate.plans.modelq import planted_model, planted_table
    from roadstate.runtime import materialize

    folder = f"{shared_dir(spark)}/roadstate/stream-{uuid.uuid4().hex}"
    day_files(spark, sf_dir, f"{folder}/in")
    model, table = materialize(planted_model(spark), "model"), materialize(planted_table(spark, sf_dir, 1, "additive"), "table")
    start(read_costs(spark, f"{folder}/in", 2), model, table, HOURLY, f"{folder}/weights", f"{folder}/checkpoint").awaitTermination()
    found = spark.read.parquet(f"{folder}/weights")
    return found.select("edge_id", F.col("target_interval").cast("bigint").alias("target_interval"), F.round("expected_cost", 5).alias("expected_cost"), F.round("cost_variance", 3).alias("cost_variance"))
