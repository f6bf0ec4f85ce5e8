"""Beliefs over an edge's states for its intervals, and initial distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.functions import density as D


def evidence(series: DataFrame, model: DataFrame) -> DataFrame:
    """``series`` rows with ``ll``, the log-likelihood of the interval's costs under each state."""
    rows = series.join(model.select("edge_id", "outputs", "mu", "var", "slot_state"), "edge_id")
    return rows.withColumn("ll", D.log_evidence(F.col("hist"), F.col("outputs"), F.col("mu"), F.col("var")))


def slot_prior(model: DataFrame, eps: float) -> DataFrame:
    """(edge_id, slot, p): the smoothed prior of every slot."""
    rows = model.select("edge_id", F.posexplode("slot_state").alias("slot", "state"), F.size("outputs").alias("states"))
    return rows.select("edge_id", "slot", D.smoothed_prior(F.col("state"), F.col("states"), eps).alias("p"))


def estimate(series: DataFrame, model: DataFrame, eps: float) -> DataFrame:
    """(edge_id, abs_interval, slot, period_id, p): posteriors of the intervals with costs; the rest are the prior."""
    before = D.smoothed_prior(F.element_at("slot_state", F.col("slot") + 1), F.size("outputs"), eps)
    return evidence(series, model).select("edge_id", "abs_interval", "slot", "period_id", D.belief(before, F.col("ll")).alias("p"))


def harden(beliefs: DataFrame) -> DataFrame:
    return beliefs.withColumn("p", D.harden(F.col("p")))


def initial(beliefs: DataFrame, model: DataFrame, eps: float, periods: int) -> DataFrame:
    """(edge_id, tau): mean over ``periods`` periods of the belief in the first slot; periods without costs count the prior."""
    first = beliefs.where("slot = 0").select("edge_id", F.posexplode("p").alias("x", "v"))
    sums = first.groupBy("edge_id", "x").agg(F.sum("v").alias("s"), F.count("*").alias("n"))
    prior = slot_prior(model, eps).where("slot = 0").select("edge_id", F.posexplode("p").alias("x", "q"))
    rows = prior.join(sums, ["edge_id", "x"], "left")
    value = (F.coalesce("s", F.lit(0.0)) + F.col("q") * (periods - F.coalesce("n", F.lit(0)))) / periods
    return rows.withColumn("t", value).groupBy("edge_id").agg(F.array_sort(F.collect_list(F.struct("x", "t"))).alias("a")).select("edge_id", F.transform("a", lambda y: y["t"]).alias("tau"))
