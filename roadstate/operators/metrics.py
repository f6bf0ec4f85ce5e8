"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.config import ModelParams


def sparsity(series: DataFrame, edges: int, days: int, p: ModelParams) -> DataFrame:
    """(alpha, filled, possible, sparsity): the share of empty intervals, without a dense table."""
    possible = edges * days * p.slots
    return series.agg(F.count("*").alias("filled")).select(F.lit(p.alpha).alias("alpha"), "filled", F.lit(possible).cast("bigint").alias("possible"), (1 - F.col("filled") / possible).alias("sparsity"))


def test_intervals(test: DataFrame) -> DataFrame:
    """(edge_id, abs_interval, slot, truth): intervals with a cost and the mean of their costs."""
    return test.select("edge_id", "abs_interval", "slot", (F.col("total") / F.col("n")).alias("truth"))


def edge_loss(rows: DataFrame, *by: str) -> DataFrame:
    """(edge_id, by, loss, n) from rows with truth and estimate: the mean squared error over an edge's intervals."""
    gap = F.col("estimate") - F.col("truth")
    return rows.groupBy("edge_id", *by).agg(F.avg(gap * gap).alias("loss"), F.count("*").alias("n"))


def overall_loss(losses: DataFrame, *by: str) -> DataFrame:
    """(by, loss, edges): the unweighted mean over edges."""
    return losses.groupBy(*by).agg(F.avg("loss").alias("loss"), F.count("*").alias("edges"))


def hour_of(p: ModelParams):
    """Hour of day of a row's slot."""
    return F.floor((p.period[0] + F.col("slot") * p.alpha) / 60).cast("int")


def hourly_loss(rows: DataFrame, p: ModelParams) -> DataFrame:
    """(hour, loss, edges): the overall loss of each hour of day."""
    return overall_loss(edge_loss(rows.withColumn("hour", hour_of(p)), "hour"), "hour")


def ratio(model: DataFrame, base: DataFrame, *by: str) -> DataFrame:
    """(by, loss, base_loss, ratio) of two overall losses."""
    b = base.select(*by, F.col("loss").alias("base_loss"))
    rows = model.join(b, list(by)) if by else model.crossJoin(F.broadcast(b))  # one row each
    return rows.select(*by, "loss", "base_loss", (F.col("loss") / F.col("base_loss")).alias("ratio"))


def timed(build: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds to run a DataFrame to its end, and its rows."""
    began = time.time()
    rows = build().count()
    return time.time() - began, rows
