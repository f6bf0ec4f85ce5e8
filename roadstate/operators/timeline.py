"""Intervals, sparse series and compact series of cost records.

A multiset of costs is a histogram: an array of structs (c, w) sorted by cost, mergeable by summing w.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadstate.config import ModelParams

HIST = "array<struct<c:double,w:bigint>>"


def minutes_since(ts: Column, start: str) -> Column:
    """Whole minutes from ``start`` (UTC) to ``ts``."""
    return F.floor((F.unix_micros(ts) - F.unix_micros(F.lit(start).cast("timestamp"))) / 60_000_000)


def assign(records: DataFrame, p: ModelParams) -> DataFrame:
    """``records`` with abs_interval (clock index), slot and period_id; records outside the period go.

    Intervals are half open. The slot counts from the start of the period within the cycle, from 0.
    """
    m = minutes_since(F.col("ts"), p.cycle_start)
    out = records.withColumn("_m", m).withColumn("_in", F.pmod("_m", F.lit(p.cycle)))
    if p.period != (0, p.cycle):
        out = out.where((F.col("_in") >= p.period[0]) & (F.col("_in") < p.period[1]))
    return out.select(
        *records.columns, F.floor(F.col("_m") / p.alpha).alias("abs_interval"),
        F.floor((F.col("_in") - p.period[0]) / p.alpha).cast("int").alias("slot"), F.floor(F.col("_m") / p.cycle).cast("int").alias("period_id"),
    )


def interval_counts(days: float, p: ModelParams) -> tuple[int, int]:
    """(T, M): intervals of the whole span and slots of a period."""
    return int(-(-days * 24 * 60 // p.alpha)), p.slots


def binned(cost: Column, width: float) -> Column:
    return cost if width == 0 else F.round(cost / width) * width


def _histogram() -> list[Column]:
    return [
        F.array_sort(F.collect_list(F.struct(F.col("c"), F.col("w")))).alias("hist"), F.sum("w").alias("n"),
        F.sum(F.col("c") * F.col("w")).alias("total"),
    ]


def sparse_series(assigned: DataFrame, p: ModelParams, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, edge_id, abs_interval, slot, period_id, hist, n, total): non-empty intervals only.

    Equal costs are counted in the tasks first; a group that is collected holds distinct costs of one interval.
    """
    by = [*keys, "edge_id", "abs_interval", "slot", "period_id"]
    cells = assigned.groupBy(*by, binned(F.col("cost"), p.bin_width).alias("c")).agg(F.count("*").alias("w"))
    return cells.groupBy(*by).agg(*_histogram())


def compact(series: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, edge_id, slot, hist, n, total): the histograms of a slot merged over all periods."""
    cells = series.select(*keys, "edge_id", "slot", F.explode("hist").alias("h")).groupBy(*keys, "edge_id", "slot", F.col("h.c").alias("c")).agg(F.sum("h.w").alias("w"))
    return cells.groupBy(*keys, "edge_id", "slot").agg(*_histogram())


def densify(series: DataFrame, edges: DataFrame, first: int, last: int) -> DataFrame:
    """(edge_id, abs_interval, n) with the empty intervals, for evaluation and small ranges."""
    grid = edges.select("edge_id").select("edge_id", F.explode(F.sequence(F.lit(first).cast("bigint"), F.lit(last).cast("bigint"))).alias("abs_interval"))
    return grid.join(series.select("edge_id", "abs_interval", "n"), ["edge_id", "abs_interval"], "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("bigint"))


def busy_edges(records: DataFrame, least: int) -> DataFrame:
    """The records of edges that have at least ``least``."""
    many = records.groupBy("edge_id").count().where(F.col("count") >= least)
    return records.join(many, "edge_id", "left_semi")


def cost_share(assigned: DataFrame, width: float = 10.0) -> DataFrame:
    """(edge_id, bar, share): percent of an edge's costs in each bar of ``width``."""
    bars = assigned.groupBy("edge_id", (F.floor(F.col("cost") / width) * width).cast("double").alias("bar")).agg(F.count("*").alias("n"))
    total = bars.groupBy("edge_id").agg(F.sum("n").alias("all"))
    return bars.join(total, "edge_id").select("edge_id", "bar", (100.0 * F.col("n") / F.col("all")).alias("share"))


def slot_profile(series: DataFrame) -> DataFrame:
    """(edge_id, slot, n, mean_cost, spread): count, mean and population deviation of a slot's costs."""
    h = series.select("edge_id", "slot", F.explode("hist").alias("h"))
    n, s, q = F.sum("h.w"), F.sum(F.col("h.c") * F.col("h.w")), F.sum(F.col("h.c") ** 2 * F.col("h.w"))
    return h.groupBy("edge_id", "slot").agg(n.alias("n"), (s / n).alias("mean_cost"), F.sqrt(F.greatest(q / n - (s / n) ** 2, F.lit(0.0))).alias("spread"))
