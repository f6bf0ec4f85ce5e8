"""Baselines: historical means, the cluster chain, and the edge mean as a control."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roadstate.config import ModelParams
from roadstate.operators import states as S
from roadstate.runtime import materialize


def edge_mean(train: DataFrame) -> DataFrame:
    """(edge_id, edge_mean) over all costs of the training series."""
    return train.groupBy("edge_id").agg((F.sum("total") / F.sum("n")).alias("edge_mean"))


def slot_mean(train: DataFrame, asked: DataFrame, fallback: str = "edge_mean") -> DataFrame:
    """``asked`` (edge_id, slot, ...) with ``estimate``: the mean of the slot's training costs.

    Where the slot has none: the edge's mean, or the row goes (``drop``).
    """
    means = train.groupBy("edge_id", "slot").agg((F.sum("total") / F.sum("n")).alias("slot_mean"))
    rows = asked.join(means, ["edge_id", "slot"], "left")
    if fallback == "drop":
        return rows.where("slot_mean is not null").withColumnRenamed("slot_mean", "estimate")
    return rows.join(edge_mean(train), "edge_id", "left").withColumn("estimate", F.coalesce("slot_mean", "edge_mean")).drop("slot_mean", "edge_mean")


def interval_means(series: DataFrame) -> DataFrame:
    return series.select("edge_id", "abs_interval", (F.col("total") / F.col("n")).alias("y"))


def cluster_states(train: DataFrame, k: int, rounds: int = 5) -> DataFrame:
    """(edge_id, cluster, y): 1-D clusters of interval means, from equally spaced starts between the extremes."""
    points = interval_means(train).select("edge_id", F.col("abs_interval").alias("id"), "y")
    ends = points.groupBy("edge_id").agg(F.min("y").alias("a"), F.max("y").alias("b"))
    starts = ends.select("edge_id", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("cluster"), "a", "b")
    starts = starts.select("edge_id", "cluster", (F.col("a") + (F.col("b") - F.col("a")) * (F.col("cluster") + 0.5) / k).alias("y"))
    return S.kmeans_frame(points, starts, rounds, ["y"], ["edge_id"], {"y": 1.0})


def cluster_chain(train: DataFrame, k: int, rounds: int = 5, centres: DataFrame | None = None) -> DataFrame:
    """(edge_id, prev, next, n): transition counts between the clusters of adjacent non-empty intervals."""
    points = interval_means(train).select("edge_id", F.col("abs_interval").alias("id"), "y")
    named = S.nearest(points, cluster_states(train, k, rounds) if centres is None else centres, ["y"], ["edge_id"], {"y": 1.0})
    w = Window.partitionBy("edge_id").orderBy("id")
    pairs = named.withColumn("next", F.lead("cluster").over(w)).withColumn("gap_next", F.lead("id").over(w) - F.col("id")).where("gap_next = 1")
    return pairs.groupBy("edge_id", F.col("cluster").alias("prev"), "next").agg(F.count("*").alias("n"))


def cluster_predict(train: DataFrame, test: DataFrame, k: int, rounds: int = 5) -> DataFrame:
    """(edge_id, abs_interval, estimate, chained): chain prediction from the cluster of the interval before, else the edge mean."""
    centres = materialize(cluster_states(train, k, rounds), "centres")
    chain = cluster_chain(train, k, rounds, centres)
    laws = chain.join(centres.select("edge_id", F.col("cluster").alias("next"), "y"), ["edge_id", "next"])
    laws = laws.groupBy("edge_id", "prev").agg((F.sum(F.col("n") * F.col("y")) / F.sum("n")).alias("e"))
    points = interval_means(test).select("edge_id", F.col("abs_interval").alias("id"), "y")
    named = S.nearest(points, centres, ["y"], ["edge_id"], {"y": 1.0})
    told = named.join(laws.withColumnRenamed("prev", "cluster"), ["edge_id", "cluster"]).select("edge_id", (F.col("id") + 1).alias("abs_interval"), "e")
    rows = test.select("edge_id", "abs_interval").join(told, ["edge_id", "abs_interval"], "left").join(edge_mean(train), "edge_id", "left")
    return rows.select("edge_id", "abs_interval", F.coalesce("e", "edge_mean").alias("estimate"), F.col("e").isNotNull().alias("chained"))


def split(series: DataFrame, p: ModelParams, first_test_period: int) -> tuple[DataFrame, DataFrame]:
    """Training and test part of a series."""
    return series.where(F.col("period_id") < first_test_period), series.where(F.col("period_id") >= first_test_period)
