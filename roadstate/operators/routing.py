"""Time-dependent cheapest paths over edge weights, by label correction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.runtime import materialize


def shortest(edges: DataFrame, weights: DataFrame, source: int, depart: float, width: float, kind: str = "time", max_rounds: int = 100) -> DataFrame:
    """(v, reach, cost, via): best label of every vertex that can be reached from ``source``.

    ``weights`` has (edge_id, target_interval, expected_cost[, eco_cost]); an edge entered at time t takes the weight of
    interval floor(t / width), the last known one after that. Kind ``time`` minimises arrival, ``eco`` the summed eco_cost
    (arrival still follows expected_cost). Rounds relax the labels that improved; it ends when none does.
    """
    last = weights.groupBy("edge_id").agg(F.max("target_interval").alias("final"))
    roads = edges.join(last, "edge_id")
    spark = edges.sparkSession
    cost = F.col("eco_cost") if kind == "eco" else F.col("expected_cost")
    best = spark.createDataFrame([(source, float(depart), 0.0, -1)], "v int, reach double, cost double, via int")
    fresh = best
    for _ in range(max_rounds):
        out = fresh.join(roads, F.col("v") == F.col("src")).withColumn("target_interval", F.least(F.floor(F.col("reach") / width), F.col("final")))
        out = out.join(weights, ["edge_id", "target_interval"])
        step = out.select(F.col("dst").alias("v"), (F.col("reach") + F.col("expected_cost")).alias("reach"), (F.col("cost") + cost).alias("cost"), F.col("edge_id").alias("via"))
        key = ("cost", "reach", "via") if kind == "eco" else ("reach", "cost", "via")
        both = best.withColumn("old", F.lit(0)).unionByName(step.withColumn("old", F.lit(1)))
        top = both.groupBy("v").agg(F.min(F.struct(*key, "old")).alias("b"))
        top = materialize(top.select("v", "b.reach", "b.cost", "b.via", "b.old"), "labels")
        best, fresh = top.drop("old"), top.where("old = 1").drop("old")
        if fresh.isEmpty():
            return best
    raise RuntimeError(f"labels did not settle in {max_rounds} rounds")
