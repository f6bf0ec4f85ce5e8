"""Cost records from positions, sensors and snapped points."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def traversals(positions: DataFrame) -> DataFrame:
    """Travel-time records from (trip_id, ts, edge_id): a run of positions on one edge is a traversal.

    The cost is the seconds from its first to its last position; runs of one position cost 0.
    """
    w = Window.partitionBy("trip_id").orderBy("ts", "edge_id")
    new = F.when(F.col("edge_id") == F.lag("edge_id").over(w), 0).otherwise(1)
    runs = positions.withColumn("new", new).withColumn("run", F.sum("new").over(w))
    span = (F.unix_micros(F.max("ts")) - F.unix_micros(F.min("ts"))) / 1e6
    rows = runs.groupBy("trip_id", "run", "edge_id").agg(F.min("ts").alias("ts"), span.alias("cost"))
    return rows.select("edge_id", "ts", F.lit("time").alias("cost_kind"), "cost", F.col("trip_id").alias("rec_id"))


def emission(positions: DataFrame, coef_pos: list[list[float]], coef_neg: list[list[float]]) -> DataFrame:
    """``positions`` with ``rate``: exp of a polynomial in speed and acceleration, one matrix for each sign of the latter."""

    def poly(c: list[list[float]]):
        terms = [F.lit(float(x)) * F.pow("speed", F.lit(i)) * F.pow("accel", F.lit(j)) for i, row in enumerate(c) for j, x in enumerate(row)]
        return sum(terms[1:], terms[0])

    return positions.withColumn("rate", F.exp(F.when(F.col("accel") >= 0, poly(coef_pos)).otherwise(poly(coef_neg))))


def emission_records(rated: DataFrame) -> DataFrame:
    """Emission records: rates of a second each, summed over a run of positions on one edge."""
    w = Window.partitionBy("trip_id").orderBy("ts", "edge_id")
    new = F.when(F.col("edge_id") == F.lag("edge_id").over(w), 0).otherwise(1)
    runs = rated.withColumn("new", new).withColumn("run", F.sum("new").over(w))
    rows = runs.groupBy("trip_id", "run", "edge_id").agg(F.min("ts").alias("ts"), F.sum("rate").alias("cost"))
    return rows.select("edge_id", "ts", F.lit("emission").alias("cost_kind"), "cost", F.col("trip_id").alias("rec_id"))


def from_sensors(readings: DataFrame) -> DataFrame:
    """One record per reading of a fixed sensor: (sensor_edge, ts, reading) as cost records."""
    return readings.select(F.col("sensor_edge").cast("int").alias("edge_id"), "ts", F.lit("sensor").alias("cost_kind"), F.col("reading").cast("double").alias("cost"), "rec_id")


def snap(points: DataFrame, edges: DataFrame, cell: float = 1.0) -> DataFrame:
    """(point_id, edge_id, gap2): the edge whose midpoint is nearest, among those in the point's cell and around it.

    ``points`` has (point_id, x, y), ``edges`` (edge_id, x, y); edges go to the nine cells around theirs, so it is an equi-join.
    """
    at = lambda c: F.floor(F.col(c) / cell)
    near = edges.select(F.col("edge_id"), F.col("x").alias("ex"), F.col("y").alias("ey"), at("x").alias("cx"), at("y").alias("cy"))
    shift = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (-1, 0, 1) for b in (-1, 0, 1)]))
    near = near.withColumn("s", shift).select("edge_id", "ex", "ey", (F.col("cx") + F.col("s.a")).alias("cx"), (F.col("cy") + F.col("s.b")).alias("cy"))
    rows = points.withColumn("cx", at("x")).withColumn("cy", at("y")).join(near, ["cx", "cy"])
    gap = (F.col("x") - F.col("ex")) * (F.col("x") - F.col("ex")) + (F.col("y") - F.col("ey")) * (F.col("y") - F.col("ey"))
    best = rows.withColumn("gap2", gap).groupBy("point_id").agg(F.min(F.struct("gap2", "edge_id")).alias("b"))
    return best.select("point_id", F.col("b.edge_id").alias("edge_id"), F.col("b.gap2").alias("gap2"))
