"""Cost records and networks from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.runtime import read_table

GRID_EDGES = 80


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events with a real timestamp (the files carry one without a zone)."""
    return read_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def event_costs(spark: SparkSession, sf_dir: str, kind: str | None = "time") -> DataFrame:
    """cost_records of the grid: a user's events fall on edge user_id mod 80.

    Kind ``time`` takes the value, ``emission`` the integer in the JSON properties, None both.
    """
    rows = events(spark, sf_dir).select((F.col("user_id") % GRID_EDGES).cast("int").alias("edge_id"), "ts", "value", "props", F.col("event_id").alias("rec_id"))

    def of(name: str, cost: Column) -> DataFrame:
        return rows.select("edge_id", "ts", F.lit(name).alias("cost_kind"), cost.cast("double").alias("cost"), "rec_id")

    both = {"time": F.col("value"), "emission": F.get_json_object("props", "$.k")}
    if kind is not None:
        return of(kind, both[kind])
    return of("time", both["time"]).unionByName(of("emission", both["emission"]))


def lane_costs(spark: SparkSession, sf_dir: str, kind: str = "quantity") -> DataFrame:
    """cost_records of the 20 lanes between unequal regions, from ship dates; kind ``quantity`` or ``price``.

    The rows of lineitem have no key, so rec_id numbers the rows of a lane and day by all columns used.
    """
    cost = {"quantity": "l_quantity", "price": "l_extendedprice"}[kind]
    nation = F.broadcast(read_table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"))
    items = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate", F.col(cost).alias("cost"))
    orders = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    start = read_table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("n_regionkey").alias("a"))
    end = read_table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("n_regionkey").alias("b"))
    rows = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(end, F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(start, F.col("l_suppkey") == F.col("s_suppkey")).where("a <> b")
    edge = F.col("a") * 4 + F.col("b") - F.when(F.col("b") > F.col("a"), 1).otherwise(0)
    return rows.select(edge.cast("int").alias("edge_id"), F.col("l_shipdate").cast("timestamp").alias("ts"), F.lit(kind).alias("cost_kind"), F.col("cost").cast("double").alias("cost"))


def busy_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """position-like rows: the events of a user in time order, as steps (trip_id, ts, edge_id, cost)."""
    return events(spark, sf_dir).select(F.col("user_id").alias("trip_id"), "ts", (F.col("event_id") % GRID_EDGES).cast("int").alias("edge_id"), F.col("value").alias("cost"))
