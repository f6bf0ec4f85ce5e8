"""Synthetic inputs with a known truth."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.config import ModelParams


def coupled(
    spark: SparkSession, seed: int = 3, side: int = 3, periods: int = 40, copy: float = 0.9, blank: float = 0.3, costs: int = 4, p: ModelParams | None = None,
) -> tuple[DataFrame, DataFrame, np.ndarray]:
    """(cost records, edges, true states): two-state edges on a grid, each copying one upstream edge of the interval before.

    With probability ``copy`` an edge takes the state its upstream edge had, else either; ``blank`` of the cells are empty.
    State costs are normal around 20 (deviation 4) and 80 (deviation 10). One edge per vertex, a ring of them over the grid.
    """
    p = p or ModelParams(alpha=60, period=(0, 24 * 60))
    rng = np.random.default_rng(seed)
    n = side * side
    steps = periods * p.slots
    x = np.zeros((steps, n), int)
    x[0] = rng.integers(0, 2, n)
    for t in range(1, steps):
        x[t] = np.where(rng.random(n) < copy, np.roll(x[t - 1], 1), rng.integers(0, 2, n))
    rows = []
    base = pd.Timestamp(p.cycle_start)
    per = p.cycle // p.alpha
    for t in range(steps):
        at = base + pd.Timedelta(minutes=((t // p.slots) * per + t % p.slots) * p.alpha + p.period[0])
        for e in range(n):
            if rng.random() >= blank:
                for c in rng.normal(*((20, 4) if x[t, e] == 0 else (80, 10)), costs):
                    rows.append((e, at, float(c)))
    records = spark.createDataFrame(pd.DataFrame(rows, columns=["edge_id", "ts", "cost"]).astype({"edge_id": "int32"}))
    ring = spark.createDataFrame([(e, e, (e + 1) % n) for e in range(n)], "edge_id int, src int, dst int")
    return records, ring, x


def positions(spark: SparkSession, trips: int = 20, seconds: int = 120, edges: int = 80) -> DataFrame:
    """(trip_id, ts, edge_id, speed, accel) at one a second; a trip changes its edge every 7 to 13 seconds."""
    rows = spark.range(trips * seconds).select((F.col("id") / seconds).cast("bigint").alias("trip_id"), (F.col("id") % seconds).cast("int").alias("s"))
    stay = F.lit(7) + F.pmod(F.xxhash64("trip_id"), F.lit(7))
    speed = 8 + F.pmod(F.xxhash64("trip_id", "s"), F.lit(1000)) / 100.0
    accel = F.pmod(F.xxhash64("s", "trip_id"), F.lit(200)) / 100.0 - 1.0
    return rows.select(
        "trip_id", F.timestamp_seconds(F.lit(1_704_067_200) + F.col("trip_id") * 600 + F.col("s")).alias("ts"),
        F.pmod(F.col("trip_id") * 3 + F.floor(F.col("s") / stay), F.lit(edges)).cast("int").alias("edge_id"), speed.alias("speed"), accel.alias("accel"),
    )
