"""Directed networks and the neighborhoods of their edges."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadstate.runtime import materialize, read_table


def vertices(nation: DataFrame) -> DataFrame:
    """(v, row, col): nations on a grid of region by fifth of the key."""
    return nation.select(F.col("n_nationkey").alias("v"), F.col("n_regionkey").alias("row"), F.floor(F.col("n_nationkey") / 5).cast("int").alias("col"))


def grid_edges(nation: DataFrame) -> DataFrame:
    """(edge_id, src, dst): both directions between grid neighbors, found by equi-joins on the shifted cell."""
    v = vertices(nation)
    steps = [(0, 1), (0, -1), (1, 0), (-1, 0)]
    shifted = reduce(DataFrame.unionAll, [v.select(F.col("v").alias("src"), (F.col("row") + a).alias("row"), (F.col("col") + b).alias("col")) for a, b in steps])
    pairs = shifted.join(v, ["row", "col"]).select("src", F.col("v").alias("dst"))
    return numbered(pairs)


def lane_edges(region: DataFrame) -> DataFrame:
    """(edge_id, src, dst): the ordered pairs of unequal regions."""
    keys = region.select(F.col("r_regionkey").alias("src"))
    return numbered(keys.join(keys.withColumnRenamed("src", "dst"), F.col("src") != F.col("dst")))


def numbered(pairs: DataFrame) -> DataFrame:
    """Edge ids by rank of (src, dst), for networks that come without ids; these are small."""
    order = Window.orderBy("src", "dst")
    return pairs.select((F.row_number().over(order) - 1).cast("int").alias("edge_id"), F.col("src").cast("int").alias("src"), F.col("dst").cast("int").alias("dst"))


def first_order(edges: DataFrame) -> DataFrame:
    """(edge_id, nbr): the edge itself and every edge that meets it head to tail, but not its opposite."""
    a = edges.select("edge_id", "src", "dst")
    b = edges.select(F.col("edge_id").alias("nbr"), F.col("src").alias("nsrc"), F.col("dst").alias("ndst"))
    after = a.join(b, F.col("dst") == F.col("nsrc")).where(F.col("src") != F.col("ndst"))
    before = a.join(b, F.col("src") == F.col("ndst")).where(F.col("dst") != F.col("nsrc"))
    own = a.select("edge_id", F.col("edge_id").alias("nbr"))
    return after.select("edge_id", "nbr").union(before.select("edge_id", "nbr")).union(own).distinct()


def distances(edges: DataFrame, n: int, cut: bool = False) -> DataFrame:
    """(edge_id, nbr, d): the edges within order ``n`` and the least order d that has them.

    Only the pairs found last are expanded. ``cut`` writes each round to the shared folder, for large networks.
    """
    reached = edges.select("edge_id", F.col("edge_id").alias("nbr"), F.lit(0).alias("d"))
    if n == 0:
        return reached
    one = first_order(edges).select(F.col("edge_id").alias("via"), F.col("nbr").alias("to"))
    if cut:
        one = materialize(one, "first-order")
    fresh = reached
    for d in range(1, n + 1):
        step = fresh.join(one, F.col("nbr") == F.col("via")).select("edge_id", F.col("to").alias("nbr")).distinct()
        fresh = step.join(reached, ["edge_id", "nbr"], "left_anti").withColumn("d", F.lit(d))
        if cut:
            fresh = materialize(fresh, "frontier")
        reached = reached.union(fresh)
    return reached


def nth_order(edges: DataFrame, n: int, cut: bool = False) -> DataFrame:
    """(edge_id, nbr) of order ``n``; order 0 is the edge alone."""
    return distances(edges, n, cut).select("edge_id", "nbr")


def arrays(pairs: DataFrame) -> DataFrame:
    """(edge_id, nbrs): the neighborhood as a sorted array."""
    return pairs.groupBy("edge_id").agg(F.array_sort(F.collect_list("nbr")).alias("nbrs"))


def dependents(pairs: DataFrame) -> DataFrame:
    """(edge_id, readers): which edges read the state of an edge."""
    return pairs.groupBy(F.col("nbr").alias("edge_id")).agg(F.array_sort(F.collect_set("edge_id")).alias("readers"))


def cardinality(edges: DataFrame, orders: range, subset: DataFrame | None = None) -> DataFrame:
    """(ord, avg_size, max_size) of the neighborhoods, of all edges or of a subset (edge_id)."""
    pairs = distances(edges, orders[-1], cut=orders[-1] > 2)
    if subset is not None:
        pairs = pairs.join(subset.select("edge_id"), "edge_id", "left_semi")
    each = pairs.select("edge_id", F.explode(F.sequence("d", F.lit(orders[-1]))).alias("ord")).where(F.col("ord") >= orders[0])
    sizes = each.groupBy("edge_id", "ord").count()
    return sizes.groupBy("ord").agg(F.avg("count").alias("avg_size"), F.max("count").alias("max_size"))


def grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid_edges(read_table(spark, sf_dir, "nation"))
