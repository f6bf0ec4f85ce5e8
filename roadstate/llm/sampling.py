"""A bounded sample that is a function of the table: the rows of smallest hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

GRAIN = 1 << 30


def smallest(df: DataFrame, by: Column, bound: int, *ties: str) -> DataFrame:
    """At most ``bound`` rows, those of smallest hash of ``by`` (then ``ties``).

    Where the table is much larger, a threshold on the hash first leaves about twice the bound over all
    tasks together, so no task sends ``bound`` rows of its own to be merged.
    """
    rank = F.pmod(F.xxhash64(by), F.lit(GRAIN))
    n = df.count()
    kept = df.where(rank < F.lit(int(GRAIN * (2 * bound + 1000) / n))) if n > 2 * bound + 1000 else df
    return kept.withColumn("_rank", rank).orderBy("_rank", *ties).limit(bound).drop("_rank")


def shares(sizes: dict[str, int], bound: int) -> dict[str, int]:
    """``bound`` dealt evenly over the groups, one each at least; what a small group does not fill goes to the larger ones."""
    out, left = {}, bound
    for i, k in enumerate(sorted(sizes, key=lambda k: (sizes[k], k))):
        even = max(1, left // (len(sizes) - i))
        # sizes are estimates: a group may take some more than its own
        out[k] = min(even, sizes[k] + sizes[k] // 4 + 1)
        left -= out[k]
    return out


def smallest_of_each(df: DataFrame, sizes: dict[str, int], parts: dict[str, int]) -> list:
    """(lang, h, cuts) rows of distinct ``h``: of each ``lang`` those of smallest rank, as many as its part."""
    rank = F.pmod("h", F.lit(GRAIN))
    rows = [(k, parts[k], int(GRAIN * min(1.0, (2 * parts[k] + 1000) / max(n, 1)))) for k, n in sizes.items()]
    most = df.sparkSession.createDataFrame(rows, "lang string, part long, most long")
    some = df.join(F.broadcast(most), "lang").where(rank < F.col("most"))
    once = some.groupBy("lang", "h", "part").agg(F.first("cuts").alias("cuts"))
    turn = F.row_number().over(Window.partitionBy("lang").orderBy(rank, "h"))
    return sorted(once.withColumn("turn", turn).where("turn <= part").select("lang", "h", "cuts").collect(), key=lambda r: (r["h"], r["lang"]))
