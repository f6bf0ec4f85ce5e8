"""Connected components of a link table by distributed star contraction."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.runtime import materialize, merged, ship


def _forest(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Links of one task to a forest over the same nodes: each node points at its tree's smallest."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while parent[top] != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    for b in batches:
        for x, y in zip(b["a"].tolist(), b["b"].tolist()):
            parent.setdefault(x, x)
            parent.setdefault(y, y)
            rx, ry = root(x), root(y)
            if rx != ry:
                parent[max(rx, ry)] = min(rx, ry)
    nodes = list(parent)
    for i in range(0, len(nodes), 50_000):
        part = nodes[i : i + 50_000]
        out = pd.DataFrame({"a": part, "b": [root(x) for x in part]}, dtype="int64")
        yield out[out["a"] != out["b"]]


def forest(links: DataFrame) -> DataFrame:
    """Reduce links within each task; the components stay the same, the rows become linear in the nodes."""
    ship(links.sparkSession)
    return links.mapInPandas(_forest, "a long, b long")


def components(links: DataFrame, max_rounds: int = 40) -> DataFrame:
    """(node, component) for every node in ``links`` (a, b longs); component is the smallest node reachable.

    Each round attaches every node's larger neighbours to its smallest one and then the smaller ones,
    until all links lead to roots. Minima are partial aggregates and the joins can be split by AQE, so
    a node with very many links does not gather them in a task; no table is broadcast, so the driver holds none. Raises if it has not settled after
    ``max_rounds`` rounds; nothing is dropped.
    """
    edges = materialize(forest(links), "links")
    before = None
    for _ in range(max_rounds):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = merged(both.where("b > a"), least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        own = least.where("m < a").select("a", F.col("m").alias("b"))
        grown = large.union(own).where("a <> b").distinct()
        low = grown.groupBy("a").agg(F.min("b").alias("m"))
        small = merged(grown, low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
        edges = materialize(small.where("a <> b").distinct(), "links")
        # Settled when the set of links no longer changes: two checksums of it, both order-free.
        now = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("b", "a").cast("decimal(38,0)"))).first()
        if now == before:
            roots = edges.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots)
        before = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
