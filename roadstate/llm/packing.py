"""Conflict-constrained best-fit packing of documents into fixed-length bins.

Rows are dealt into bays by a hash of their id and their number among equal rows, about ``BAY_BINS`` full bins or ``BAY_ROWS`` rows
each, whatever the size of the table, of a source or of a group of copies; bays are packed independently. In a bay, pieces go longest
first into the tightest compatible bin. Open bins are ordered by residual in a tree; each bin carries one
bitmap of the sources and duplicate clusters it holds, and a tree node the AND of the bitmaps below it.
The successor search walks residuals upwards from the piece's length and skips any subtree in which
every bin holds the piece's source, or every bin holds its cluster, until it meets the tightest bin
that holds neither. So no bin mixes two pieces of one source or of one cluster, and no compatible
tighter bin is passed over. Only sources and clusters with two pieces in the bay need a bit.

A document longer than the capacity is cut into whole-capacity pieces (a bin each) and a rest.
The default length is UTF-8 bytes and the default cluster the digest of the text, so exact copies conflict; near copies do too if their groups are asked for.
Null texts have length 0; a null source or cluster conflicts with nothing; repeated ids are kept as rows.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable
from heapq import heappop, heappush

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadstate.llm.simhash import near_duplicates
from roadstate.runtime import materialize, ship

#: Bytes of a bin; full bins and rows of a bay; copies of a row that are numbered at once.
CAPACITY, BAY_BINS, BAY_ROWS, COPIES = 8192, 2048, 8192, 4096
ALL = -1  # the AND of no bitmaps


class OpenBins:
    """Open bins by residual, with the successor search."""

    def __init__(self, capacity: int):
        self.size = 1 << capacity.bit_length()
        self.both = [ALL] * (2 * self.size)
        self.leaves: dict[int, dict[int, list[int]]] = {}

    def _refresh(self, residual: int) -> None:
        node = residual + self.size
        held = self.leaves.get(residual)
        mask = ALL
        for m in held or ():
            mask &= m
        while node:
            if self.both[node] == mask and node != residual + self.size:
                return
            self.both[node] = mask
            node >>= 1
            if node:
                mask = self.both[2 * node] & self.both[2 * node + 1]

    def put(self, residual: int, mask: int, bin_no: int) -> None:
        heappush(self.leaves.setdefault(residual, {}).setdefault(mask, []), bin_no)
        self._refresh(residual)

    def take(self, need: int, source: int, cluster: int) -> tuple[int, int, int] | None:
        """(residual, bitmap, bin) of the tightest compatible bin, the oldest among equals; it leaves the tree."""

        def free(node: int) -> bool:
            b = self.both[node]
            return b != ALL and not b & source and not b & cluster

        def leaf(residual: int):
            fits = [(bins[0], m) for m, bins in self.leaves.get(residual, {}).items() if not m & source and not m & cluster]
            return min(fits) if fits else None

        stack, node = [], need + self.size
        # Right siblings on the way up from the leaf are the residuals above it, nearest first.
        order = [node]
        while node > 1:
            if node % 2 == 0:
                order.append(node + 1)
            node >>= 1
        for top in order:
            stack = [top]
            while stack:
                n = stack.pop()
                if not free(n):
                    continue
                if n < self.size:
                    stack += (2 * n + 1, 2 * n)
                    continue
                if found := leaf(n - self.size):
                    residual, (bin_no, mask) = n - self.size, found
                    held = self.leaves[residual]
                    heappop(held[mask])
                    if not held[mask]:
                        del held[mask]
                    self._refresh(residual)
                    return residual, mask, bin_no
        return None


def pack_bay(rows: Iterable[tuple[int | None, int, object, object]], capacity: int = CAPACITY) -> list[tuple]:
    """(id, piece, bin, start in the bin, length) of every piece; rows are (id, length, source, cluster)."""
    # the order in which rows arrive does not matter
    rows = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1], str(r[2]), str(r[3])))
    sources, clusters = Counter(r[2] for r in rows), Counter(r[3] for r in rows)
    bits: dict[tuple, int] = {}

    def bit(kind: int, value: object, count: Counter) -> int:
        if value is None or count[value] < 2:
            return 0
        return bits.setdefault((kind, value), 1 << len(bits))

    out, pieces, bins = [], [], 0
    for doc, length, source, cluster in rows:
        whole = length // capacity if length else 0
        for k in range(whole):
            out.append((doc, k, bins, 0, capacity))
            bins += 1
        if length % capacity or not length:
            pieces.append((length % capacity, doc, whole, bit(0, source, sources), bit(1, cluster, clusters)))
    pieces.sort(key=lambda p: (-p[0], p[1] is None, p[1] or 0, p[2], p[3], p[4]))
    held = OpenBins(capacity)
    for length, doc, k, s, c in pieces:
        if found := held.take(length, s, c):
            residual, mask, bin_no = found
        else:
            residual, mask, bin_no = capacity, 0, bins
            bins += 1
        out.append((doc, k, bin_no, capacity - residual, length))
        held.put(residual - length, mask | s | c, bin_no)
    return out


def pack(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source",
    length: Column | None = None, cluster: Column | None = None, capacity: int = CAPACITY, bay_bins: int = BAY_BINS, near: bool = False,
) -> DataFrame:
    """(id_col, piece int, bay int, bin int, start int, length int), one row per piece of every document.

    ``near`` takes the near-copy groups of operator 4 (fingerprints over five-word shingles) as clusters.
    """
    spark = df.sparkSession
    ship(spark)
    text = F.col(text_col)
    length = F.octet_length(text) if length is None else length
    named = F.when(text.isNotNull(), F.xxhash64(text)) if cluster is None or near else cluster
    rows = df.select(
        F.col(id_col).cast("long").alias("id"), F.coalesce(length.cast("long"), F.lit(0)).alias("n"),
        F.col(source_col).cast("string").alias("s"), named.cast("string").alias("c"), text.alias("t"),
    )
    if near:
        # copies share a digest, so the groups are found for digests and no row needs a name of its own
        texts = rows.where("t is not null").select(F.col("c").cast("long").alias("c"), "t")
        groups = near_duplicates(texts, "c", "t", words=5).select(F.col("c").cast("string").alias("c"), F.col("component_id").cast("string").alias("g"))
        groups = groups.groupBy("c").agg(F.min("g").alias("g"))
        rows = materialize(rows.drop("t").groupBy("id", "n", "s", "c").count(), "lengths").join(groups, "c", "left").select("id", "n", "s", F.coalesce("g", "c").alias("c"), "count")
    else:
        rows = rows.drop("t").groupBy("id", "n", "s", "c").count()
    rows = materialize(rows, "lengths")
    total, many = rows.agg(F.sum(F.col("n") * F.col("count")), F.sum("count")).first()
    bays = max(1, -(-(total or 0) // (capacity * bay_bins)), -(-(many or 0) // BAY_ROWS))

    def run(part: pd.DataFrame) -> pd.DataFrame:
        none = lambda v: None if pd.isna(v) else v
        made = pack_bay(((none(i) if none(i) is None else int(i), int(n), none(s), none(c)) for i, n, s, c in zip(part["id"], part["n"], part["s"], part["c"])), capacity)
        out = pd.DataFrame(made, columns=["id", "piece", "bin", "start", "length"])
        out["id"] = out["id"].astype("Int64")
        out.insert(2, "bay", int(part["bay"].iloc[0]))
        return out

    # equal rows are interchangeable: they are counted, numbered and dealt one by one, however many there are
    each = lambda n, name: F.explode(F.sequence(F.lit(0), n)).alias(name)
    dealt = rows.select("*", each(F.floor((F.col("count") - 1) / COPIES).cast("int"), "k")).select(
        "id", "n", "s", "c", "k", each(F.least(F.lit(COPIES), F.col("count") - F.col("k").cast("long") * COPIES).cast("int") - 1, "j")
    )
    dealt = dealt.withColumn("bay", F.pmod(F.xxhash64("id", "n", "k", "j"), F.lit(bays)).cast("int"))
    packed = dealt.select("id", "n", "s", "c", "bay").groupBy("bay").applyInPandas(run, "id long, piece int, bay int, bin int, start int, length int")
    return packed.select(F.col("id").alias(id_col), "piece", "bay", "bin", "start", "length")
