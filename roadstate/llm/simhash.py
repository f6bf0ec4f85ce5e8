"""Near-duplicate grouping by 64-bit SimHash with a multi-index over fingerprint halves.

A fingerprint is made of the XXH64 hashes (seed 42) of all word shingles of a whole text, repeats
included. Two fingerprints link at ``max_bits`` = 3 differing bits or fewer. If both 32-bit halves of
two fingerprints differ in two bits or more, they differ in four: so one half lies in a Hamming ball
of radius one around the other's. Every distinct fingerprint enters the index table once per half; the
probe side enumerates the ball of each half, keeping only the flips from 0 to 1 (the other end of the
pair makes the flip from 1 to 0), joins the table on equality and the full distance is verified.

Copies share a fingerprint and are folded to their smallest doc_id before the search. The links found
in a task become a spanning forest there, and the forest goes through distributed star contraction. Joins are merged, none is
broadcast: every side grows with the table, and a broadcast would be built in the driver.

Null texts count as empty; a text without words has fingerprint zero, which links like any other.
Rows with a null id are rows like any other; a component's id is null only if all of its ids are. Repeated ids are kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.llm.components import components
from roadstate.runtime import materialize, merged, ship

#: Bits of a half and the mask of the lower one.
HALF, MASK = 32, (1 << 32) - 1


def shingle_hashes(text: str | None, words: int = 3) -> np.ndarray:
    """XXH64 (seed 42) of every word shingle, in order; the whole sequence if it is shorter."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    if len(tokens) <= words:
        return np.array([xxhash.xxh64_intdigest(b" ".join(tokens), 42)], np.uint64)
    flat = b" ".join(tokens)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(tokens) - words + 1].tolist()
    digest = xxhash.xxh64_intdigest
    return np.array([digest(flat[a:b], 42) for a, b in zip(starts, ends[words - 1 :].tolist())], np.uint64)


def simhash64(text: str | None, words: int = 3) -> int:
    """The fingerprint as an unsigned integer: bit i is set if it is in over half the hashes."""
    return simhash_of(shingle_hashes(text, words))


def simhash_of(h: np.ndarray) -> int:
    if not len(h):
        return 0
    counts = np.zeros(64, np.int64)
    for i in range(0, len(h), 65536):
        bits = np.unpackbits(h[i : i + 65536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        counts += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(h), bitorder="little").view(np.uint64)[0])


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3) -> DataFrame:
    """(id, fp): the fingerprint of every row as a signed long."""
    ship(df.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fp = np.array([simhash64(t, words) for t in b["text"]], np.uint64).view(np.int64)
            yield pd.DataFrame({"id": b["id"], "fp": fp})

    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInPandas(run, "id long, fp long")


def _halves(fp: str = "fp"):
    c = F.col(fp)
    return F.shiftrightunsigned(c, HALF), c.bitwiseAND(F.lit(MASK))


def near_pairs(distinct: DataFrame, max_bits: int = 3) -> DataFrame:
    """(a, b): node ids of distinct fingerprints at ``max_bits`` or fewer differing bits.

    ``distinct`` has (fp, node), one row per fingerprint. A pair may come twice.
    """
    if not 0 <= max_bits <= 3:
        raise ValueError("halves with balls of radius one find pairs of at most 3 differing bits")
    high, low = _halves()
    table = distinct.select(
        F.explode(F.array(*(F.struct(F.lit(i).alias("half"), k.alias("key")) for i, k in ((0, high), (1, low))))).alias("t"), "fp", "node"
    ).select("t.half", "t.key", "fp", "node")
    flips = F.transform(F.sequence(F.lit(0), F.lit(HALF - 1)), lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i))
    ball = F.concat(F.array(F.col("key")), F.transform(F.filter(flips, lambda m: F.col("key").bitwiseAND(m) == 0), lambda m: F.col("key").bitwiseOR(m)))
    probes = table.select("half", F.col("key").alias("own"), F.explode(ball).alias("key"), F.col("fp").alias("pfp"), F.col("node").alias("pnode"))
    # Equal keys meet in both orders; a flipped key meets its partner in one order only.
    once = (F.col("own") != F.col("key")) | (F.col("pfp") < F.col("fp"))
    close = F.bit_count(F.col("pfp").bitwiseXOR(F.col("fp"))) <= max_bits
    return merged(table, probes, ["half", "key"]).where(once & close).select(F.col("pnode").alias("a"), F.col("node").alias("b"))


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, max_bits: int = 3) -> DataFrame:
    """(id_col, fingerprint, component_id): one row per row of ``df``.

    ``component_id`` is the smallest id reachable over links, the row's own included.
    """
    fp = materialize(fingerprints(df, id_col, text_col, words), "fingerprints")
    # The nodes are the fingerprints, which are never null; an id may be, or stand for several fingerprints.
    distinct = fp.groupBy("fp").agg(F.min("id").alias("least"))
    labels = components(near_pairs(distinct.select("fp", F.col("fp").alias("node")), max_bits))
    classes = merged(distinct, labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    least = classes.groupBy("component").agg(F.min("least").alias("component_id"))
    return merged(fp, merged(classes, least, "component").select("fp", "component_id"), "fp").select(
        F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def first_rows(keyed: DataFrame, member: DataFrame, id_col: str) -> DataFrame:
    """The rows of ``keyed``, which number themselves in ``_node``, without those of a group that are not its first.

    ``member`` is (node, component). The first row has the smallest id, nulls last, and then the smallest number.
    """
    many = member.groupBy("component").count().where("count > 1").select("component")
    member = materialize(merged(member, many, "component"), "members")
    ids = keyed.select(F.col("_node").alias("node"), F.col(id_col).alias("id"))
    ids = merged(ids, member, "node")
    best = ids.groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "node")).alias("first"))
    dropped = merged(member, best, "component").where("node <> first.node").select(F.col("node").alias("_node"))
    return merged(keyed, dropped, "_node", "left_anti")


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, max_bits: int = 3) -> DataFrame:
    """The rows of ``df``, one per group: that of the smallest id, nulls last. Ids may be null or repeated."""
    keyed = materialize(df.withColumn("_node", F.monotonically_increasing_id()), "rows")
    groups = near_duplicates(keyed, "_node", text_col, words, max_bits)
    member = groups.select(F.col("_node").alias("node"), F.col("component_id").alias("component"))
    return first_rows(keyed, member, id_col).select(*df.columns)
