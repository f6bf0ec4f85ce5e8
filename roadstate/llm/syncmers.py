"""Document fingerprints from closed syncmers.

A k-mer of code points is an anchor if the smallest hash among its s-mers stands at its first or last s-mer.
That depends on the k-mer alone, so an edit moves no anchor outside its reach, unlike windowed minimizers; any
run of k-s+1 k-mers holds one. A text's fingerprint is its ``SKETCH`` smallest distinct 32-bit anchor hashes
in hex, a bottom sketch: two fingerprints give the likeness (the Jaccard measure of the anchor sets), exactly
where both texts have fewer anchors. A text without an anchor has the hash of the whole text as its only one;
an empty text has the empty fingerprint. Two empty fingerprints have likeness 1, an empty and another 0.

Hashes are differences of prefix sums of code points times powers of an odd number (mod 2^64), scaled back by the
inverse power and mixed: all k-mers of many texts cost a few array operations. Long texts go in blocks.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.runtime import ship

K, S, SKETCH = 16, 10, 128
BLOCK, GROUP_DOCS, GROUP_CHARS, MOST_BUCKETS = 1 << 20, 500, 2_000_000, 20_000
NULL_KEY = -(1 << 63)
_ODD = 0x9E3779B97F4A7C15
_powers: list[np.ndarray] = []


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        n = max(n, BLOCK + 64)
        _powers[:] = [np.cumprod(np.full(n, p, np.uint64)) for p in (_ODD, pow(_ODD, -1, 1 << 64))]
    return _powers[0], _powers[1]


def _mix(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return z ^ (z >> np.uint64(29))


def anchors(codes: np.ndarray, k: int = K, s: int = S) -> tuple[np.ndarray, np.ndarray]:
    """(positions, 32-bit hashes) of the closed syncmers of an array of code points."""
    if len(codes) > BLOCK:
        parts = [(i, anchors(codes[i : i + BLOCK], k, s)) for i in range(0, len(codes) - k + 1, BLOCK - k + 1)]
        return np.concatenate([p + i for i, (p, _) in parts]), np.concatenate([h for _, (_, h) in parts])
    n = len(codes) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint32)
    power, inverse = _tables(len(codes))
    sums = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum((codes.astype(np.uint64) + np.uint64(1)) * power[: len(codes)], out=sums[1:])
    small = _mix((sums[s:] - sums[:-s]) * inverse[: len(codes) - s + 1])
    least, width, want = small, 1, k - s + 1
    while width < want:
        step = min(width, want - width)
        least = np.minimum(least[: len(least) - step], least[step:])
        width += step
    at = np.flatnonzero((small[:n] == least) | (small[want - 1 :] == least))
    return at, (_mix((sums[at + k] - sums[at]) * inverse[at] + np.uint64(k)) >> np.uint64(32)).astype(np.uint32)


def codes_of(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def many_anchors(texts: list[str], k: int = K, s: int = S) -> list[tuple[np.ndarray, np.ndarray]]:
    """``anchors`` of each text, found in one pass over all of them."""
    sizes = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(sizes)
    at, h = anchors(codes_of("".join(texts)), k, s)
    owner = np.searchsorted(ends, at, side="right")
    inside = at + k <= ends[np.minimum(owner, len(ends) - 1)] if len(ends) else np.zeros(0, bool)
    at, h, owner = at[inside], h[inside], owner[inside]
    cuts = np.searchsorted(owner, np.arange(len(texts) + 1))
    starts = ends - sizes
    return [(at[a:b] - starts[i], h[a:b]) for i, (a, b) in enumerate(zip(cuts[:-1], cuts[1:]))]


def whole_hash(text: str) -> np.ndarray:
    """The only anchor of a text that has no syncmer."""
    if not text:
        return np.zeros(0, np.uint32)
    return np.frombuffer(hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=4).digest(), np.uint32)


def sketch(hashes: np.ndarray, text: str, size: int = SKETCH) -> np.ndarray:
    return np.unique(hashes if len(hashes) else whole_hash(text))[:size]


def hex_of(values: np.ndarray) -> str:
    return values.astype(">u4").tobytes().hex()


def likeness(a: np.ndarray, b: np.ndarray, size: int = SKETCH) -> float:
    """Jaccard measure from two bottom sketches."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    both = np.sort(np.concatenate((a, b)))
    twice = both[1:] == both[:-1]
    distinct = np.concatenate(([True], ~twice))
    rank = np.cumsum(distinct)
    top = min(size, int(rank[-1]))
    return float(np.count_nonzero(twice & (rank[1:] <= top)) / top)


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, s: int = S, size: int = SKETCH) -> DataFrame:
    """(id_col long, fingerprint): one row per row; null texts are empty."""
    ship(df.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for i in range(0, len(b), GROUP_DOCS):
                part = b.iloc[i : i + GROUP_DOCS]
                texts = [t or "" for t in part["text"]]
                yield pd.DataFrame({"id": part["id"], "fingerprint": [hex_of(sketch(h, t, size)) for (_, h), t in zip(many_anchors(texts, k, s), texts)]})

    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInPandas(run, "id long, fingerprint string").withColumnRenamed("id", id_col)


def anchor_rows(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, s: int = S) -> DataFrame:
    """(id_col, pos int, anchor long): every anchor of every text, for positional matching by a join on anchor."""
    ship(df.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for i, t in zip(b["id"], b["text"]):
                at, h = anchors(codes_of(t or ""), k, s)
                yield pd.DataFrame({"id": pd.array([i] * len(at), "Int64"), "pos": at.astype(np.int32), "anchor": h.astype(np.int64)})

    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInPandas(run, "id long, pos int, anchor long").withColumnRenamed("id", id_col)


def compare_group(texts: list[str]) -> list[tuple]:
    """Result columns of each text but the last, which is only the next one of the text before it."""
    found = many_anchors(texts)
    sketches = [sketch(h, t) for (_, h), t in zip(found, texts)]
    edits, joints = [], []
    for own, after in zip(texts, texts[1:]):
        cut, m = len(own) - len(own) // 4, len(own) // 4
        edits.append((own[:cut] + after[:m], cut, min(m, len(after))))
        joints.append(own[max(0, cut - K + 1) : cut] + after[: min(m, K - 1)])
    out = []
    for i, ((edited, cut, m), (_, joint)) in enumerate(zip(edits, many_anchors(joints))):
        (p, h), (q, g) = found[i], found[i + 1]
        if m:
            kept = np.concatenate((h[p + K <= cut], g[q + K <= m], joint))
        else:
            kept = h[p + K <= cut]
        new = sketch(kept, edited)
        out.append((
            len(texts[i]), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), hex_of(sketches[i]), hex_of(new),
            likeness(sketches[i], new), likeness(sketches[i], sketches[i + 1]),
        ))
    return out


def with_edits(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", bucket_rows: int = 4096) -> DataFrame:
    """(id_col, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next).

    The edited text is the text with its last floor(n/4) code points replaced by as many first ones (or all) of
    the next row's, in ascending id (rows of one id by text; null ids first); the last row is followed by the first.

    Rows are cut into buckets of consecutive ids, each with the first row of the next bucket as a guest, so
    every row meets the one after it while the buckets stream. Anchors of the edited text are those inside the kept
    part, those inside the next text's beginning, and the few across the seam.
    """
    spark = df.sparkSession
    ship(spark)
    rows = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY)).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    n = rows.count()
    buckets = int(min(MOST_BUCKETS, max(1, -(-n // bucket_rows))))
    bounds = np.zeros(0, np.int64)
    if buckets > 1:
        shares = [float(x) for x in np.arange(1, buckets) / buckets]
        bounds = np.unique(np.array(rows.agg(F.percentile_approx("id", shares, max(10_000, 20 * buckets))).first()[0], np.int64))

    @F.pandas_udf("int")
    def bucket(ids: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(bounds, ids.to_numpy(np.int64), side="right").astype(np.int32))

    dealt = rows.withColumn("bucket", bucket("id") if len(bounds) else F.lit(0)).withColumn("guest", F.lit(0))
    # A row per bucket: bounded by MOST_BUCKETS.
    heads = sorted((r[0], r[1]) for r in dealt.groupBy("bucket").agg(F.min("id").alias("id")).collect())
    homes = [(head, heads[i - 1][0]) for i, (_, head) in enumerate(heads)]
    hosts = spark.createDataFrame(homes, "id long, bucket int")
    guests = rows.join(F.broadcast(hosts), "id").groupBy("id", "bucket").agg(F.min("text").alias("text"))
    guests = guests.select("id", "text", "bucket", F.lit(1).alias("guest"))
    streams = dealt.union(guests).repartition(max(1, len(heads)), "bucket").sortWithinPartitions("bucket", "guest", "id", "text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids: list[int] = []
        texts: list[str] = []
        chars = 0

        def out() -> pd.DataFrame:
            got = compare_group(texts)
            return pd.DataFrame([(i, *r) for i, r in zip(ids, got)], columns=["id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

        for b in batches:
            for i, t, guest in zip(b["id"].tolist(), b["text"].tolist(), b["guest"].tolist()):
                ids.append(i)
                texts.append(t)
                chars += len(t)
                if guest or len(ids) > GROUP_DOCS or chars > GROUP_CHARS:
                    if len(texts) > 1:
                        yield out()
                    ids, texts = ([], []) if guest else (ids[-1:], texts[-1:])
                    chars = sum(map(len, texts))

    schema = "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    found = streams.mapInPandas(run, schema)
    return found.select(F.when(F.col("id") != NULL_KEY, F.col("id")).alias(id_col), *[c for c in found.columns if c != "id"])
