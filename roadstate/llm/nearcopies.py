"""Near-copy stage: SimHash with a multi-index, verified on whole shingle sets, completed by an exact join.

Texts are near copies if their sets of five-word shingles have a Jaccard similarity of 0.8 or more; the groups are the
components of that relation.

1. Operator 4 finds candidates: fingerprints over five-word shingles, the multi-index of ``simhash.near_pairs`` (balls in both
   halves, complete distances of 3 bits or fewer). They are verified on the whole sets and joined into first groups.
2. Fingerprints alone lose links: sets of similarity 0.8 have fingerprints about ten bits apart, and balls that wide match by
   chance in a large table. So an exact join finds the rest. Any two sets of that similarity share an element among
   the first ``n - ceil(0.8 n) + 1`` of each, whatever the order of elements, as long as it is one order for all: every set is
   listed under its first elements, lists meet on equality, size and position rule out pairs that can no longer reach 0.8, and
   pairs that are in one group already are passed over. What is left is verified, so no
   pair is missed or added, hash collisions aside. Elements frequent in a sample of the texts stand last in the order, and so
   do those of passages that still made long lists (``missed``): that bounds the lists of common lines and changes no result.

A pair is verified in two steps. Every set has a bitmap of parities, some bits for each element: the bits in which two bitmaps
differ are at most the elements in which the sets differ, so a pair whose bitmaps differ in more than a ninth of both sizes
together cannot reach 0.8. Only for pairs that pass are the whole sets made and intersected, in integers.

Equal sets are folded first, and so are lists with the same members. The exact join works in rounds: the first pairs each
list's members with one centre only, the set whose first elements stand in the longest lists; the last takes all pairs of a
list that earlier links have not joined. The text that a group's copies were made of has no elements of its own, so it is the
centre of all of the group's lists, and the group is joined by about as many pairs as it has members. Nothing is dropped.

Every row gets a node number of its own, so null and repeated ids are rows like any other. Null texts count as empty,
and texts without words are copies of each other. An empty table stays empty. Columns are kept as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.llm.components import components
from roadstate.llm.sampling import GRAIN
from roadstate.llm.simhash import first_rows, near_pairs, shingle_hashes, simhash_of
from roadstate.runtime import materialize, merged, ship, slices

#: Texts of the sample that finds frequent shingles, texts of it that make one frequent, and how many are listed.
SAMPLE, FREQUENT, LISTED = 20_000, 3, 100_000
#: Members of a list that make it long, and the share of the lists (one in so many) that are looked at for that.
LONG, LOOKED = 8, 16
#: Most rounds that pair the members of a list with one centre, and the new links below which the round of all pairs follows.
STAR_ROUNDS, FEW = 2, 100_000


def set_of(hashes: np.ndarray) -> np.ndarray:
    h = np.unique(hashes.view(np.int64))
    return h if len(h) else np.zeros(1, np.int64)


def shingle_set(text: str | None, words: int = 5) -> np.ndarray:
    """Distinct shingle hashes in ascending order, as signed longs; a text without words has the one element 0."""
    return set_of(shingle_hashes(text, words))


def parities(h: np.ndarray) -> np.ndarray:
    """Bitmap of the parities of elements by their lowest bits: at least two bits an element, a power of two, in longs."""
    size = 1 << min(max(6, int(2 * len(h) - 1).bit_length()), 20)
    odd = np.bincount(h & (size - 1), minlength=size) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.int64)


def prefix_length(n: int) -> int:
    return n - -(-4 * n // 5) + 1


def frequent(rows: DataFrame, words: int, texts: int | None = None) -> np.ndarray:
    """Shingles of at least ``texts`` (``FREQUENT``) texts of a sample, the most frequent last."""
    n = rows.count()
    rank = F.pmod(F.xxhash64("text"), F.lit(GRAIN))
    some = rows.where(rank < F.lit(int(GRAIN * SAMPLE / n))) if n > SAMPLE else rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([shingle_set(t.as_py(), words) for t in b.column("text")]))], ["h"])

    counts = some.select("text").distinct().mapInArrow(run, "h long").groupBy("h").count().where(F.col("count") >= (texts or FREQUENT))
    top = counts.orderBy(F.desc("count"), "h").limit(LISTED).select("h").toPandas()["h"]
    return top.to_numpy(np.int64)[::-1]


def arranger(late: np.ndarray):
    """The function that puts a set into the common order: by hash, with the elements of ``late`` last, as they stand there."""
    order = np.argsort(late)
    sorted_late = late[order]

    def arranged(h: np.ndarray) -> np.ndarray:
        if not len(late):
            return h
        at = np.minimum(np.searchsorted(sorted_late, h), len(late) - 1)
        place = np.where(sorted_late[at] == h, order[at] + 1, 0)
        return h[np.argsort(place, kind="stable")]

    return arranged


def missed(rows: DataFrame, words: int, late: np.ndarray) -> np.ndarray:
    """Elements to stand before ``late``: those of passages whose lists are long although the sample had too few of them.

    Two members of every long list looked at, as many as a sample holds, show the passages that its members share.
    """
    arranged = arranger(late)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            first = [arranged(h)[: prefix_length(len(h))] for h in (shingle_set(t.as_py(), words) for t in b.column("text"))]
            first = [h[h % LOOKED == 0] for h in first]
            node = np.repeat(b.column("node").to_numpy(), [len(h) for h in first])
            yield pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), pa.array(np.concatenate([*first, np.zeros(0, np.int64)]), pa.int64())], ["node", "key"])

    def chosen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(np.isin(b.column("node").to_numpy(), some)))

    keys = rows.mapInArrow(run, "node long, key long")
    ends = keys.groupBy("key").agg(F.count("*").alias("count"), F.min("node").alias("a"), F.max("node").alias("b")).where(F.col("count") >= LONG)
    ends = ends.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    some = ends.orderBy(F.xxhash64("node"), "node").limit(SAMPLE).toPandas()["node"].to_numpy(np.int64)
    if not len(some):
        return np.zeros(0, np.int64)
    found = frequent(rows.mapInArrow(chosen, rows.schema), words, 2)
    return found[~np.isin(found, late)]


def listed(rows: DataFrame, words: int) -> DataFrame:
    """(node, digest, fp, n, bits, prefix): fingerprint of the row, size and parities of its set, and its first elements in the common order."""
    late = frequent(rows, words)
    arranged = arranger(np.concatenate((missed(rows, words, late), late)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            digest, fp, n, bits, first = [], [], [], [], []
            for t in b.column("text"):
                hashes = shingle_hashes(t.as_py(), words)
                h = set_of(hashes)
                digest.append(xxhash.xxh3_128_digest(h.tobytes()))
                fp.append(simhash_of(hashes))
                n.append(len(h))
                bits.append(parities(h))
                # a copy, so that the whole set goes
                first.append(arranged(h)[: prefix_length(len(h))].copy())
            long, longs = pa.int64(), pa.list_(pa.int64())
            made = [pa.array(digest, pa.binary()), pa.array(np.array(fp, np.uint64).view(np.int64)), pa.array(n, long), pa.array(bits, longs), pa.array(first, longs)]
            yield pa.RecordBatch.from_arrays([b.column("node"), *made], ["node", "digest", "fp", "n", "bits", "prefix"])

    return rows.mapInArrow(run, "node long, digest binary, fp long, n long, bits array<long>, prefix array<long>")


def whole_sets(rows: DataFrame, words: int) -> DataFrame:
    """(node, h): the whole shingle set of every row, 32 bits an element."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            h = [np.unique(shingle_set(t.as_py(), words).astype(np.int32)) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.array(h, pa.list_(pa.int32()))], ["node", "h"])

    return rows.mapInArrow(run, "node long, h array<int>")


def may_reach(a: str, b: str, n: str, m: str):
    """Whether the bitmaps ``a`` and ``b`` of sets of sizes ``n`` and ``m`` leave room for 0.8; the larger one is folded onto the smaller."""
    k = F.least(F.size(a), F.size(b))
    xor = lambda x, y: x.bitwiseXOR(y)
    fold = lambda c: F.when(F.size(c) > k, F.zip_with(F.slice(c, 1, k), F.slice(c, k + 1, k), xor)).otherwise(F.col(c))
    apart = F.aggregate(F.zip_with(fold(a), fold(b), lambda x, y: F.bit_count(xor(x, y))), F.lit(0), lambda s, x: s + x)
    # sizes more than one folding apart cannot reach 0.8
    return (F.greatest(F.size(a), F.size(b)) <= 2 * k) & (9 * apart <= F.col(n) + F.col(m))


def verified(pairs: DataFrame, lists: DataFrame, rows: DataFrame, words: int) -> DataFrame:
    """The pairs (a, b) whose whole sets have a similarity of 0.8 or more; ``lists`` has (node, n, bits)."""
    x = merged(pairs, lists.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("bits").alias("x")), "a")
    x = merged(x, lists.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("bits").alias("y")), "b")
    left = materialize(x.where(may_reach("x", "y", "na", "nb")).select("a", "b"), "pairs")
    nodes = materialize(left.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "nodes")
    sets = materialize(whole_sets(merged(rows, nodes, "node", "left_semi"), words), "sets")
    z = merged(left, sets.select(F.col("node").alias("a"), F.col("h").alias("ha")), "a")
    z = merged(z, sets.select(F.col("node").alias("b"), F.col("h").alias("hb")), "b")
    return z.where(9 * F.size(F.array_intersect("ha", "hb")) >= 4 * (F.size("ha") + F.size("hb"))).select("a", "b")


def by_fingerprint(distinct: DataFrame, rows: DataFrame, words: int, max_bits: int = 3) -> DataFrame:
    """(node, component) of the sets that operator 4 joins: fingerprints at ``max_bits`` or fewer, verified on the whole sets."""
    first = materialize(distinct.groupBy("fp").agg(F.min("node").alias("node")), "fingerprints")
    same = merged(distinct.select("fp", F.col("node").alias("b")), first.withColumnRenamed("node", "a"), "fp").where("a <> b").select("a", "b")
    pairs = materialize(near_pairs(first, max_bits).union(same).distinct(), "pairs")
    return materialize(components(verified(pairs, distinct, rows, words)), "labels")


def _possible(a: str, b: str):
    """Whether sizes and positions of a shared element leave room for 0.8."""
    n, m, i, j = (F.col(c) for c in (f"{a}.n", f"{b}.n", f"{a}.pos", f"{b}.pos"))
    return (F.least(n, m) * 5 >= F.greatest(n, m) * 4) & (9 * (F.least(n - i, m - j)) >= 4 * (n + m))


def folded(lists: DataFrame) -> DataFrame:
    """(key, node, n, pos, weight): the lists of two members or more, one for all that have the same members.

    ``pos`` is a member's first position in those lists, so that no pair is ruled out that one of them would let pass.
    ``weight`` is the mean length of the lists of the node's whole prefix; lists of one member count nothing.
    """
    spread = lists.select("node", "n", F.posexplode("prefix").alias("pos", "key"))
    marks = (F.bit_xor(F.xxhash64("node", F.lit(i))).alias(f"m{i}") for i in (1, 2))
    shared = spread.groupBy("key").agg(F.count("*").alias("count"), *marks).where("count > 1")
    met = merged(spread, shared, "key").withColumn("key", F.struct("m1", "m2"))
    one = materialize(met.groupBy("key", "node", "n").agg(F.min("pos").alias("pos"), F.sum("count").alias("sum")), "lists")
    length = F.col("n") - F.ceil(4 * F.col("n") / 5) + 1
    weights = one.groupBy("node", "n").agg(F.sum("sum").alias("all")).select("node", (F.col("all") / length).alias("weight"))
    return merged(one.drop("sum"), weights, "node")


def links(lists: DataFrame, rows: DataFrame, words: int, labels: DataFrame | None = None) -> DataFrame:
    """(node, component) of the nodes that have a near copy; ``lists`` is (node, n, bits, prefix) of distinct sets, ``labels`` what is joined already."""
    spread = materialize(folded(lists), "lists")
    star, turn = True, 0
    while True:
        at = spread.withColumn("label", F.col("node"))
        if labels is not None:
            at = merged(spread, labels, "node", "left").withColumn("label", F.coalesce("component", "node")).drop("component")
            open_keys = at.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("key")
            at = merged(at, open_keys, "key")
        at = materialize(at.select("key", "node", "n", "pos", "weight", "label"), "lists")
        pairs = materialize(candidates(at, star, turn), "pairs")
        new = materialize(verified(pairs, lists, rows, words), "near")
        joined = new if labels is None else new.union(labels.where("node <> component").toDF("a", "b"))
        labels = materialize(components(joined), "labels")
        if not star:
            return labels
        turn += 1
        star = turn < STAR_ROUNDS and new.count() >= FEW


def candidates(at: DataFrame, star: bool, turn: int = 0) -> DataFrame:
    """(a, b): the pairs of a list under two labels that sizes and positions allow, all of them or those with the list's centre."""
    if star:
        # the set in the longest lists; from the second round on one at random
        best = F.struct("weight", F.xxhash64("node")) if not turn else F.struct(F.xxhash64("node", F.lit(turn)))
        other = at.groupBy("key").agg(F.max_by(F.struct("node", "n", "pos", "label"), best).alias("c")).select("key", "c.*")
    else:
        other = at
    cross = F.col("x.node") != F.col("y.node") if star else F.col("x.node") < F.col("y.node")
    met = merged(at.alias("x"), other.alias("y"), "key").where(cross & (F.col("x.label") != F.col("y.label")) & _possible("x", "y"))
    return met.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5) -> DataFrame:
    """The rows of ``df``, one per group of near copies: that of the smallest id, nulls last."""
    ship(df.sparkSession)
    keyed = materialize(df.withColumn("_node", F.monotonically_increasing_id()), "rows")
    rows = keyed.select(F.col("_node").alias("node"), F.col(text_col).alias("text"))
    lists = materialize(listed(rows, words), "shingles")
    folds = lists.groupBy("digest").agg(F.min("node").alias("rep"))
    folds = materialize(folds, "folds")
    distinct = materialize(merged(lists, folds.select(F.col("rep").alias("node")), "node", "left_semi").select("node", "fp", "n", "bits", "prefix"), "distinct")
    labels = links(distinct, rows, words, by_fingerprint(distinct, rows, words))
    groups = merged(folds, labels, F.col("rep") == F.col("node"), "left").select("digest", F.coalesce("component", "rep").alias("component"))
    member = merged(lists.select("node", "digest"), groups, "digest").select("node", "component")
    return first_rows(keyed, member, id_col).select(*df.columns)
