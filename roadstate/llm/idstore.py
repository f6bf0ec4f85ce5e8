"""Binary token-id output with a minimal perfect hash index for keyed access.

A store is a folder of two Parquet tables that any Spark reader opens, whatever the file system:

``payload``  one row per segment: (part, seg, first, n, ids, keys, runs, lens, width). ``ids`` holds raw little-endian ids
             (``width`` u2 if the vocabulary allows it, else u4) of consecutive documents in ascending key
             order; ``first`` counts the ids before it in its part; parts are ranges of keys, in order.
``index``    one row per bucket of keys: a minimal perfect hash over the bucket's keys (levels of bits, ranks by
             block) and, in slot order, a 32-bit fingerprint of the key, its part, segment, offset and length.
             A lookup hashes the key, finds its slot by a few bit tests, compares the fingerprint and has
             the place of the ids: constant time, and a key that was not stored is refused.

The key of a row is its document id and its run number among the rows of one id, so repeated ids keep their own
payloads. Null ids come first and have the smallest long as key. Null texts are empty and have the end id alone.

Text is encoded by the tokenizers library. A piece that starts at a single space or line feed is encoded independently of
what stands before, so the pieces of some megabytes of text are numbered, each distinct one is encoded once and remembered by
a worker (at most ``REMEMBERED`` of them), and the ids are laid out by number. Texts that start with white space, hold runs of it
that could join across such a cut, or hold special tokens are encoded whole.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator
from functools import lru_cache
from itertools import islice

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadstate.llm.wordtable import cut_rows, kind_of, tokenizer_json, tokenizer_of
from roadstate.runtime import ship

SEGMENT_IDS, BUCKET_KEYS, REMEMBERED, KEPT, STEP_BYTES = 1 << 19, 1 << 15, 450_000, 300_000, 12 << 20
NULL_KEY = -(1 << 63)
_SPACE = r"[\t-\r\x1c-\x20\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
#: White space at the start, three in a run, or two at the end.
WHOLE = rf"\A{_SPACE}|{_SPACE}{_SPACE}(?:{_SPACE}|\z)"
#: Bytes that a byte-level vocabulary shows by another letter, beyond ASCII; letters, then marks that no rule of the tokenizer joins to letters.
HIDDEN = re.compile("[\x7f-\xa0\xad]")
WORD = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([!-&(-/:-@\[-`{-~]*)")

PAYLOAD = T.StructType([
    T.StructField("part", T.IntegerType()), T.StructField("seg", T.IntegerType()), T.StructField("first", T.LongType()),
    T.StructField("n", T.LongType()), T.StructField("ids", T.BinaryType()), T.StructField("keys", T.ArrayType(T.LongType())),
    T.StructField("runs", T.ArrayType(T.IntegerType())), T.StructField("lens", T.ArrayType(T.IntegerType())), T.StructField("width", T.StringType()),
])
PAYLOAD_ARROW = pa.schema([
    ("part", pa.int32()), ("seg", pa.int32()), ("first", pa.int64()), ("n", pa.int64()), ("ids", pa.binary()),
    ("keys", pa.list_(pa.int64())), ("runs", pa.list_(pa.int32())), ("lens", pa.list_(pa.int32())), ("width", pa.string()),
])


# ---- encoding ---------------------------------------------------------------------------------------------

class Pieces(dict):
    """A piece to its ids as bytes: one that starts with a line feed stands as it is, any other follows a space."""

    def __init__(self, tokenizer, kind: str):
        super().__init__()
        self.tokenizer, self.code, self.model = tokenizer, {"<u2": "H", "<u4": "I"}[kind], tokenizer.model
        shown = bytes_to_letters()
        self.letters = {b: c for b, c in enumerate(shown) if chr(b) != c}
        self.space, self.feed, self.marks = shown[32], self.of_text("\n"), {}

    def pack(self, ids: list[int]) -> bytes:
        return struct.pack(f"<{len(ids)}{self.code}", *ids)

    def of_text(self, text: str) -> bytes:
        return self.pack(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def of_letters(self, word: str, before: str = "") -> bytes:
        if not word.isascii():
            word = word.encode().decode("latin-1")
            if HIDDEN.search(word):
                word = word.translate(self.letters)
        return self.pack([t.id for t in self.model.tokenize(before + word)])

    def __missing__(self, piece: str) -> bytes:
        fed = piece[:1] == "\n"
        found = WORD.fullmatch(piece, 1 if fed else 0)
        if not found:
            out = self.feed + self.of_text(piece[1:]) if fed else self.of_text(" " + piece)
        elif found[2]:
            root = piece[: found.end(1)]
            often, out = root in self, self[root]
            if found[2] not in self.marks:
                self.marks[found[2]] = self.of_text(found[2])
            out += self.marks[found[2]]
            if not often:  # the word alone is remembered until it comes again
                return out
        else:
            out = self.feed + self.of_letters(found[1]) if fed else self.of_letters(piece, self.space)
        self[piece] = out
        return out


def bytes_to_letters() -> list[str]:
    """The letter by which byte-level vocabularies show each byte: itself if printable, else one from U+0100 on, in order."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(others)) for b in range(256)]


class Encoder:
    """Whole texts to ids, remembering pieces."""

    def __init__(self, vocabulary: str):
        self.tokenizer = tokenizer_of(vocabulary)
        self.kind = kind_of(self.tokenizer)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.pieces = Pieces(self.tokenizer, self.kind)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in order, number of ids by text) of an array of strings without nulls."""
        whole = pc.match_substring_regex(texts, WHOLE)
        for token in self.special:
            whole = pc.or_(whole, pc.match_substring(texts, token))
        held = pc.if_else(whole, "", texts)
        # A line feed before each text lets its first piece stand as it is; the ids of both are taken off again.
        cut = pc.split_pattern(pc.replace_substring(pc.binary_join_element_wise("", held, "\n"), "\n", " \n"), " ")
        coded = cut.flatten().dictionary_encode()
        words = [self.pieces[w] for w in coded.dictionary.to_numpy(zero_copy_only=False)]
        if len(self.pieces) > REMEMBERED:  # the first ones learned are the most frequent ones
            kept = list(islice(self.pieces.items(), KEPT))
            self.pieces.clear()
            self.pieces.update(kept)
        step = np.dtype(self.kind).itemsize
        size = np.fromiter(map(len, words), np.int64, len(words)) // step
        flat, at = np.frombuffer(b"".join(words), self.kind), coded.indices.to_numpy()
        n = size[at]
        upto = np.concatenate(([0], np.cumsum(n)))
        first = np.cumsum(size) - size
        ids = flat[np.repeat(first[at] - upto[:-1], n) + np.arange(upto[-1])]
        ends = upto[cut.offsets.to_numpy() - cut.offsets[0].as_py()]
        head = len(self.pieces.of_text(" ")) // step + len(self.pieces.feed) // step
        own = np.ones(len(ids), bool)
        own[(ends[:-1, None] + np.arange(head)).ravel()] = False
        ids, lens = ids[own], np.diff(ends) - head
        odd = np.flatnonzero(whole.to_numpy(zero_copy_only=False))
        if not len(odd):
            return ids, lens
        parts = np.split(ids, np.cumsum(lens)[:-1])
        for i in odd.tolist():
            parts[i] = np.array(self.tokenizer.encode(texts[i].as_py(), add_special_tokens=False).ids, self.kind)
        return np.concatenate(parts), np.array([len(p) for p in parts], np.int64)


@lru_cache(maxsize=1)
def encoder_of(vocabulary: str) -> Encoder:
    """A worker's encoder, with the pieces that it remembers, kept between tasks."""
    return Encoder(vocabulary)


# ---- minimal perfect hash ---------------------------------------------------------------------------------

def mix(x: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit finaliser; a bijection for each seed."""
    with np.errstate(over="ignore"):
        z = x.astype(np.uint64) + np.uint64((0x9E3779B97F4A7C15 * (seed + 1)) & (2**64 - 1))
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


def key_hash(ids: np.ndarray, runs: np.ndarray) -> np.ndarray:
    """64 bits of (document id, run): a bijection of the id for run 0."""
    a = mix(np.asarray(ids, np.int64).view(np.uint64), 100)
    r = np.asarray(runs, np.int64).view(np.uint64)
    return np.where(r == 0, a, mix(a ^ mix(r, 101), 102))


class PerfectHash:
    """Distinct 64-bit keys to 0..n-1. Each level keeps the keys that meet no other there; the rest go on."""

    def __init__(self, sizes: list[int], bits: np.ndarray):
        self.sizes, self.bits = sizes, bits
        self.starts = np.cumsum([0, *sizes])
        self.ranks = np.cumsum(np.concatenate(([0], bits.reshape(-1, 64).sum(axis=1, dtype=np.int64))))[:-1]

    @classmethod
    def build(cls, keys: np.ndarray, levels: int = 64) -> PerfectHash:
        if len(np.unique(keys)) != len(keys):
            raise ValueError("keys must be distinct")
        sizes, parts, left = [], [], keys
        for level in range(levels):
            if not len(left):
                break
            size = -(-max(64, int(1.5 * len(left))) // 64) * 64
            at = (mix(left, level) % np.uint64(size)).astype(np.int64)
            alone = np.bincount(at, minlength=size) == 1
            sizes.append(size)
            parts.append(alone)
            left = left[~alone[at]]
        if len(left):
            raise RuntimeError("keys left without a slot")
        return cls(sizes, np.concatenate(parts) if parts else np.zeros(0, bool))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 where no level has its bit (surely no key of the set)."""
        out, todo = np.full(len(keys), -1, np.int64), np.arange(len(keys))
        for level, size in enumerate(self.sizes):
            at = (mix(keys[todo], level) % np.uint64(size)).astype(np.int64) + self.starts[level]
            hit = self.bits[at]
            found = at[hit]
            block = found // 64
            inside = (self.bits.reshape(-1, 64)[block] & (np.arange(64) < (found % 64)[:, None])).sum(axis=1)
            out[todo[hit]] = self.ranks[block] + inside
            todo = todo[~hit]
        return out

    def dump(self) -> tuple[bytes, bytes]:
        return np.array(self.sizes, "<i8").tobytes(), np.packbits(self.bits).tobytes()

    @classmethod
    def load(cls, sizes: bytes, bits: bytes) -> PerfectHash:
        s = np.frombuffer(sizes, "<i8").tolist()
        return cls(s, np.unpackbits(np.frombuffer(bits, np.uint8), count=sum(s)).astype(bool))


#: A slot: fingerprint of the key, part, segment, offset in ids, length in ids.
SLOT = np.dtype([("print", "<u4"), ("part", "<i4"), ("seg", "<i4"), ("at", "<i8"), ("n", "<i8")])


# ---- writing ----------------------------------------------------------------------------------------------

def write(df: DataFrame, path: str, vocabulary_path: str, id_col: str = "doc_id", text_col: str = "text", end_id: int | None = None) -> None:
    """Write the store at ``path`` in ascending order of ``id_col``; ``end_id`` is appended to each row's ids."""
    spark = df.sparkSession
    ship(spark)
    held = spark.sparkContext.broadcast(tokenizer_json(vocabulary_path))
    rows = df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY)).alias("id"), F.col(text_col).alias("text"))
    # Rows of one id stay in one part; the text orders them there.
    ordered = rows.repartitionByRange("id").sortWithinPartitions("id", "text")

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(held.value)
        tail = np.array([] if end_id is None else [end_id], encoder.kind)
        part, seg, first, last, run = TaskContext.get().partitionId(), 0, 0, None, 0
        keys, runs, lens, blobs, size = [], [], [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal seg, first, keys, runs, lens, blobs, size
            ids = np.concatenate(blobs).tobytes()
            row = {"part": part, "seg": seg, "first": first, "n": size, "ids": ids, "keys": keys, "runs": runs, "lens": lens, "width": encoder.kind[1:]}
            seg, first = seg + 1, first + size
            keys, runs, lens, blobs, size = [], [], [], [], 0
            return pa.RecordBatch.from_pylist([row], PAYLOAD_ARROW)

        for batch in batches:
            batch = pa.RecordBatch.from_arrays([batch.column(0), pc.fill_null(batch.column(1), "")], ["id", "text"])
            for b in cut_rows(batch, 1, STEP_BYTES):
                ids, n = encoder.encode(b.column(1))
                ends = np.cumsum(n)
                for key, a, e in zip(b.column(0).to_pylist(), (ends - n).tolist(), ends.tolist()):
                    run = run + 1 if key == last else 0
                    last = key
                    keys.append(key)
                    runs.append(run)
                    lens.append(e - a + len(tail))
                    blobs += (ids[a:e], tail)
                    size += lens[-1]
                    if size >= SEGMENT_IDS:
                        yield flush()
        if keys:
            yield flush()

    ordered.mapInArrow(segments, PAYLOAD).write.parquet(f"{path}/payload")
    payload = spark.read.schema(PAYLOAD).parquet(f"{path}/payload")
    entries = payload.select("part", "seg", F.posexplode("keys").alias("k", "id"), "runs", "lens")
    entries = entries.select("part", "seg", "k", "id", F.expr("runs[k]").alias("run"), F.expr("lens[k]").cast("long").alias("n"))
    rows_written = payload.agg(F.sum(F.size("keys"))).first()[0] or 0
    buckets = max(1, -(-rows_written // BUCKET_KEYS))

    def index(b: pd.DataFrame) -> pd.DataFrame:
        keys = key_hash(b["id"].to_numpy(), b["run"].to_numpy())
        h = PerfectHash.build(keys)
        table = np.zeros(len(keys), SLOT)
        at = h.slots(keys)
        for name, values in (("print", mix(keys, 200) >> np.uint64(32)), ("part", b["part"]), ("seg", b["seg"]), ("at", b["at"]), ("n", b["n"])):
            table[name][at] = values
        sizes, bits = h.dump()
        return pd.DataFrame([{"bucket": int(b["bucket"].iloc[0]), "sizes": sizes, "bits": bits, "slots": table.tobytes()}])

    before = F.sum("n").over(Window.partitionBy("part", "seg").orderBy("k")) - F.col("n")
    keyed = entries.withColumn("at", before).withColumn("bucket", bucket_of(buckets))
    keyed.groupBy("bucket").applyInPandas(index, "bucket int, sizes binary, bits binary, slots binary").write.parquet(f"{path}/index")


def bucket_of(buckets: int):
    return F.pmod(F.xxhash64("id", "run"), F.lit(buckets)).cast("int")


# ---- reading ----------------------------------------------------------------------------------------------

class Store:
    """Keyed and ordered access to a written store."""

    def __init__(self, spark: SparkSession, path: str):
        ship(spark)
        self.spark = spark
        self.payload = spark.read.schema(PAYLOAD).parquet(f"{path}/payload")
        self.index = spark.read.schema("bucket int, sizes binary, bits binary, slots binary").parquet(f"{path}/index")
        self.buckets = self.index.count() and self.index.agg(F.max("bucket")).first()[0] + 1 or 1

    def starts(self) -> DataFrame:
        """(part, base long): ids before each part; a row per part, of which there are as many as tasks that wrote."""
        sums = sorted(self.payload.groupBy("part").agg(F.sum("n").alias("n")).collect())
        base, rows = 0, []
        for part, n in sums:
            rows.append((part, base))
            base += n
        return self.spark.createDataFrame(rows, "part int, base long")

    def locate(self, keys: DataFrame, buckets: int | None = None) -> DataFrame:
        """(id, run, part, seg, at, n) of the keys (id long, run int) that are stored, through the index."""

        def look(b: pd.DataFrame, x: pd.DataFrame) -> pd.DataFrame:
            names = ["id", "run", "part", "seg", "at", "n"]
            if not len(b) or not len(x):
                return pd.DataFrame(columns=names)
            keys = key_hash(b["id"].to_numpy(), b["run"].to_numpy())
            row = x.iloc[0]
            slots = np.frombuffer(row["slots"], SLOT)
            at = PerfectHash.load(row["sizes"], row["bits"]).slots(keys)
            ok = at >= 0
            ok[ok] = slots["print"][at[ok]] == mix(keys[ok], 200) >> np.uint64(32)
            got = slots[at[ok]]
            return pd.DataFrame({"id": b["id"][ok].to_numpy(), "run": b["run"][ok].to_numpy(), **{k: got[k] for k in names[2:]}})

        dealt = keys.withColumn("bucket", bucket_of(self.buckets if buckets is None else buckets))
        return dealt.groupBy("bucket").cogroup(self.index.groupBy("bucket")).applyInPandas(look, "id long, run int, part int, seg int, at long, n long")

    def fetch(self, keys: DataFrame) -> DataFrame:
        """(id, run, start, n, ids): ids of the keys as little-endian unsigned 32-bit; start counts the ids before."""
        places = self.locate(keys).groupBy("part", "seg").agg(F.collect_list(F.struct("id", "run", "at", "n")).alias("wanted"))
        found = self.payload.select("part", "seg", "first", "ids", "width").join(places, ["part", "seg"]).join(F.broadcast(self.starts()), "part")

        def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                for base, ids, wanted, width in zip(b["base"] + b["first"], b["ids"], b["wanted"], b["width"]):
                    flat = np.frombuffer(ids, "<" + width)
                    yield pd.DataFrame([
                        {"id": w["id"], "run": w["run"], "start": base + w["at"], "n": w["n"], "ids": flat[w["at"] : w["at"] + w["n"]].astype("<u4").tobytes()}
                        for w in wanted
                    ])

        return found.select("base", "first", "ids", "wanted", "width").mapInPandas(cut, "id long, run int, start long, n long, ids binary")


def keys_of(df: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, run): the keys under which the rows of ``df`` are stored."""
    counts = df.groupBy(F.coalesce(F.col(id_col).cast("long"), F.lit(NULL_KEY)).alias("id")).count()
    return counts.select("id", F.explode(F.sequence(F.lit(0), F.col("count").cast("int") - 1)).alias("run"))

