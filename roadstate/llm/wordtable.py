"""BPE encoding and decoding through a table of distinct words.

Words never touch across white space, so a text's ids are those of its words in order:

1. one scan splits the texts. A task gathers whole documents into chunks of ``CHUNK_BYTES``; a chunk holds its distinct words
   and, for every document, the places of its words among them;
2. the words of all chunks are dealt by hash into the buckets of the word table, where every occurrence of a word meets, whatever
   its chunk, and each distinct word is encoded once by the tokenizers library;
3. ids go back to their chunks in the order of the places, and every document takes its ids by position.

A word travels once per chunk, so no word is hot, however frequent. A bucket is read as a stream and remembers at most
``REMEMBERED`` words, forgotten words being encoded again. ``word_table`` gives the table of distinct words itself.

Decoding joins the id-to-piece table of the vocabulary, whose size is that of the vocabulary, to chunks (or blocks of rows) and takes
the pieces by id.

A word is a run between ASCII white space, ASCII letters lower-cased, which the tokenizer does itself, so it only makes words recur. Texts
that hold ``<|`` keep their case, because special tokens are matched before lower-casing. Full stops and the like after an ASCII letter
or digit are encoded apart, as the tokenizer parts them anyhow.

Null texts are empty and have no ids; null ids decode to the empty text. Rows are kept as they are, repeated and null document ids
included: a row is known by its place in its chunk, never by its id. Empty tables give empty results.
"""

from __future__ import annotations

import os
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.runtime import shared_dir, ship

#: Bytes of a chunk, unless a document has more. Words that a bucket's task remembers.
CHUNK_BYTES, REMEMBERED = 16 << 20, 500_000
#: Documents and lists of words worked on at once; rows of the table for one bucket.
STEP, LISTS, BUCKET_ROWS = 200, 20, 16_384
#: Marks that are encoded apart after an ASCII letter or digit.
MARKS = b".,;:!?"
_loaded: dict[int, object] = {}


def tokenizer_json(path: str) -> str:
    """The vocabulary file, read by the driver; executors get its text."""
    with open(path, encoding="utf-8") as f:
        return f.read()


def tokenizer_of(text: str):
    """The tokenizer of a vocabulary file's text, kept by a worker between tasks."""
    key = hash(text)
    if key not in _loaded:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        t = Tokenizer.from_str(text)
        t.no_padding()
        t.no_truncation()
        _loaded.clear()
        _loaded[key] = t
    return _loaded[key]


def split_words(texts: pa.Array) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """(distinct words, place of every word among them, number of words by text) of an array of strings without nulls."""
    special = pc.match_substring(texts, "<|")
    lower = pc.ascii_lower(texts)
    if pc.any(special).as_py():
        lower = pc.if_else(special, texts, lower)
    lists = pc.ascii_split_whitespace(lower)
    coded = lists.flatten().dictionary_encode()
    words, at = coded.dictionary.cast(pa.binary()).to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy()
    # white space at an end leaves an empty word there
    kept = at != words.index(b"") if b"" in words else np.ones(len(at), bool)
    ends = np.concatenate(([0], np.cumsum(kept)))[lists.offsets.to_numpy() - lists.offsets[0].as_py()]
    return words, at[kept], np.diff(ends)


def root_of(word: bytes) -> bytes:
    """The word without marks at its end, if they can be parted from it."""
    root = word.rstrip(MARKS)
    return root if root and root != word and root[-1:].isalnum() and b"<|" not in word else word


def cut_rows(b: pa.RecordBatch, column: int, most: int) -> Iterator[pa.RecordBatch]:
    """The batch in slices whose strings in ``column`` have about ``most`` bytes, one row at least."""
    at = np.frombuffer(b.column(column).buffers()[1], np.int32)[b.column(column).offset :][: b.num_rows + 1].astype(np.int64)
    i = 0
    while i < b.num_rows:
        j = max(i + 1, int(np.searchsorted(at, at[i] + most, side="right")) - 1)
        yield b.slice(i, j - i)
        i = j


def _pack(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(data)


def _unpack(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def _chunk_row(chunk: int, docs: list, texts: pa.Array, buckets: int) -> dict:
    words, at, lens = split_words(texts)
    # the most frequent word is number 0; a word that is not met (the empty one) comes last
    order = np.argsort(-np.bincount(at, minlength=len(words)), kind="stable")
    words = [words[i] for i in order if words[i]]
    place = np.empty(len(order), "<u4")
    place[order] = np.arange(len(order))
    bucket = np.fromiter((zlib.crc32(root_of(w)) % buckets for w in words), "<u4", len(words))
    dealt = np.argsort(bucket, kind="stable")
    ends = np.searchsorted(bucket[dealt], np.arange(buckets + 1))
    lists = [(b, _pack(b"\n".join(words[i] for i in dealt[ends[b] : ends[b + 1]]))) for b in np.flatnonzero(np.diff(ends)).tolist()]
    return {
        "chunk": chunk, "docs": docs, "lens": lens.tolist(), "places": _planes(place[at]), "dealt": _planes(bucket),
        "lists": [{"bucket": b, "words": w} for b, w in lists],
    }


def _planes(numbers: np.ndarray) -> bytes:
    """Numbers in byte planes, of which the upper ones are nearly constant."""
    return _pack(np.ascontiguousarray(numbers.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes())


def _numbers(planes: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(_unpack(planes), np.uint8).reshape(4, -1).T).view("<u4").ravel()


CHUNK = pa.schema([
    ("chunk", pa.int64()), ("docs", pa.list_(pa.int64())), ("lens", pa.list_(pa.int32())), ("places", pa.binary()), ("dealt", pa.binary()),
    ("lists", pa.list_(pa.struct([("bucket", pa.int32()), ("words", pa.binary())]))),
])


def chunks(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", most: int = CHUNK_BYTES) -> DataFrame:
    """(chunk, docs, lens, places, dealt, lists): the documents of a task in chunks, with their distinct words dealt into buckets.

    ``lens`` has the number of words of each document, ``places`` the numbers of its words, ``dealt`` the bucket of each number.
    """
    ship(df.sparkSession)
    buckets = min(1 << 16, max(64, df.count() // BUCKET_ROWS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seq, held, size = TaskContext.get().partitionId(), 0, [], 0

        def chunk() -> pa.RecordBatch:
            table = pa.Table.from_batches(held).combine_chunks()
            texts = table.column(1).chunk(0) if table.num_rows else pa.array([], pa.string())
            return pa.RecordBatch.from_pylist([_chunk_row((part << 32) + seq, table.column(0).to_pylist(), texts, buckets)], CHUNK)

        for b in batches:
            b = pa.RecordBatch.from_arrays([b.column(0), pc.fill_null(b.column(1), "")], ["id", "text"])
            for cut in cut_rows(b, 1, most // 4):
                if held and size + cut.nbytes > most:
                    yield chunk()
                    held, size, seq = [], 0, seq + 1
                held.append(cut)
                size += cut.nbytes
            pa.default_memory_pool().release_unused()
        if held:
            yield chunk()

    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return rows.mapInArrow(run, "chunk long, docs array<long>, lens array<int>, places binary, dealt binary, lists array<struct<bucket:int, words:binary>>")


def in_buckets(df: DataFrame, key: str) -> DataFrame:
    """``df`` written to the shared folder in as many buckets of ``key`` as a shuffle has partitions, so that a join on it does not shuffle it again.

    The table's name lives in the catalog only until its reader is made; the files stay where the folder's owner cleans up.
    """
    spark, name = df.sparkSession, f"roadstate_chunks_{uuid.uuid4().hex}"
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    df.write.format("parquet").bucketBy(buckets, key).option("path", f"{shared_dir(spark)}/roadstate/{name}").saveAsTable(name)
    out = spark.table(name)
    out.schema  # resolved while the name is known
    spark.sql(f"DROP TABLE {name}")
    return out


class WordIds(dict):
    """Words to their ids as bytes; roots and marks are encoded once each."""

    def __init__(self, vocabulary: str):
        super().__init__()
        self.tokenizer = tokenizer_of(vocabulary)
        self.kind = kind_of(self.tokenizer)

    def learn(self, words: list[bytes]) -> None:
        fresh = set(words).difference(self)
        parts = {w: root_of(w) for w in fresh}
        todo = sorted(({*parts.values()} | {w[len(r) :] for w, r in parts.items() if r is not w}).difference(self))
        for w, e in zip(todo, self.tokenizer.encode_batch_fast([w.decode() for w in todo], add_special_tokens=False)):
            self[w] = np.array(e.ids, self.kind).tobytes()
        for w, r in parts.items():
            if r is not w:
                self[w] = self[r] + self[w[len(r) :]]


def kind_of(tokenizer) -> str:
    return "<u2" if tokenizer.get_vocab_size() <= 65536 else "<u4"


def bucketed(dealt: DataFrame) -> DataFrame:
    """Lists of words by bucket, each bucket a run of rows in one task."""
    rows = dealt.select("chunk", F.explode("lists").alias("l")).select("l.bucket", "chunk", "l.words")
    return rows.repartition("bucket").sortWithinPartitions("bucket")


def word_table(df: DataFrame, path: str, text_col: str = "text") -> DataFrame:
    """(word binary, n long, ids array<int>): each distinct word once, with the number of chunks that hold it."""
    held = df.sparkSession.sparkContext.broadcast(tokenizer_json(path))

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for blob in b.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(_unpack(blob).split(b"\n"), pa.binary())], ["word"])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            known = WordIds(held.value)
            found = b.column(0).to_pylist()
            known.learn(found)
            ids = pa.array([np.frombuffer(known[w], known.kind).astype(np.int32) for w in found], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*b.columns, ids], [*b.schema.names, "ids"])

    lists = chunks(df.withColumn("_none", F.lit(None).cast("long")), "_none", text_col).select(F.explode("lists.words").alias("words"))
    return lists.mapInArrow(words, "word binary").groupBy("word").agg(F.count("*").alias("n")).mapInArrow(encode, "word binary, n long, ids array<int>")


def encode(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", out_col: str | None = None, most: int = CHUNK_BYTES) -> DataFrame:
    """(id_col long, ids binary): the ids of every whole text as little-endian unsigned 32-bit integers.

    With ``out_col`` the ids are decoded at once, as ``decode`` does, into that further column.
    """
    vocabulary = tokenizer_json(path)
    kind = kind_of(tokenizer_of(vocabulary))
    held = df.sparkSession.sparkContext.broadcast(vocabulary)
    parts = in_buckets(chunks(df, id_col, text_col, most).withColumn("vocabulary", F.lit(os.path.basename(path))), "chunk")

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, last = WordIds(held.value), None
        for b in batches:
            for i in range(0, b.num_rows, LISTS):
                part = b.slice(i, LISTS)
                step = [(r["bucket"], _unpack(r["words"]).split(b"\n")) for r in part.to_pylist()]
                if step[0][0] != last and step[-1][0] == step[0][0] or len(known) > REMEMBERED:
                    known.clear()  # another bucket has other words
                known.learn([w for _, words in step for w in words])
                last, out = step[-1][0], []
                for _, words in step:
                    found = list(map(known.__getitem__, words))
                    out.append(_pack(np.fromiter(map(len, found), "<u4", len(found)).tobytes() + b"".join(found)))
                sizes = pa.array([len(w) for _, w in step], pa.int32())
                yield pa.RecordBatch.from_arrays([part.column(1), part.column(0), sizes, pa.array(out, pa.binary())], ["chunk", "bucket", "n", "ids"])

    replies = bucketed(parts).mapInArrow(answer, "chunk long, bucket int, n int, ids binary")
    back = replies.groupBy("chunk").agg(F.array_sort(F.collect_list(F.struct("bucket", "n", "ids"))).alias("answers"))
    both = parts.select("chunk", "vocabulary", "docs", "lens", "places", "dealt").join(back, "chunk", "left")
    if out_col is not None:
        both = both.join(F.broadcast(piece_list(df.sparkSession, path)), "vocabulary")
    both = both.drop("chunk", "vocabulary")

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for j in range(b.num_rows):
                row = b.slice(j, 1)
                names = None if out_col is None else names_of(row.column("pieces"))
                yield from _documents(row.select(["docs", "lens", "places", "dealt", "answers"]).to_pylist()[0], kind, names)
            pa.default_memory_pool().release_unused()

    out = both.mapInArrow(expand, "id long, ids binary" + ("" if out_col is None else ", decoded string"))
    return out.toDF(id_col, "ids", *([] if out_col is None else [out_col]))


def _documents(row: dict, kind: str, names: pa.Array | None) -> Iterator[pa.RecordBatch]:
    """(id, ids) of the documents of a chunk, some hundred at once; with their texts, if pieces are given."""
    step = np.dtype(kind).itemsize
    lens, ids = [np.zeros(0, np.int64)], []
    for a in row["answers"] or ():
        data = _unpack(a["ids"])
        lens.append(np.frombuffer(data, "<u4", a["n"]).astype(np.int64) // step)
        ids.append(data[4 * a["n"] :])
    # the answers of the buckets in turn, put back in the order of the numbers
    number = np.argsort(_numbers(row["dealt"]), kind="stable")
    ahead = np.concatenate(lens)
    size, first = np.empty(len(number), np.int64), np.empty(len(number), np.int64)
    size[number], first[number] = ahead, np.cumsum(ahead) - ahead
    flat, places = np.frombuffer(b"".join(ids), kind), _numbers(row["places"])
    ends = np.cumsum(np.array([0, *row["lens"]], np.int64))
    for i in range(0, len(row["docs"]), STEP):
        docs = row["docs"][i : i + STEP]
        at = places[ends[i] : ends[i + len(docs)]]
        n = size[at]
        upto = np.concatenate(([0], np.cumsum(n)))
        data = flat[np.repeat(first[at] - upto[:-1], n) + np.arange(upto[-1])].astype("<u4")
        cuts = upto[ends[i : i + len(docs) + 1] - ends[i]]
        blobs = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(docs), [None, pa.py_buffer(4 * cuts), pa.py_buffer(data)])
        out = {"id": pa.array(docs, pa.int64()), "ids": blobs.cast(pa.binary())}
        if names is not None:
            out["decoded"] = _joined(data, cuts, names)
        yield pa.RecordBatch.from_pydict(out)


def pieces(spark: SparkSession, path: str) -> DataFrame:
    """(vocabulary string, id int, piece string): the id-to-piece table of a vocabulary, special tokens included."""
    t, name = tokenizer_of(tokenizer_json(path)), os.path.basename(path)
    return spark.createDataFrame([(name, i, t.id_to_token(i)) for i in range(t.get_vocab_size())], "vocabulary string, id int, piece string")


def piece_list(spark: SparkSession, path: str) -> DataFrame:
    """(vocabulary, pieces): the id-to-piece table of a vocabulary as one row, in order of id. Its size is the vocabulary's, whatever the data."""
    return pieces(spark, path).groupBy("vocabulary").agg(F.array_sort(F.collect_list(F.struct("id", "piece"))).alias("pieces"))


def names_of(pieces: pa.Array) -> pa.Array:
    return pieces[0].values.field("piece").cast(pa.large_string())


def decode(df: DataFrame, path: str, ids_col: str = "ids", out_col: str = "decoded") -> DataFrame:
    """``df`` with ``out_col``: the pieces of the ids, joined by a space as the library does without a decoder.

    Rows travel in blocks, to which the id-to-piece table of their vocabulary is joined.
    """
    ship(df.sparkSession)

    def block(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 10 * STEP):
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, b.schema) as w:
                    w.write_batch(b.slice(i, 10 * STEP))
                yield pa.RecordBatch.from_arrays([pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["rows"])

    def unblock(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for j in range(b.num_rows):
                names = names_of(b.column(1).slice(j, 1))
                for rows in pa.ipc.open_stream(b.column(0)[j].as_buffer()):
                    for i in range(0, rows.num_rows, STEP):
                        part = rows.slice(i, STEP)
                        blobs = [x or b"" for x in part.column(ids_col).to_pylist()]
                        cuts = np.cumsum([0] + [len(x) // 4 for x in blobs])
                        texts = _joined(np.frombuffer(b"".join(blobs), "<u4"), cuts, names)
                        yield pa.RecordBatch.from_arrays([*part.columns, texts], [*part.schema.names, out_col])

    blocks = df.mapInArrow(block, "rows binary").withColumn("vocabulary", F.lit(os.path.basename(path)))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    joined = blocks.join(F.broadcast(piece_list(df.sparkSession, path)), "vocabulary").select("rows", "pieces")
    return joined.mapInArrow(unblock, f"{schema}, `{out_col}` string")


def _joined(ids: np.ndarray, cuts: np.ndarray, names: pa.Array) -> pa.Array:
    """Texts of the ids between the cuts, each its pieces joined by a space."""
    lists = pa.LargeListArray.from_arrays(pa.array(cuts, pa.int64()), names.take(pa.array(ids, pa.uint32())))
    return pc.binary_join(lists, pa.scalar(" ", pa.large_string())).cast(pa.string())
