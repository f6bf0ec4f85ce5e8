import tempfile
import zlib

import numpy as np
from roadstate import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from roadstate.llm import idstore as I
from roadstate.llm import wordtable as W

ODD = [
    (None, None), (None, "a, b"), (7, ""), (8, "Hello <|endoftext|> Wor.,ld., X1.,.  It's,   é, 'S. \n\n  don't.\x1c y\xa0z Éa, "), (8, "Hello <|endoftext|>  "),
    (9, " ΑΣ ΌΣΟΣ. İ ẞ é 12,5. <|EndOfText|> ́x\n b \n c\n  d"), (10, "日本語 テスト😀😀"), (11, "same"), (11, "same"), (12, "x " * 3000), (13, "\t tab\t\ttab  "),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, 5) for i, t in ODD], "doc_id long, text string, ids int")


@pytest.mark.parametrize("most", [1, 50, 100_000])
def test_word_table_is_the_library(spark, docs, most):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    encoded = W.encode(docs, path, most=most, out_col="at_once")
    rows = W.decode(encoded, path).collect()
    assert all(r["decoded"] == r["at_once"] for r in rows)
    got = sorted((r["doc_id"] or -1, bytes(r["ids"]), r["decoded"]) for r in rows)
    want = sorted((i or -1, np.array(e.ids, "<u4").tobytes(), t.decode(e.ids, skip_special_tokens=False)) for (i, _), e in zip(ODD, t.encode_batch([x or "" for _, x in ODD], add_special_tokens=False)))
    assert got == want


def test_store_round_trip(spark, docs):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    folder = tempfile.mkdtemp() + "/store"
    I.write(docs, folder, path, end_id=2)
    store = I.Store(spark, folder)
    got = sorted((r["id"], r["start"], r["n"], zlib.crc32(r["ids"])) for r in store.fetch(I.keys_of(docs)).collect())
    order = sorted(ODD, key=lambda r: (I.NULL_KEY if r[0] is None else r[0], r[1] is not None, (r[1] or "").encode()))
    want, at = [], 0
    for i, x in order:
        ids = np.array(t.encode(x or "", add_special_tokens=False).ids + [2], "<u4")
        want.append((I.NULL_KEY if i is None else i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert got == sorted(want)
    assert store.fetch(spark.createDataFrame([(123456, 0)], "id long, run int")).count() == 0


def test_perfect_hash():
    keys = I.key_hash(np.arange(-5000, 5000), np.zeros(10000, int))
    h = I.PerfectHash.build(keys)
    assert sorted(h.slots(keys)) == list(range(10000))
    again = I.PerfectHash.load(*h.dump())
    assert (again.slots(keys) == h.slots(keys)).all()
    with pytest.raises(ValueError):
        I.PerfectHash.build(np.array([1, 1], np.uint64))
    assert len(I.PerfectHash.build(keys[:0]).slots(keys[:0])) == 0


def test_empty_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert W.encode(empty, _tokenizer_assets.path("word_bpe_49k.json")).count() == 0
    folder = tempfile.mkdtemp() + "/store"
    I.write(empty, folder, _tokenizer_assets.path("byte_bpe_50k.json"))
    assert I.Store(spark, folder).fetch(I.keys_of(empty)).count() == 0
