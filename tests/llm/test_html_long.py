"""Pages that a parser could be slow on, and pages that end inside markup."""

import time

import pytest

from roadstate.llm import htmlcrf as H

CRAFTED = ["<a b=", "<a ", "<div>", "<div class=a>x", "<b>", "</b>", "<td><p>x", "<a \">", "<a '", "<!--", "<script ", "<script>", "<", "</", "<i><div><b></i>"]


@pytest.mark.parametrize("piece", CRAFTED)
def test_time_is_linear_in_the_page(piece):
    page = piece * (400_000 // len(piece))
    began = time.time()
    H.leaf_blocks(page)
    H.leaf_blocks("<i><div>" + "<b>" * 20_000 + piece * 20_000)
    assert time.time() - began < 60


def test_pages_that_end_inside_markup():
    texts = lambda page: [b.text for b in H.leaf_blocks(page)]
    assert texts("<p>a<script>if (a > b) c") == ["a"]
    assert texts("<p>a<!-- b > c") == ["a"] and texts("<p>a <!-- b") == ["a"]
    assert texts("<p>a <b") == ["a <b"] and texts("a < b") == ["a < b"]
    assert texts("<p>a<style>x</style>b") == ["ab"]


def test_paths_are_sets_of_the_open_blocks():
    (b,) = H.leaf_blocks("<div class='a b'><nav class='b c'><ul><li><b class=d>x")
    assert b.path.features() == {"t=div", "t=nav", "t=ul", "t=li", "c=a", "c=b", "c=c"} and b.path.tag == "li"
    weights = H.BlockChain({"t=div": 1.0, "c=b": 2.0, "own=t=li": 4.0, "t=li": 8.0}, 16.0, __import__("numpy").zeros((2, 2)))
    assert weights.emission(b) == 31.0 + sum(weights.weights.get(f, 0) for f in H.text_features(b))


def test_empty_table_and_repeated_ids(spark):
    df = spark.createDataFrame([(1, "<p>a", 2), (1, "<p>a", 2), (1, "<article><p>b c d.", 3)], "page_id long, html string, n_chars int")
    assert H.extract(df.limit(0)).count() == 0
    out = H.extract(df).collect()
    assert len(out) == 3 and [r["page_id"] for r in out] == [1, 1, 1] and "url" not in out[0].asDict()
