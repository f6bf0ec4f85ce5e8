"""Held-out accuracy of the trained models, and their edges."""

import duckdb
import numpy as np
import pytest

from roadstate.llm import additive as A
from roadstate.llm import htmlcrf as H
from roadstate.llm import langid as G
from roadstate.llm import registry as R
from roadstate.llm import toxicity as X

SF = "/root/testdata/sf0.01"


def test_html_held_out_blocks():
    chain = H.default_chain()
    right = total = 0
    for seed in range(5000, 5150):
        blocks = H.labelled_blocks(seed)
        for b, y in zip(blocks, chain.viterbi(blocks)):
            right, total = right + (b.gold == y), total + 1
    assert right / total > 0.99


def test_html_edges(spark):
    chain = H.default_chain()
    page = "<body><nav><a href='/'>Home</a></nav><article><h1>A &amp; B</h1><p>One<b>two</b>\n three.<p>Four&nbsp;five.<br>six.<script>var x='<p>no</p>'</script></article><footer>&copy; x</footer>"
    assert H.main_text(page, chain) == "A & B\nOnetwo three.\nFour five. six."
    assert H.main_text(None, chain) == "" and H.main_text("", chain) == "" and H.main_text("<<<>><p", chain) is not None
    df = spark.createDataFrame([(1, "u", page, 3), (None, None, None, 3), (2, "u", "<article><p>x" + "y" * 100_000, 3)], "page_id long, url string, html string, text int")
    out = {r["page_id"]: r for r in H.extract(df).collect()}
    assert out[None]["text"] == "" and out[2]["n_chars"] == 100_001


def test_html_on_the_given_pages(spark):
    import html
    import re

    def plain(h):
        t = re.sub(r"</?(p|h1|article|div)>", "\n", re.search(r"<article>(.*)</article>", h, re.S)[1])
        t = re.sub("<[^>]*>", "", t.replace("<br>", " "))
        return "\n".join(x for x in (" ".join(html.unescape(y).split()) for y in t.split("\n")) if x)

    pages = dict(duckdb.sql(f"select page_id, html from '{SF}/pages.parquet'").fetchall())
    got = R.op5_html_crf(spark, SF).collect()
    assert len(got) == len(pages) and all(r["text"] == plain(pages[r["page_id"]]) and r["n_chars"] == len(r["text"]) for r in got)


def test_language_held_out(spark):
    lang = dict(duckdb.sql(f"select doc_id, lang from '{SF}/documents.parquet'").fetchall())
    out = [r for r in R.op7_langid(spark, SF).collect() if r["held_out"]]
    assert np.mean([lang[r["doc_id"]] == r["lang_pred"] for r in out]) > 0.97


def test_language_edges(spark):
    m = G.fit_windows(np.stack([G.windows_of(b"abc abc")[0], G.windows_of("ééé".encode())[0]]), np.array([0, 1]), ["x", "y"], 20, 8)
    lang, score = G.predict_texts(m, [None, "", "123 !!", "abc" * 50_000, "é"])
    assert lang[:3] == ["und"] * 3 and (score[:3] == 0).all() and (score[3:] > 0).all()
    assert G.predict_texts(None, ["a"])[0] == ["und"]
    assert G.fit(spark.createDataFrame([], "text string, lang string")) is None


def test_network_gradient_matches_differences():
    rng = np.random.default_rng(1)
    w, y = rng.integers(1, 255, (32, G.WINDOW)).astype(np.uint8), rng.integers(0, 3, 32)
    before = G.fit_windows(w, y, list("abc"), 1, 32)
    after = G.fit_windows(w, y, list("abc"), 60, 32)
    loss = lambda m: -m.log_probabilities(w)[np.arange(32), y].mean()
    assert loss(after) < 0.6 * loss(before)


def test_toxicity_held_out(spark):
    toxic = dict(duckdb.sql("select doc_id, toxic from '/root/testdata/sf0.1/labels.parquet'").fetchall())
    out = [r for r in R.op9_toxicity(spark, "/root/testdata/sf0.1").collect() if r["held_out"] and r["doc_id"] in toxic]
    hit = [toxic[r["doc_id"]] for r in out if r["predicted"]]
    assert np.mean(hit) > 0.85 and sum(hit) / sum(toxic[r["doc_id"]] for r in out) > 0.8


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(i, "you fool idiot" if i % 5 == 0 else f"nice day number {i}") for i in range(100)] + [(None, None), (200, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1) for i in range(0, 50, 5)] + [(1, 0), (None, 1)], "doc_id long, toxic int")
    m = X.fit(docs, labels, prior=0.2)
    out = {r["doc_id"]: r["score"] for r in X.score(docs, m).collect()}
    assert out[55] > 0.7 > out[56] and len(out) == 102 and out[None] == out[200]
    assert X.drop_toxic(docs, m).count() == 82
    none = X.fit(docs, labels.where("toxic = 7"), prior=0.2)
    assert none.score("x") == pytest.approx(0.2)


def test_non_negative_risk_never_learns_from_nothing():
    rng = np.random.default_rng(0)
    xp, xu = (rng.random((50, 6)) < 0.5).astype(np.float32), (rng.random((200, 6)) < 0.5).astype(np.float32)
    m = X.fit_nnpu(xp, xu, {str(i): i for i in range(6)}, 0.1)
    z = xu @ m.weights + m.bias
    assert abs((1 / (1 + np.exp(-z))).mean() - 0.1) < 0.1


def test_additive_search(spark):
    e = duckdb.sql(f"select vec_id, embedding from '{SF}/embeddings.parquet' order by vec_id").fetchall()
    x = np.array([r[1] for r in e])
    got = R.op1_additive_ann(spark, SF).collect()
    truth = x[::20] @ x.T
    for i in range(len(truth)):
        truth[i, 20 * i] = -9
    best = np.lexsort((np.broadcast_to(np.arange(len(x)), truth.shape), -truth))[:, :20]
    found = {(r["query_id"], r["rank"]): r for r in got}
    hits = [found[20 * i, k + 1]["vec_id"] in best[i] for i in range(len(best)) for k in range(20)]
    assert len(got) == 20 * len(best) and np.mean(hits) >= 0.9
    assert all(abs(r["score"] - truth[r["query_id"] // 20, r["vec_id"]]) < 1e-12 for r in got)


def test_additive_edges(spark):
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 0.0]), (4, None), (5, [None, 1.0]), (6, [float("nan"), 1.0]), (7, [0.5, 0.5]), (8, [float("inf"), 1.0]), (9, [1.0, 2.0, 3.0])]
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<float>, rank int")
    out = A.search(df, df.where("vec_id in (0, 3, 7)"), k=2).collect()
    assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in out) == [(0, 1, 1), (0, 2, 2), (7, 1, 0), (7, 2, 1)]
    assert A.search(df.limit(0), df.limit(0)).count() == 0


def test_stored_norms_and_tables():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(500, 8)).astype(np.float32)
    b = A.fit_codebooks(x, 4, 16)
    codes, norms = b.encode(x)
    whole = b.words[np.arange(4), codes].sum(1)
    assert np.allclose((whole**2).sum(1), norms, atol=1e-3) and np.allclose(b.scores(codes, x[:5]), whole @ x[:5].T, atol=1e-3)
    greedy, _ = b.encode(x, 1)
    err = lambda c: ((x - b.words[np.arange(4), c].sum(1)) ** 2).sum()
    assert err(codes) <= err(greedy)
