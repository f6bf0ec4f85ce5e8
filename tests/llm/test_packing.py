import random
from collections import Counter, defaultdict

from roadstate.llm import packing as P


def brute(rows, capacity):
    """Best fit by scanning every open bin."""
    s, c = Counter(r[2] for r in rows), Counter(r[3] for r in rows)
    out, pieces, bins = [], [], []
    for doc, n, src, clu in rows:
        for k in range(n // capacity):
            out.append((doc, k, len(bins), 0, capacity))
            bins.append([0, set()])
        if n % capacity or not n:
            pieces.append((n % capacity, doc, n // capacity, src, clu))
    pieces.sort(key=lambda p: (-p[0], p[1]))
    full = len(bins)
    for n, doc, k, src, clu in pieces:
        tags = {("s", src)} if src is not None and s[src] > 1 else set()
        tags |= {("c", clu)} if clu is not None and c[clu] > 1 else set()
        fits = [(b[0], i) for i, b in enumerate(bins) if i >= full and b[0] >= n and not b[1] & tags]
        if fits:
            _, i = min(fits)
        else:
            i = len(bins)
            bins.append([capacity, set()])
        out.append((doc, k, i, capacity - bins[i][0], n))
        bins[i][0] -= n
        bins[i][1] |= tags
    return sorted(out)


def test_matches_brute_force():
    r = random.Random(2)
    for trial in range(30):
        rows = [(i, r.choice([0, 3, r.randrange(60), r.randrange(400)]), r.choice([None, "hot", "hot", *"abcdef"]), r.choice([None, "x", *map(str, range(40))])) for i in range(150)]
        assert sorted(P.pack_bay(rows, 100)) == brute(rows, 100)


def test_table(spark):
    r = random.Random(3)
    rows = [(i, "w" * r.randrange(300), "hot" if i % 3 else f"s{i % 7}", 1) for i in range(400)] + [(900, None, None, 1), (901, "", "hot", 1), (901, "", "hot", 1), (None, "abc", "q", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, bin int")
    out = P.pack(df, capacity=128, bay_bins=8).collect()
    by = defaultdict(list)
    for x in out:
        by[x["bay"], x["bin"]].append(x)
    for pieces in by.values():
        pieces.sort(key=lambda x: (x["start"], x["length"]))
        for a, b in zip(pieces, pieces[1:]):
            assert a["start"] + a["length"] <= b["start"]
        assert pieces[-1]["start"] + pieces[-1]["length"] <= 128
    got = Counter()
    for x in out:
        got[x["doc_id"]] += x["length"]
    assert got == {i: sum(len(t or "") for j, t, *_ in rows if j == i) for i, *_ in rows}
    assert P.pack(spark.createDataFrame([], "doc_id long, text string, source string")).count() == 0


def test_near_copies_never_share_a_bin(spark):
    words = [f"w{i}" for i in range(300)]
    rows = [(i, " ".join([*words, f"x{i}"] if i % 2 else [f"y{j}" for j in range(i, 60 + i)]), f"s{i}") for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = P.pack(df, near=True).collect()
    odd = [(r["bay"], r["bin"]) for r in out if r["doc_id"] % 2]
    assert len(out) == 40 and len(odd) == len(set(odd)) == 20
    assert len({(r["bay"], r["bin"]) for r in P.pack(df).collect() if r["doc_id"] % 2}) < 20


def test_short_rows_and_equal_rows_fill_many_bays(spark, monkeypatch):
    monkeypatch.setattr(P, "BAY_ROWS", 50)
    monkeypatch.setattr(P, "COPIES", 7)
    df = spark.createDataFrame([(1, "", None)] * 300 + [(None, None, None)] * 100, "doc_id long, text string, source string")
    out = P.pack(df).collect()
    assert len(out) == 400 and len({r["bay"] for r in out}) == 8 and sum(r["doc_id"] is None for r in out) == 100
    sizes = [sum(r["bay"] == b for r in out) for b in {r["bay"] for r in out}]
    assert max(sizes) < 120
