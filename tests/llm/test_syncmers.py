import hashlib

import numpy as np
import pytest

from roadstate.llm import syncmers as M

MASK = (1 << 64) - 1
INV = pow(M._ODD, -1, 1 << 64)


def brute(text, k=M.K, s=M.S):
    c = [int(x) + 1 for x in M.codes_of(text)]

    def value(x, extra=0):
        z = (sum(y * pow(M._ODD, j + 1, 1 << 64) for j, y in enumerate(x)) * INV + extra) & MASK
        z = ((z ^ (z >> 31)) * 0xBF58476D1CE4E5B9) & MASK
        return z ^ (z >> 29)

    out = []
    for i in range(len(c) - k + 1):
        small = [value(c[i + j : i + j + s]) for j in range(k - s + 1)]
        if min(small) in (small[0], small[-1]):
            out.append((i, value(c[i : i + k], k) >> 32))
    return out


@pytest.mark.parametrize("t", ["", "short", "exactly 16 chars", "Étion dans çouelle un éonierç le ch " * 4, "a" * 40])
def test_anchors(t):
    p, h = M.anchors(M.codes_of(t))
    assert list(zip(p.tolist(), h.tolist())) == brute(t)


def test_blocks_agree(monkeypatch):
    codes = M.codes_of("the quick brown fox jumps over the lazy dog " * 30)
    whole = M.anchors(codes)
    monkeypatch.setattr(M, "BLOCK", 100)
    cut = M.anchors(codes)
    assert all((a == b).all() for a, b in zip(whole, cut))


def test_likeness():
    a = np.array([1, 2, 3], np.uint32)
    assert M.likeness(a, a) == 1 and M.likeness(a, a[:0]) == 0 and M.likeness(a[:0], a[:0]) == 1
    assert M.likeness(a, np.array([2, 3, 4], np.uint32)) == 0.5


def test_edits_match_plain_computation(spark):
    rows = [(None, None), (None, "a, b"), (3, ""), (4, "Hel"), (4, "Hello wow nice "), (5, " ΑΣ ΌΣΟΣ😀"), *[(10 + i, "the cat sat on a mat and saw %d birds " % i * (i % 9)) for i in range(60)]]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, guest string")
    src = sorted(((M.NULL_KEY if i is None else i), (t or "").encode()) for i, t in rows)
    sk = lambda t: M.sketch(M.anchors(M.codes_of(t))[1], t)
    want = []
    for i, (key, b) in enumerate(src):
        t, n = b.decode(), src[(i + 1) % len(src)][1].decode()
        m = len(t) // 4
        e = t[: len(t) - m] + n[:m]
        want.append((key, len(t), hashlib.sha256(e.encode()).hexdigest(), M.hex_of(sk(t)), M.hex_of(sk(e)), M.likeness(sk(t), sk(e)), M.likeness(sk(t), sk(n))))
    for rows_per_bucket in (4, 4096):
        got = M.with_edits(df, bucket_rows=rows_per_bucket).collect()
        assert sorted((M.NULL_KEY if r[0] is None else r[0], *r[1:]) for r in got) == sorted(want)
    assert M.with_edits(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    assert M.fingerprints(df).count() == len(rows) and M.anchor_rows(df).count() > 0
