"""Approximate nearest neighbours by additive quantisation, then exact reranking.

A vector is stood for by the sum of one codeword from each of ``M`` full-dimensional codebooks. The codebooks start as
residual k-means levels and may be refitted (``refits``) by least squares over beam-search codes. A beam search encodes: level by
level it keeps the ``beam`` partial sums that leave the least of the vector. A row stores its codes, the squared norm of its
reconstruction and, as last level, what the codewords leave of it: two bytes a component, in steps of the row's own size. So rows that the codebooks
tell apart badly (a dense group of near copies, sizes or directions that the sample lacks) are still put in order within their remainders.

A query's inner products with all codewords are its lookup table; the approximate score of a row is the sum of
``M`` entries and the product with the remainder (for Euclidean distance the stored norm completes it). Blocks of queries meet blocks of codes, which alone travel;
a block pair leaves each query's ``rerank`` best by table, and of all blocks together a query keeps its ``rerank`` best rows. Only
the vectors of those are fetched, once per block of queries, and scored again exactly, in double precision.

Fitting sees at most ``sample`` vectors, those of smallest hash; every row is indexed. Vectors that are null, zero, hold null or
non-finite components or differ in length from most of the sample take no part, as queries or rows. Rows with a query's id are its
own and no candidates of it. Repeated ids are kept as rows: each repeated query row has its own list, each repeated row may be in it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roadstate.llm.sampling import smallest
from roadstate.runtime import materialize, ship

#: Rows and queries of a block, rows and queries scored at once, queries whose vectors are fetched together.
ROW_BLOCK, QUERY_BLOCK, ROW_STEP, QUERY_STEP = 1 << 19, 2048, 16_384, 128


@dataclass
class AdditiveCodebooks:
    words: np.ndarray  # (M, K, d) float32

    def __post_init__(self) -> None:
        m, k, d = self.words.shape
        flat = self.words.reshape(m * k, d)
        self.flat, self.norms = flat, (flat**2).sum(1)

    def encode(self, x: np.ndarray, beam: int = 4) -> tuple[np.ndarray, np.ndarray]:
        """(codes uint8 (n, M), squared norms of the reconstructions)."""
        m, k, d = self.words.shape
        codes, norms = np.zeros((len(x), m), np.uint8), np.zeros(len(x), np.float32)
        for i in range(0, len(x), 1024):
            part = x[i : i + 1024]
            n = len(part)
            rest = part[:, None, :]  # what each partial sum leaves of the vector
            held = np.zeros((n, 1, 0), np.uint8)
            for level in range(m):
                c = self.words[level]
                left = (rest**2).sum(2)[:, :, None] - 2 * (rest.reshape(-1, d) @ c.T).reshape(n, -1, k) + self.norms[level * k : (level + 1) * k]
                flat = left.reshape(n, -1)
                keep = min(beam, flat.shape[1])
                best = np.argpartition(flat, keep - 1, axis=1)[:, :keep]
                old, new = best // k, best % k
                rest = np.take_along_axis(rest, old[:, :, None], 1) - c[new]
                held = np.concatenate((np.take_along_axis(held, old[:, :, None], 1), new[:, :, None].astype(np.uint8)), 2)
            top = (rest**2).sum(2).argmin(1)
            codes[i : i + n] = held[np.arange(n), top]
            norms[i : i + n] = ((part - rest[np.arange(n), top]) ** 2).sum(1)
        return codes, norms

    def decode(self, codes: np.ndarray) -> np.ndarray:
        """The sums of the codewords."""
        out = self.words[0][codes[:, 0]]
        for j in range(1, len(self.words)):
            out = out + self.words[j][codes[:, j]]
        return out

    def remainders(self, x: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(int16 (n, d), steps float32): what the codewords leave of ``x``, in 32767 steps of the largest component."""
        left = x - self.decode(codes)
        step = np.maximum(np.abs(left).max(1) / 32767, np.finfo(np.float32).tiny).astype(np.float32)
        return np.rint(left / step[:, None]).astype(np.int16), step

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """(M, K, n): inner products of every codeword with the queries."""
        m, k, _ = self.words.shape
        return (self.flat @ queries.T).reshape(m, k, len(queries))

    def scores(self, codes: np.ndarray, queries: np.ndarray) -> np.ndarray:
        """(rows, queries): approximate inner products by table lookup."""
        tables = self.tables(queries)
        out = tables[0][codes[:, 0]]
        for j in range(1, len(tables)):
            out += tables[j][codes[:, j]]
        return out


def fit_codebooks(x: np.ndarray, m: int = 16, k: int = 256, rounds: int = 6, refits: int = 0, seed: int = 5) -> AdditiveCodebooks:
    rng = np.random.default_rng(seed)
    x = np.asarray(x, np.float32)
    k = max(1, min(k, len(x)))
    words, rest = np.zeros((m, k, x.shape[1]), np.float32), x.copy()
    for level in range(m):
        c = rest[rng.choice(len(x), k, replace=False)]
        for _ in range(rounds):
            near = np.concatenate([((c**2).sum(1) - 2 * rest[i : i + 4096] @ c.T).argmin(1) for i in range(0, len(rest), 4096)])
            sums = np.zeros_like(c)
            np.add.at(sums, near, rest)
            n = np.bincount(near, minlength=k)
            c = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], rest[rng.integers(0, len(rest), k)])
        near = np.concatenate([((c**2).sum(1) - 2 * rest[i : i + 4096] @ c.T).argmin(1) for i in range(0, len(rest), 4096)])
        words[level], rest = c, rest - c[near]
    books = AdditiveCodebooks(words)
    for _ in range(refits):
        codes, _ = books.encode(x, 4)
        at = codes.astype(np.int64) + np.arange(m) * k
        both = np.zeros((m * k, m * k))
        for a in range(m):
            for b in range(m):
                np.add.at(both, (at[:, a], at[:, b]), 1)
        right = np.zeros((m * k, x.shape[1]))
        for a in range(m):
            np.add.at(right, at[:, a], x)
        # pulled towards the words at hand, so that a codeword without rows stays
        books = AdditiveCodebooks((np.linalg.solve(both + np.eye(m * k), right + books.flat)).reshape(m, k, -1).astype(np.float32))
    return books


def usable(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id long, v array of its own type) of the vectors that take part."""
    good = F.col("v").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v")).where(F.col("id").isNotNull() & good)


def fit(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", sample: int = 16_384, m: int = 24, k: int = 256) -> AdditiveCodebooks | None:
    """Codebooks from a bounded sample; None if no vector takes part."""
    rows = [r["v"] for r in smallest(usable(df, id_col, vec_col), F.col("id"), sample, "id").select("v").collect()]
    if not rows:
        return None
    sizes = [len(r) for r in rows]
    d = max(sorted(set(sizes)), key=sizes.count)
    return fit_codebooks(np.array([r for r in rows if len(r) == d], np.float32), m, k)


def index(df: DataFrame, books: AdditiveCodebooks, id_col: str = "vec_id", vec_col: str = "embedding", beam: int = 4, metric: str = "ip") -> DataFrame:
    """(id, v, codes binary, rest binary, step, norm): every vector that takes part, with its codes, remainder and stored norm."""
    ship(df.sparkSession)
    held = df.sparkSession.sparkContext.broadcast(books)
    d = books.words.shape[2]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            x = np.array(b["v"].tolist(), np.float32).reshape(len(b), d)
            codes, norms = held.value.encode(x, beam)
            rest, step = held.value.remainders(x, codes)
            norms = norms if metric == "ip" else ((held.value.decode(codes) + rest * step[:, None]) ** 2).sum(1)
            yield b.assign(codes=[c.tobytes() for c in codes], rest=[r.tobytes() for r in rest], step=step, norm=norms.astype(float))

    rows = usable(df, id_col, vec_col).where(F.size("v") == d)
    return rows.mapInPandas(run, f"id long, v {rows.schema['v'].dataType.simpleString()}, codes binary, rest binary, step float, norm double")


def best_by_table(books: AdditiveCodebooks, queries: np.ndarray, own: np.ndarray, ids: np.ndarray, codes: np.ndarray, norms: np.ndarray, most: int, metric: str, rest: tuple[np.ndarray, np.ndarray] | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each query (positions, approximate scores) of its ``most`` best rows; equal scores in order of position. ``rest``: remainders and their steps."""
    for i in range(0, len(queries), QUERY_STEP):
        part, at, score = queries[i : i + QUERY_STEP], None, None
        for j in range(0, len(codes), ROW_STEP):
            near = books.scores(codes[j : j + ROW_STEP], part)
            if rest is not None:
                # filled up to whole blocks of the product, so that equal rows have equal scores wherever they stand
                left = np.zeros((-(-len(near) // 64) * 64, part.shape[1]), np.float32)
                left[: len(near)] = rest[0][j : j + ROW_STEP]
                near += (left @ part.T)[: len(near)] * rest[1][j : j + ROW_STEP, None]
            if metric == "l2":
                near = 2 * near - norms[j : j + ROW_STEP, None]
            near = np.ascontiguousarray(near.T)
            near[own[i : i + QUERY_STEP, None] == ids[j : j + ROW_STEP]] = -np.inf
            where = np.broadcast_to(np.arange(j, j + near.shape[1]), near.shape)
            if at is not None:
                near, where = np.concatenate((score, near), 1), np.concatenate((at, where), 1)
            if near.shape[1] > most:
                # the last score that stays; of those that tie with it the first ones
                edge = -np.partition(-near, most - 1, axis=1)[:, most - 1 : most]
                over, tie = near > edge, near == edge
                kept = over | tie & (np.cumsum(tie, 1) <= most - over.sum(1, keepdims=True))
                near, where = near[kept].reshape(len(near), most), where[kept].reshape(len(near), most)
            at, score = where, near
        for a, b in zip(at, score):
            ok = b > -np.inf
            yield a[ok], b[ok]


def search(
    df: DataFrame, queries: DataFrame, k: int = 20, rerank: int = 400, id_col: str = "vec_id", vec_col: str = "embedding",
    books: AdditiveCodebooks | None = None, metric: str = "ip",
) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows of ``df`` for each row of ``queries``, its own id left out.

    ``metric`` is ``ip`` (score: inner product, largest first) or ``l2`` (score: minus the squared distance).
    """
    spark = df.sparkSession
    books = fit(df, id_col, vec_col) if books is None else books
    if books is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    held = spark.sparkContext.broadcast(books)
    d, m = books.words.shape[2], books.words.shape[0]
    numbered = lambda x, name: x.withColumn(name, F.monotonically_increasing_id())
    rows = materialize(numbered(index(df, books, id_col, vec_col, metric=metric), "row"), "codes")
    asked = materialize(numbered(usable(queries, id_col, vec_col).where(F.size("v") == d), "ask"), "queries")
    n_rows, total = max(1, -(-rows.count() // ROW_BLOCK)), asked.count()
    # blocks of at most their size (but for the spread of a hash), in some tasks for small tables too
    n_asked = max(1, -(-total // QUERY_BLOCK), min(24, -(-total // QUERY_STEP)))
    block = lambda key, n: F.pmod(F.xxhash64(key), F.lit(n)).cast("int")
    each = lambda n, name: F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias(name)
    left = asked.select("ask", "id", "v", block("ask", n_asked).alias("q"), each(n_rows, "r"))
    right = rows.select("row", "id", "codes", "rest", "step", "norm", block("row", n_rows).alias("r"), each(n_asked, "q"))

    def meet(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame(columns=["ask", "rows", "near"])
        b = b.sort_values(["id", "row"], kind="stable")
        codes = np.frombuffer(b"".join(b["codes"]), np.uint8).reshape(-1, m)
        rest = np.frombuffer(b"".join(b["rest"]), np.int16).reshape(-1, d), b["step"].to_numpy(np.float32)
        row = b["row"].to_numpy()
        found = best_by_table(held.value, np.array(a["v"].tolist(), np.float32), a["id"].to_numpy(), b["id"].to_numpy(), codes, b["norm"].to_numpy(), rerank, metric, rest)
        return pd.DataFrame([(ask, row[at], near.astype(np.float64)) for ask, (at, near) in zip(a["ask"], found)], columns=["ask", "rows", "near"])

    met = left.groupBy("q", "r").cogroup(right.groupBy("q", "r")).applyInPandas(meet, "ask long, rows array<long>, near array<double>")
    best = met.select("ask", F.explode(F.arrays_zip("rows", "near")).alias("c")).select("ask", "c.rows", "c.near")
    if n_rows > 1:  # of all blocks together; one block has left no more
        order = Window.partitionBy("ask").orderBy(F.desc("near"), "rows")
        best = best.withColumn("k", F.row_number().over(order)).where(F.col("k") <= rerank)
    best = materialize(best.select("ask", F.col("rows").alias("row")), "candidates")
    n_fetch = max(1, -(-total // QUERY_STEP))
    lists = asked.join(best.groupBy("ask").agg(F.collect_list("row").alias("rows")), "ask").select(block("ask", n_fetch).alias("q"), "ask", F.col("id").alias("query"), F.col("v").alias("asked"), "rows")
    fetched = best.select(block("ask", n_fetch).alias("q"), "row").distinct().join(rows.select("row", "id", "v"), "row").select("q", "row", "id", "v")

    def exact(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        names = ["ask", "query_id", "vec_id", "score", "rank"]
        if not len(a):
            return pd.DataFrame(columns=names)
        b = b.sort_values("row")
        row, ids, v = b["row"].to_numpy(), b["id"].to_numpy(), np.array(b["v"].tolist(), np.float64)
        out = []
        for ask, query, x, wanted in zip(a["ask"], a["query"], a["asked"], a["rows"]):
            at, x = np.searchsorted(row, np.asarray(wanted)), np.asarray(x, np.float64)
            score = v[at] @ x if metric == "ip" else -((v[at] - x) ** 2).sum(1)
            top = np.lexsort((ids[at], -score))[:k]
            out.append(pd.DataFrame({"ask": ask, "query_id": query, "vec_id": ids[at[top]], "score": score[top], "rank": np.arange(1, len(top) + 1)}))
        return pd.concat(out)

    ranked = lists.groupBy("q").cogroup(fetched.groupBy("q")).applyInPandas(exact, "ask long, query_id long, vec_id long, score double, rank int")
    return ranked.select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, truth: DataFrame) -> float:
    """Share of the rows of ``truth`` (query_id, vec_id) that ``found`` has."""
    hit = truth.join(found.select("query_id", "vec_id").distinct().withColumn("hit", F.lit(1)), ["query_id", "vec_id"], "left")
    return hit.agg(F.avg(F.coalesce("hit", F.lit(0)))).first()[0]
