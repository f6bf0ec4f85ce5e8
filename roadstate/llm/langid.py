"""Language identification by a byte convolutional network, trained and applied in numpy.

A text's UTF-8 bytes are cut into windows of ``WINDOW`` bytes, the last one padded with zeros. Every byte is
embedded; filters of widths 2, 4 and 6 run over the window at stride 2; each takes its largest response in
the window (max pooling), through a rectifier into a softmax. A text's class has the largest summed
log-probability over its windows, each weighted by the bytes it holds; the score is the softmax of their mean.

Because the stride is two, a filter of width 6 is three filters on byte pairs, so a batch of windows costs one
matrix product over pairs and two shifted sums.

Fitting is bounded: at most ``FitBounds.rows`` distinct labelled texts, those of smallest hash in each language, and
``FitBounds.windows`` windows spread over each of them. The bound is dealt over the languages, and what a small one
does not fill goes to the others, so each is learned (one text each at least, if there are more languages than rows). Prediction reads whole texts, in blocks of windows.

Null texts and texts without a letter get ``und`` and score 0; so does everything if nothing was learned.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadstate.llm.sampling import shares, smallest_of_each
from roadstate.runtime import ship, slices

WINDOW, DIM, WIDTHS, PER_WIDTH, BLOCK = 128, 8, (2, 4, 6), 8, 512
FILTERS, PAIRS = len(WIDTHS) * PER_WIDTH, max(WIDTHS) // 2
LETTER = regex.compile(r"\p{L}")
UNKNOWN = "und"


@dataclass(frozen=True)
class FitBounds:
    """Bounds of the fitted sample and the length of training."""

    rows: int = 4000
    windows: int = 4
    steps: int = 300
    batch: int = 128


def windows_of(data: bytes) -> np.ndarray:
    n = max(1, -(-len(data) // WINDOW))
    return np.frombuffer(data.ljust(n * WINDOW, b"\0"), np.uint8).reshape(n, WINDOW)


@dataclass
class LanguageModel:
    languages: list[str]
    embedding: np.ndarray  # (256, DIM)
    filters: np.ndarray  # (PAIRS, 2 * DIM, FILTERS): a filter's part on each byte pair
    shift: np.ndarray  # (FILTERS,)
    dense: np.ndarray  # (FILTERS, classes)
    offset: np.ndarray  # (classes,)

    def responses(self, windows: np.ndarray) -> np.ndarray:
        """(windows, positions, FILTERS): every filter at every second byte."""
        n = len(windows)
        pairs = self.embedding[windows].reshape(n * WINDOW // 2, 2 * DIM)
        parts = (pairs @ self.filters.transpose(1, 0, 2).reshape(2 * DIM, PAIRS * FILTERS)).reshape(n, WINDOW // 2, PAIRS, FILTERS)
        last = WINDOW // 2 - PAIRS + 1
        out = parts[:, :last, 0]
        for k in range(1, PAIRS):
            out = out + parts[:, k : last + k, k]
        return out

    def log_probabilities(self, windows: np.ndarray) -> np.ndarray:
        pooled = np.maximum(self.responses(windows).max(axis=1) + self.shift, 0)
        z = pooled @ self.dense + self.offset
        z -= z.max(axis=1, keepdims=True)
        return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


def fit_windows(windows: np.ndarray, classes: np.ndarray, languages: list[str], steps: int = 300, batch: int = 128, seed: int = 7) -> LanguageModel:
    """Adam on cross-entropy; the gradient of a max-pooled filter reaches its winning position alone."""
    rng = np.random.default_rng(seed)
    model = LanguageModel(
        languages, rng.normal(0, 0.5, (256, DIM)).astype(np.float32), rng.normal(0, 0.3, (PAIRS, 2 * DIM, FILTERS)).astype(np.float32),
        np.zeros(FILTERS, np.float32), rng.normal(0, 0.3, (FILTERS, len(languages))).astype(np.float32), np.zeros(len(languages), np.float32),
    )
    mask = np.zeros((PAIRS, 1, FILTERS), np.float32)
    for i, width in enumerate(WIDTHS):
        mask[: width // 2, :, i * PER_WIDTH : (i + 1) * PER_WIDTH] = 1
    model.filters *= mask
    names = ("embedding", "filters", "shift", "dense", "offset")
    moments = {k: (np.zeros_like(getattr(model, k)), np.zeros_like(getattr(model, k))) for k in names}
    for t in range(1, steps + 1):
        chosen = rng.integers(0, len(windows), batch)
        x, y = windows[chosen], classes[chosen]
        response = model.responses(x)
        at = response.argmax(axis=1)  # (batch, FILTERS)
        top = np.take_along_axis(response, at[:, None], 1)[:, 0] + model.shift
        pooled = np.maximum(top, 0)
        z = pooled @ model.dense + model.offset
        e = np.exp(z - z.max(axis=1, keepdims=True))
        dz = e / e.sum(axis=1, keepdims=True)
        dz[np.arange(batch), y] -= 1
        dz /= batch
        dtop = (dz @ model.dense.T) * (top > 0)
        pairs = model.embedding[x].reshape(batch, WINDOW // 2, 2 * DIM)
        grads = {"dense": pooled.T @ dz, "offset": dz.sum(0), "shift": dtop.sum(0), "filters": np.zeros_like(model.filters), "embedding": np.zeros_like(model.embedding)}
        rows = np.arange(batch)[:, None]
        for k in range(PAIRS):
            grads["filters"][k] = np.einsum("bf,bfd->df", dtop, pairs[rows, at + k])
            back = np.einsum("bf,df->bfd", dtop, model.filters[k])  # (batch, FILTERS, 2 * DIM)
            for side in range(2):
                np.add.at(grads["embedding"], x[rows, 2 * (at + k) + side], back[:, :, side * DIM : (side + 1) * DIM])
        grads["filters"] *= mask
        for k in names:
            g, (m, v) = grads[k], moments[k]
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            getattr(model, k)[...] -= 0.01 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return model


def fit(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", learn_from: Column | None = None, bounds: FitBounds = FitBounds()) -> LanguageModel | None:
    """Fit on a bounded sample of the rows for which ``learn_from`` holds; None if there is none."""
    rows = docs.where(F.lit(True) if learn_from is None else learn_from).select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    rows = rows.where("lang is not null and length(text) > 0")
    spread = bounds.windows
    # Texts, not rows, are sampled: copies of one text count once. Every language has its part of the bound.
    rows = rows.withColumn("h", F.xxhash64("text"))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.approx_count_distinct("h").alias("n")).collect()}
    parts = shares(sizes, bounds.rows)
    if not parts:
        return None
    # The windows are cut in the JVM, so no more than windows * WINDOW characters of a row travel.
    cut = F.transform(F.sequence(F.lit(0), F.lit(spread - 1)), lambda i: F.substring("text", (F.length("text") * i / spread + 1).cast("int"), F.lit(WINDOW)))
    sample = smallest_of_each(rows.select("lang", "h", cut.alias("cuts")), sizes, parts)
    languages = sorted({r["lang"] for r in sample})
    index = {k: i for i, k in enumerate(languages)}
    found = [(windows_of(c.encode("utf-8", "replace"))[0], index[r["lang"]]) for r in sample for c in r["cuts"] if LETTER.search(c)]
    if not found:
        return None
    return fit_windows(np.stack([w for w, _ in found]), np.array([c for _, c in found]), languages, bounds.steps, bounds.batch)


def predict_texts(model: LanguageModel | None, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
    """Language and score of each whole text; windows of many texts share a block."""
    n = len(texts)
    if model is None:
        return [UNKNOWN] * n, np.zeros(n)
    total, weight = np.zeros((n, len(model.languages))), np.zeros(n)
    queue: list[np.ndarray] = []
    owners: list[np.ndarray] = []
    held = 0

    def flush() -> None:
        nonlocal queue, owners, held
        if held:
            w, o = np.concatenate(queue), np.concatenate(owners)
            for i in range(0, len(w), BLOCK):
                part, own = w[i : i + BLOCK], o[i : i + BLOCK]
                size = (part != 0).sum(axis=1)
                np.add.at(total, own, model.log_probabilities(part) * size[:, None])
                np.add.at(weight, own, size)
        queue, owners, held = [], [], 0

    known = [bool(t) and LETTER.search(t) is not None for t in texts]
    for i, t in enumerate(texts):
        if known[i]:
            w = windows_of(t.encode("utf-8", "replace"))
            queue.append(w)
            owners.append(np.full(len(w), i))
            held += len(w)
            if held >= 4 * BLOCK:
                flush()
    flush()
    mean = total / np.maximum(weight, 1)[:, None]
    e = np.exp(mean - mean.max(axis=1, keepdims=True))
    best = total.argmax(axis=1)
    score = e[np.arange(n), best] / e.sum(axis=1)
    ok = np.array(known, bool)
    return [model.languages[b] if k else UNKNOWN for b, k in zip(best, known)], np.where(ok, score, 0.0)


def predict(df: DataFrame, model: LanguageModel | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, lang_pred, score) of every row."""
    ship(df.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            lang, score = predict_texts(model, b["text"].tolist())
            yield pd.DataFrame({"id": b["id"], "lang_pred": lang, "score": score})

    kind = df.schema[id_col].dataType.simpleString()
    out = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInPandas(run, f"id {kind}, lang_pred string, score double")
    return out.select(F.col("id").alias(id_col), "lang_pred", "score")


def keep_known(df: DataFrame, model: LanguageModel | None, text_col: str = "text") -> DataFrame:
    """The whole rows of ``df`` whose language is known (not ``und``), all columns as they were."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            lang, _ = predict_texts(model, b.column(text_col).to_pylist())
            yield b.filter(pa.array([x != UNKNOWN for x in lang], pa.bool_()))

    return df.mapInArrow(run, df.schema)
