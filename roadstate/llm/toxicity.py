"""Toxicity by non-negative positive-unlabelled learning: numpy classifiers over word presence.

Learning sees confirmed toxic texts (P) and texts drawn without regard to any label (U). With class prior
p, the risk of a scorer is p*Rp(+1) + max(0, Ru(-1) - p*Rp(-1)): U stands for the mixture, and the part
of it that P explains is taken off, never below zero. When a batch takes it below -slack, the step goes
uphill on that part alone. The loss is logistic, so that its sigmoid reads as a probability.

A text's features are the set of its lower-cased, whitespace-split, edge-stripped words and of their
beginnings of 3 to 6 letters (insults inflect); kept are those whose share among P exceeds that among U
the most, in standard errors. A feature counts once, however often it occurs, so length does not dilute it.

Fitting is bounded: ``TrainBounds`` names the most rows of P and of U; they are those of smallest hash, so the
sample is a function of the table. Executors count and select the features of the sample; the driver gets
0/1 rows over the selected ones. The prior
is the share of toxic rows over all labels that may be learned from. Scoring reads whole texts.

Null or wordless texts have no feature and get the bias' score. No positive to learn from: every score is
the prior. Repeated or null ids are kept as rows; a null id is never learned from.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roadstate.llm.sampling import smallest
from roadstate.runtime import materialize, ship, slices

#: What is stripped from the edges of a word.
EDGES = "".join(map(chr, range(33, 48))) + ":;<=>?@[\\]^_`{|}~«»“”‘’„…¡¿–—"


#: Standard errors by which a feature's share among P exceeds that among U at least.
LEAST = 4.0
#: Lengths of the beginnings of words that are features.
STEMS = (3, 4, 5, 6)


def features_of(text: str | None) -> set[str]:
    """Words as they are and their beginnings, marked by a caret."""
    words = {w.strip(EDGES) for w in set((text or "").lower().split())}
    found = set(words)
    for k in STEMS:
        found.update("^" + w[:k] for w in words if len(w) > k)
    found.discard("")
    return found


@dataclass(frozen=True)
class TrainBounds:
    """Bounds of the fitted sample (rows of each side) and of the features."""

    positives: int = 4000
    unlabelled: int = 8000
    features: int = 1024


@dataclass
class ToxicityModel:
    vocabulary: dict[str, int]
    weights: np.ndarray
    bias: float
    prior: float

    def score(self, text: str | None) -> float:
        v = self.vocabulary
        z = self.bias + sum(sorted(float(self.weights[v[w]]) for w in v.keys() & features_of(text)))
        return float(1 / (1 + np.exp(-np.clip(z, -500, 500))))


def fit_nnpu(
    xp: np.ndarray, xu: np.ndarray, vocabulary: dict[str, int], prior: float,
    rounds: int = 300, rate: float = 0.05, l2: float = 2e-4, slack: float = 0.0,
) -> ToxicityModel:
    """Fit on 0/1 matrices (rows, features) of P and U. Deterministic: full batches, Adam, fixed start."""
    prior = float(min(max(prior, 1e-3), 0.9))
    if not len(xp) or not len(xu) or not vocabulary:
        return ToxicityModel({}, np.zeros(0, np.float32), float(np.log(prior / (1 - prior))), prior)
    w = np.zeros(len(vocabulary) + 1, np.float32)
    w[-1] = -1
    first, second = np.zeros_like(w), np.zeros_like(w)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    mean = lambda x, d: np.append(x.T @ d, d.sum()) / len(d)
    for t in range(1, rounds + 1):
        zp, zu = xp @ w[:-1] + w[-1], xu @ w[:-1] + w[-1]
        # d/dz of log(1+e^-z) is s-1, of log(1+e^z) is s, s the sigmoid.
        sp, su = sigmoid(zp), sigmoid(zu)
        negative = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
        down = mean(xu, su) - prior * mean(xp, sp)
        grad = -down if negative < -slack else prior * mean(xp, sp - 1) + down
        grad = grad + l2 * np.append(w[:-1], 0)
        first, second = 0.9 * first + 0.1 * grad, 0.999 * second + 0.001 * grad**2
        w -= rate * first / (1 - 0.9**t) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
    return ToxicityModel(vocabulary, w[:-1].astype(np.float32), float(w[-1]), prior)


def _feature_counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Partial counts of rows with each feature, among P and among U."""
    for batch in batches:
        for i in range(0, len(batch), 200):
            found: dict[str, list[int]] = {}
            b = batch.iloc[i : i + 200]
            for text, p, u in zip(b["text"], b["p"], b["u"]):
                for f in features_of(text):
                    c = found.setdefault(f, [0, 0])
                    c[0] += p
                    c[1] += u
            yield pd.DataFrame({"f": list(found), "p": [c[0] for c in found.values()], "u": [c[1] for c in found.values()]})


def fold(id_col: str, folds: int = 3) -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % folds


def fit(
    docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic",
    learn_from: Column | None = None, bounds: TrainBounds = TrainBounds(), prior: float | None = None,
) -> ToxicityModel:
    """Fit from the rows of ``docs`` for which ``learn_from`` holds (default: all)."""
    usable = F.col("id").isNotNull()
    rows = docs.where(F.lit(True) if learn_from is None else learn_from).select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where(usable)
    marks = labels.where(F.lit(True) if learn_from is None else learn_from).select(F.col(id_col).alias("id"), F.col(label_col).alias("label")).where(usable)
    if prior is None:
        n, share = marks.where("label is not null").agg(F.count("*"), F.avg(F.col("label").cast("double"))).first()
        prior = share if n else 0.1
    toxic = smallest(marks.where("label = 1").select("id").distinct(), F.col("id"), bounds.positives, "id")
    drawn = smallest(rows.select("id"), F.col("id"), bounds.unlabelled, "id")
    # Both sides are at most a few thousand ids, by the limits above.
    sides = toxic.withColumn("p", F.lit(1)).withColumn("u", F.lit(0)).union(drawn.withColumn("p", F.lit(0)).withColumn("u", F.lit(1)))
    sides = sides.groupBy("id").agg(F.max("p").alias("p"), F.max("u").alias("u"))
    sample = materialize(rows.join(F.broadcast(sides), "id").select("text", "p", "u"), "toxicity-sample")
    of_p, of_u = sample.agg(F.coalesce(F.sum("p"), F.lit(0)), F.coalesce(F.sum("u"), F.lit(0))).first()
    if not of_p or not of_u:
        return fit_nnpu(np.zeros((0, 0)), np.zeros((0, 0)), {}, prior)
    counts = sample.mapInPandas(_feature_counts, "f string, p long, u long").groupBy("f").agg(F.sum("p").alias("p"), F.sum("u").alias("u"))
    share = (F.col("p") + F.col("u")) / (of_p + of_u)
    z = (F.col("p") / of_p - F.col("u") / of_u) / F.sqrt(share * (1 - share) * (1 / of_p + 1 / of_u) + 1e-12)
    best = counts.where("p >= 2").withColumn("z", z).where(F.col("z") >= LEAST).orderBy(F.desc("z"), "f").limit(bounds.features)
    vocabulary = {r["f"]: i for i, r in enumerate(best.collect())}

    def indexes(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"p": b["p"], "u": b["u"], "at": [sorted(vocabulary[f] for f in vocabulary.keys() & features_of(t)) for t in b["text"]]})

    found = sample.mapInPandas(indexes, "p int, u int, at array<int>").toLocalIterator()
    xp, xu = np.zeros((of_p, len(vocabulary)), np.float32), np.zeros((of_u, len(vocabulary)), np.float32)
    i = k = 0
    for p, u, at in found:
        if p:
            xp[i, at] = 1
        if u:
            xu[k, at] = 1
        i, k = i + p, k + u
    return fit_nnpu(xp, xu, vocabulary, prior)


def score(df: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, score): the probability of every row's whole text."""
    ship(df.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"id": b["id"], "score": [model.score(t) for t in b["text"]]})

    kind = df.schema[id_col].dataType.simpleString()
    out = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInPandas(run, f"id {kind}, score double")
    return out.select(F.col("id").alias(id_col), "score")


def drop_toxic(df: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """The whole rows of ``df`` that score below ``threshold``, all columns as they were."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            yield b.filter(pa.array([model.score(t.as_py()) < threshold for t in b.column(text_col)], pa.bool_()))

    return df.mapInArrow(run, df.schema)
