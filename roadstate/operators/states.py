"""State formulation as DataFrames: mixtures, slot points, states, and the tables read off them."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roadstate.config import ModelParams
from roadstate.functions import density as D
from roadstate.operators import kernels as K
from roadstate.runtime import ship

MODEL = (
    "edge_id int, m array<double>, mu array<double>, var array<double>, cv array<double>, points array<array<double>>, kl array<double>, fitted array<boolean>, "
    "slot_state array<int>, outputs array<array<double>>, centre_kl array<double>, objective array<double>, seconds double"
)


def slots_of(part: pd.DataFrame) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """{slot: (costs, counts)} from rows (slot, hist)."""
    return {int(s): (np.array([x["c"] for x in h]), np.array([x["w"] for x in h], np.int64)) for s, h in zip(part["slot"], part["hist"])}


def formulate(compact: DataFrame, p: ModelParams, sweep: list[ModelParams] | None = None, stride: int = 0) -> DataFrame:
    """One model row per edge (schema ``MODEL``) from compact series; edges are independent groups.

    ``sweep`` gives a row for each of its settings, setting ``i`` under the edge id plus ``i * stride``; they share the edge's mixture and points.
    ``seconds`` is what the group took, over its rows.
    """
    ship(compact.sparkSession)
    ps = sweep or [p]

    def run(part: pd.DataFrame) -> pd.DataFrame:
        began = time.perf_counter()
        found = K.formulate_many(slots_of(part), ps)
        seconds = (time.perf_counter() - began) / len(found)
        lists = lambda a: [np.asarray(x, float).tolist() for x in a]
        return pd.DataFrame([{
            "edge_id": int(part["edge_id"].iloc[0]) + i * stride, "m": e.m.tolist(), "mu": e.mu.tolist(), "var": e.var.tolist(), "cv": e.cv, "points": lists(e.points), "kl": e.kl.tolist(),
            "fitted": e.fitted.tolist(), "slot_state": e.slot_state.tolist(), "outputs": lists(e.outputs), "centre_kl": e.centre_kl.tolist(), "objective": e.objective, "seconds": seconds,
        } for i, e in enumerate(found)])

    return compact.select("edge_id", "slot", "hist").groupBy("edge_id").applyInPandas(run, MODEL)


# ---- tables read off the model ----------------------------------------------------------------------------

def mixtures(model: DataFrame) -> DataFrame:
    return model.select("edge_id", F.size("m").alias("k"), "m", "mu", "var")


def cv_curve(model: DataFrame) -> DataFrame:
    return model.select("edge_id", F.posexplode("cv").alias("k0", "score")).select("edge_id", (F.col("k0") + 1).alias("k"), "score")


def slot_points(model: DataFrame) -> DataFrame:
    return model.select("edge_id", F.explode(F.arrays_zip(F.sequence(F.lit(0), F.size("kl") - 1).alias("slot"), F.col("points").alias("w"), "kl", "fitted", F.col("slot_state").alias("state"))).alias("x")).select("edge_id", "x.*")


def state_sets(model: DataFrame) -> DataFrame:
    return model.select("edge_id", F.posexplode(F.arrays_zip("outputs", "centre_kl")).alias("state", "x"), "slot_state").select(
        "edge_id", "state", F.col("x.outputs").alias("w"), F.col("x.centre_kl").alias("kl"), F.size(F.filter("slot_state", lambda s: s == F.col("state"))).alias("n_points")
    )


def cardinality(model: DataFrame) -> DataFrame:
    return model.select("edge_id", F.size("outputs").alias("states"))


def multi_state_edges(model: DataFrame) -> DataFrame:
    return cardinality(model).where("states > 1").select("edge_id")


# ---- frame forms of single steps --------------------------------------------------------------------------

def folds(records: DataFrame, n: int) -> DataFrame:
    """(edge_id, fold, c, w): records dealt in turn by (edge, cost), from counts alone; no record is sorted."""
    cells = records.groupBy("edge_id", F.col("cost").alias("c")).agg(F.count("*").alias("w"))
    end = F.sum("w").over(Window.partitionBy("edge_id").orderBy("c"))
    rows = cells.withColumn("to", end).withColumn("from", F.col("to") - F.col("w"))
    rows = rows.select("edge_id", "c", "from", "to", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("fold"))
    below = lambda x: F.greatest(F.floor((F.col(x) - F.col("fold") + n - 1) / n), F.lit(0))
    return rows.select("edge_id", "fold", "c", (below("to") - below("from")).alias("w")).where("w > 0")


def em_frame(cells: DataFrame, k: int, rounds: int) -> DataFrame:
    """(edge_id, m, mu, var) after ``rounds`` rounds over all edges at once; cells are (edge_id, c, w).

    Starts from the mean plus or minus fractions of the deviation, pooled variance; one aggregation a round.
    """
    stats = cells.groupBy("edge_id").agg(F.sum("w").alias("n"), (F.sum(F.col("c") * F.col("w")) / F.sum("w")).alias("a"), (F.sum(F.col("c") * F.col("c") * F.col("w")) / F.sum("w")).alias("q"))
    sd = F.sqrt(F.greatest(F.col("q") - F.col("a") * F.col("a"), F.lit(1e-12)))
    spread = [(-1.0 + 2.0 * i / (k - 1)) if k > 1 else 0.0 for i in range(k)]
    params = stats.select("edge_id", F.array(*[F.lit(1.0 / k)] * k).alias("m"), F.array(*[F.col("a") + sd * s for s in spread]).alias("mu"), F.array(*[sd * sd] * k).alias("var"))
    for _ in range(rounds):
        x = cells.join(params, "edge_id")
        parts = [F.col("m")[i] * D.normal_pdf(F.col("c"), F.col("mu")[i], F.col("var")[i]) for i in range(k)]
        x = x.withColumn("s", sum(parts[1:], parts[0]))
        agg = [F.sum("w").alias("n")]
        for i in range(k):
            r = F.col("w") * parts[i] / F.col("s")
            agg += [F.sum(r).alias(f"n{i}"), F.sum(r * F.col("c")).alias(f"s{i}"), F.sum(r * F.col("c") * F.col("c")).alias(f"q{i}")]
        y = x.groupBy("edge_id").agg(*agg)
        mean = [F.col(f"s{i}") / F.col(f"n{i}") for i in range(k)]
        params = y.select(
            "edge_id", F.array(*[F.col(f"n{i}") / F.col("n") for i in range(k)]).alias("m"), F.array(*mean).alias("mu"),
            F.array(*[F.greatest(F.col(f"q{i}") / F.col(f"n{i}") - mean[i] * mean[i], F.lit(1e-6)) for i in range(k)]).alias("var"),
        )
    return params


def single_fit(cells: DataFrame) -> DataFrame:
    """(edge_id, gaussian, uniform, exponential): log-likelihoods of the closed-form single fits."""
    n, s, q = F.sum("w").alias("n"), F.sum(F.col("c") * F.col("w")).alias("s"), F.sum(F.col("c") * F.col("c") * F.col("w")).alias("q")
    x = cells.groupBy("edge_id").agg(n, s, q, F.min("c").alias("a"), F.max("c").alias("b"))
    mean = F.col("s") / F.col("n")
    var = F.greatest(F.col("q") / F.col("n") - mean * mean, F.lit(1e-12))
    return x.select(
        "edge_id", (-F.col("n") / 2 * (F.log(2 * np.pi * var) + 1)).alias("gaussian"),
        (-F.col("n") * F.log(F.greatest(F.col("b") - F.col("a"), F.lit(1e-12)))).alias("uniform"), (-F.col("n") * (F.log(F.greatest(mean, F.lit(1e-12))) + 1)).alias("exponential"),
    )


def choose_k(curve: DataFrame) -> DataFrame:
    """(edge_id, k): the first k that the next one does not improve, from (edge_id, k, score)."""
    after = F.lead("score").over(Window.partitionBy("edge_id").orderBy("k"))
    stop = F.when(after.isNull() | (after <= F.col("score")), F.col("k"))
    return curve.withColumn("stop", stop).groupBy("edge_id").agg(F.min("stop").cast("int").alias("k"))


def elbow(curve: DataFrame, drop: float, run: int) -> DataFrame:
    """(edge_id, k) from (edge_id, k, objective): the first k after which ``run`` relative drops are small."""
    w = Window.partitionBy("edge_id").orderBy("k")
    first = F.first("objective").over(w)
    gone = F.try_divide(F.col("objective") - F.lead("objective").over(w), first)
    rows = curve.withColumn("first", first).withColumn("small", F.coalesce((gone < drop).cast("int"), F.lit(0)))
    ahead = F.sum("small").over(w.rowsBetween(0, run - 1))
    rows = rows.withColumn("hit", F.when(F.col("first") <= 1e-12, F.lit(1)).when(ahead == run, F.col("k")))
    return rows.groupBy("edge_id").agg(F.coalesce(F.min("hit"), F.max("k")).cast("int").alias("k"))


def reweight_frame(compact: DataFrame, m: Column, mu: Column, var: Column, rounds: int, p: ModelParams) -> DataFrame:
    """``compact`` with ``w``: slot weights after ``rounds`` rounds of frozen Gaussians, in the JVM."""
    def one(w: Column) -> Column:
        zero = F.transform(m, lambda _: F.lit(0.0))

        def add(acc: Column, h: Column) -> Column:
            parts = F.zip_with(w, F.arrays_zip(mu.alias("u"), var.alias("v")), lambda a, x: a * D.normal_pdf(h["c"], x["u"], x["v"]))
            s = D.total(parts)
            return F.zip_with(acc, parts, lambda a, r: a + h["w"] * r / s)

        return F.transform(F.aggregate("hist", zero, add), lambda v: v / F.col("n"))

    dense = is_dense(F.col("n"), p)
    out = compact.withColumn("w", m)
    for _ in range(rounds):
        out = out.withColumn("w", F.when(dense, one(F.col("w"))).otherwise(m))
    return out


def is_dense(n: Column, p: ModelParams) -> Column:
    return n > p.min_costs if p.min_costs_rule == "gt" else n >= p.min_costs


def dist_cost(w: Column, centre: Column, m: Column) -> Column:
    return D.dot(m, F.zip_with(w, centre, lambda a, b: (a - b) * (a - b)))


def dist_time(kl: Column, centre: Column) -> Column:
    return (kl - centre) * (kl - centre)


def dist(w: Column, w_centre: Column, kl: Column, kl_centre: Column, m: Column, lam: float) -> Column:
    return lam * dist_cost(w, w_centre, m) + (1 - lam) * dist_time(kl, kl_centre)


def kmeans_frame(points: DataFrame, starts: DataFrame, rounds: int, dims: list[str], keys: list[str], scale: dict[str, float]) -> DataFrame:
    """Weighted K-means over all groups at once: (keys, cluster, dims...) after ``rounds`` rounds.

    ``points`` has keys, an ``id`` and dims; ``starts`` has keys, ``cluster`` and dims. Ties go to the smaller cluster.
    """
    centres = starts
    for _ in range(rounds):
        named = nearest(points, centres, dims, keys, scale)
        centres = named.groupBy(*keys, "cluster").agg(*[F.avg(d).alias(d) for d in dims])
    return centres


def nearest(points: DataFrame, centres: DataFrame, dims: list[str], keys: list[str], scale: dict[str, float]) -> DataFrame:
    """``points`` with ``cluster`` and ``gap``, the closest centre and its distance."""
    c = centres.select(*keys, "cluster", *[F.col(d).alias("_" + d) for d in dims])
    gap = sum(((F.col(d) - F.col("_" + d)) * (F.col(d) - F.col("_" + d)) * scale[d] for d in dims[1:]), (F.col(dims[0]) - F.col("_" + dims[0])) * (F.col(dims[0]) - F.col("_" + dims[0])) * scale[dims[0]])
    best = points.join(c, keys).withColumn("gap", gap).groupBy(*keys, "id", *dims).agg(F.min(F.struct("gap", "cluster")).alias("b"))
    return best.select(*keys, "id", *dims, F.col("b.cluster").alias("cluster"), F.col("b.gap").alias("gap"))


def kmeans_vectors(points: DataFrame, starts: DataFrame, rounds: int) -> DataFrame:
    """``points`` (with an array ``v``) with ``cluster``: plain K-means after ``rounds`` rounds from ``starts`` (cluster, v), all rows in every round.

    The centres, as many numbers as clusters times dimensions, are all that the driver sees.
    """
    centres = [(r["cluster"], list(r["v"])) for r in starts.collect()]
    for left in range(rounds, -1, -1):
        held = F.array(*[F.struct(F.array(*[F.lit(float(x)) for x in v]).alias("v"), F.lit(k).alias("cluster")) for k, v in sorted(centres)])
        gap = lambda c: D.total(F.zip_with("v", c["v"], lambda a, b: (a - b) * (a - b)))
        named = points.withColumn("cluster", F.array_min(F.transform(held, lambda c: F.struct(gap(c).alias("gap"), c["cluster"].alias("cluster"))))["cluster"])
        if not left:
            return named
        means = named.select("cluster", F.posexplode("v").alias("d", "x")).groupBy("cluster", "d").agg(F.avg("x").alias("x"))
        means = means.groupBy("cluster").agg(F.array_sort(F.collect_list(F.struct("d", "x"))).alias("a"))
        centres = [(r["cluster"], [x["x"] for x in r["a"]]) for r in means.collect()]


def per_slot_mixture(compact: DataFrame, p: ModelParams, k: int = 2) -> DataFrame:
    """(edge_id, slot, m, mu, var): separate mixtures per slot, the costlier way that sharing Gaussians avoids."""
    ship(compact.sparkSession)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for e, s, h in zip(b["edge_id"], b["slot"], b["hist"]):
                c, w = np.array([x["c"] for x in h]), np.array([x["w"] for x in h], float)
                m, mu, var, _ = K.em(c, w, min(k, len(c)), p)
                out.append({"edge_id": e, "slot": s, "m": m.tolist(), "mu": mu.tolist(), "var": var.tolist()})
            yield pd.DataFrame(out, columns=["edge_id", "slot", "m", "mu", "var"])

    return compact.select("edge_id", "slot", "hist").mapInPandas(run, "edge_id int, slot int, m array<double>, mu array<double>, var array<double>")
