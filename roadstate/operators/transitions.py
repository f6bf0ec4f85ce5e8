"""Next-state laws conditioned on the neighborhood: exact, pruned, additive and product form.

An evidence belief is copied to the edges that read it (the one wide shuffle); priors travel once per neighbor and
stand for the silent intervals inside the group, where pairs of silent intervals count once per slot. Neighbors with one state drop out, which loses nothing. Per edge, one
row holds everything that a step needs.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.config import ModelParams
from roadstate.operators import kernels as K
from roadstate.runtime import ship

TABLE = (
    "edge_id int, mode string, nbrs array<int>, sizes array<int>, configs array<bigint>, mass array<double>, law array<array<double>>, "
    "pairs array<array<array<double>>>, theta array<double>, info array<double>, base array<double>, dropped double"
)


def calendar(p: ModelParams, first_period: int, last_period: int) -> np.ndarray:
    """Absolute intervals of the periods, in order."""
    per, start = p.cycle // p.alpha, p.period[0] // p.alpha
    return np.array([d * per + start + s for d in range(first_period, last_period + 1) for s in range(p.slots)], np.int64)


def pairs_of(times: np.ndarray, p: ModelParams) -> np.ndarray:
    """Positions t for which t and t+1 are adjacent."""
    return np.arange(len(times) - 1) if p.adjacency == "sequence" else np.flatnonzero(np.diff(times) == 1)


def gather(beliefs: DataFrame, nbrs: DataFrame) -> DataFrame:
    """(edge_id, nbr, abs_interval, p): every evidence belief for each edge that reads it."""
    return nbrs.join(beliefs.select(F.col("edge_id").alias("nbr"), "abs_interval", "p"), "nbr").select("edge_id", "nbr", "abs_interval", "p")


def readers(model: DataFrame, nbrs: DataFrame) -> DataFrame:
    """(edge_id, nbr, slot_state, states): the neighbors' priors, of the edge itself and of those with two states or more."""
    m = model.select(F.col("edge_id").alias("nbr"), "slot_state", F.size("outputs").alias("states"))
    rows = nbrs.join(m, "nbr").where("states > 1 or nbr = edge_id")
    # new column identities, because both sides of the cogroup come from one neighborhood table
    return rows.select(*[F.col(c).alias(c) for c in ("edge_id", "nbr", "slot_state", "states")])


class Group:
    """The evidence and priors that one edge reads: priors by slot, evidence by position in ``times``; nothing dense.

    An interval without evidence has the prior of its slot. Pairs of intervals in which all are silent are alike by slot, so
    learning takes one of them with their number as its weight.
    """

    def __init__(self, edge: int, found: pd.DataFrame, known: pd.DataFrame, p: ModelParams):
        rows = sorted(known.itertuples(), key=lambda r: r.nbr)
        by = {int(n): g for n, g in found.groupby("nbr")} if len(found) else {}
        self.p, self.names = p, [int(r.nbr) for r in rows]
        self.own = self.names.index(edge)
        self.priors = [K.prior(np.array(r.slot_state), int(r.states), p.eps) for r in rows]
        self.seen = []
        for name, b in zip(self.names, self.priors):
            g = by.get(name)
            u, order = (np.zeros(0, np.int64), None) if g is None else (np.sort(g["abs_interval"].to_numpy()), np.argsort(g["abs_interval"].to_numpy(), kind="stable"))
            self.seen.append((u, np.zeros((0, b.shape[1])) if g is None else np.stack(g["p"].to_numpy()[order])))

    def at(self, j: int, times: np.ndarray) -> np.ndarray:
        """Beliefs of neighbor ``j`` at the intervals."""
        slots = (times - self.p.period[0] // self.p.alpha) % (self.p.cycle // self.p.alpha)
        out, (u, values) = self.priors[j][slots], self.seen[j]
        if len(u):
            k = np.minimum(np.searchsorted(u, times), len(u) - 1)
            hit = u[k] == times
            out[hit] = values[k[hit]]
        return out

    def pairs(self, times: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(interval before, interval after, weight) of the adjacent pairs, silent ones once per slot."""
        t = pairs_of(times, self.p)
        heard = np.unique(np.concatenate([u for u, _ in self.seen]))
        loud = np.isin(times[t], heard) | np.isin(times[t + 1], self.seen[self.own][0])
        slots = np.stack((times[t[~loud]], times[t[~loud] + 1]), 1) % (self.p.cycle // self.p.alpha)
        _, first, many = np.unique(slots, axis=0, return_index=True, return_counts=True) if len(slots) else (None, np.zeros(0, int), np.zeros(0, int))
        t = np.concatenate((t[loud], t[~loud][first]))
        return times[t], times[t + 1], np.concatenate((np.ones(loud.sum()), many.astype(float)))


def learn_group(edge: int, group: Group, times: np.ndarray, p: ModelParams, mode: str, thin: int | None = None) -> dict:
    """One TABLE row from an edge's group over the intervals of the training periods."""
    names, own = list(group.names), group.own
    old, new, v = group.pairs(times)
    after = group.at(own, new)
    before = [group.at(j, old) for j in range(len(names))]
    info = [K.mutual_information(b, after, v) for b in before]
    if thin is not None and len(names) > thin + 1:
        kept = sorted({own, *sorted((j for j in range(len(names)) if j != own), key=lambda j: (-info[j], names[j]))[:thin]})
        names, before, info = [names[j] for j in kept], [before[j] for j in kept], [info[j] for j in kept]
    sizes = [b.shape[1] for b in before]
    if mode == "auto":
        mode = "exact" if np.sum(np.log(sizes)) <= np.log(p.config_limit) else "additive"
    base = np.average(after, 0, v).tolist()
    row = {"edge_id": edge, "mode": mode, "nbrs": names, "sizes": sizes, "configs": [], "mass": [], "law": [], "pairs": [], "theta": [], "info": info, "base": base, "dropped": 0.0}
    if mode == "exact":
        configs, mass, law = K.exact_table(before, after, p.prune, v)
        row |= {"configs": configs.tolist(), "mass": mass.tolist(), "law": law.tolist(), "dropped": float(max(0.0, 1 - mass.sum() / v.sum())) if len(v) else 0.0}
    else:
        tables = [K.pair_table(b, after, v) for b in before]
        theta = K.theta_weights(before, tables, after, p.theta_iters, v) if mode == "additive" else np.zeros(len(names))
        row |= {"pairs": [x.tolist() for x in tables], "theta": theta.tolist()}
    return row


def step_group(row: dict, beliefs: list[np.ndarray], p: ModelParams) -> tuple[np.ndarray, np.ndarray]:
    """(next beliefs, back-off mass) from the TABLE row and its neighbors' beliefs, in its order."""
    base = np.asarray(row["base"])[None, :]
    if row["mode"] == "exact":
        law = np.array([np.asarray(x) for x in row["law"]]) if len(row["law"]) else np.zeros((0, base.shape[1]))
        return K.exact_step(beliefs, np.asarray(row["configs"], np.int64), law, np.repeat(base, len(beliefs[0]), 0), p.prune)
    tables = [np.array([np.asarray(r) for r in t]) for t in row["pairs"]]
    if row["mode"] == "additive":
        return K.additive_step(beliefs, tables, np.asarray(row["theta"])), np.zeros(len(beliefs[0]))
    return K.product_step(beliefs, tables, list(row["nbrs"]).index(row["edge_id"]), base[0]), np.zeros(len(beliefs[0]))


def learn(beliefs: DataFrame, model: DataFrame, nbrs: DataFrame, p: ModelParams, periods: tuple[int, int], mode: str = "auto", thin: int | None = None) -> DataFrame:
    """TABLE rows, one per edge. ``mode``: exact, additive, product or auto; ``thin`` keeps the most informative neighbors."""
    ship(beliefs.sparkSession)
    times = calendar(p, *periods)

    def run(found: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        if not len(known):
            return pd.DataFrame(columns=[c.split()[0] for c in TABLE.split(", ")])
        edge = int(known["edge_id"].iloc[0])
        return pd.DataFrame([learn_group(edge, Group(edge, found, known, p), times, p, mode, thin)])

    return gather(beliefs, nbrs).groupBy("edge_id").cogroup(readers(model, nbrs).groupBy("edge_id")).applyInPandas(run, TABLE)


PREDICTED = "edge_id int, abs_interval bigint, p array<double>, alone array<double>, backoff double, dropped double, learn_s double, infer_s double"


def learn_predict(
    beliefs: DataFrame, model: DataFrame, nbrs: DataFrame, p: ModelParams, train: tuple[int, int], test: tuple[int, int], mode: str = "auto", thin: int | None = None,
    spans: list[tuple[tuple[int, int], tuple[int, int]]] | None = None, stride: int = 1,
) -> DataFrame:
    """Rows of ``PREDICTED``: beliefs for every interval of the test periods, each from the one before.

    Laws come from the train periods. ``alone`` is what the edge's own chain says (order zero); ``backoff`` the mass that met
    no known configuration, ``dropped`` the mass that pruning lost, ``learn_s`` and ``infer_s`` the edge's seconds. The first slot of a period,
    whose predecessor lies outside, has the initial distribution. With ``spans`` many settings run at once: edge ids
    are setting times ``stride`` plus edge, and a setting has its own train and test periods.
    """
    ship(beliefs.sparkSession)

    def run(found: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        if not len(known):
            return pd.DataFrame(columns=[c.split()[0] for c in PREDICTED.split(", ")])
        edge = int(known["edge_id"].iloc[0])
        past, ahead = (train, test) if spans is None else spans[edge // stride]
        old, new = calendar(p, *past), calendar(p, *ahead)
        began = time.perf_counter()
        group = Group(edge, found, known, p)
        row = learn_group(edge, group, old, p, mode, thin)
        learned = time.perf_counter()
        before, after, v = group.pairs(old)
        own = K.pair_table(group.at(group.own, before), group.at(group.own, after), v)
        tau = group.at(group.own, old[:: p.slots]).mean(0)
        out, alone, lost = np.tile(tau, (len(new), 1)), np.tile(tau, (len(new), 1)), np.zeros(len(new))
        reach = pairs_of(new, p)
        seconds = 0.0
        if len(reach):
            alone[reach + 1] = group.at(group.own, new[reach]) @ own
            clock = time.perf_counter()
            out[reach + 1], lost[reach + 1] = step_group(row, [group.at(group.names.index(n), new[reach]) for n in row["nbrs"]], p)
            seconds = time.perf_counter() - clock
        return pd.DataFrame({
            "edge_id": edge, "abs_interval": new, "p": list(out), "alone": list(alone), "backoff": lost, "dropped": row["dropped"], "learn_s": learned - began, "infer_s": seconds,
        })

    rows = gather(beliefs, nbrs).groupBy("edge_id").cogroup(readers(model, nbrs).groupBy("edge_id"))
    return rows.applyInPandas(run, PREDICTED)


def config_rows(table: DataFrame) -> DataFrame:
    """(edge_id, config string, mass, next): an exact table in long form; a configuration lists the neighbors' states."""
    x = table.select("edge_id", "sizes", F.explode(F.arrays_zip("configs", "mass", "law")).alias("c"))
    k = F.size("sizes")
    # the last neighbor is the fastest: divide by the product of the sizes after it
    digits = F.transform(F.sequence(F.lit(0), k - 1), lambda i: F.pmod(F.floor(F.col("c.configs") / F.aggregate(F.slice("sizes", i + 2, k), F.lit(1.0), lambda a, s: a * s)), F.element_at("sizes", i + 1)).cast("int"))
    # states of two digits need a mark between them
    config = F.when(F.array_max("sizes") <= 10, F.array_join(digits.cast("array<string>"), "")).otherwise(F.array_join(digits.cast("array<string>"), "-"))
    return x.select("edge_id", config.alias("config"), F.col("c.mass").alias("mass"), F.col("c.law").alias("next"))


def pair_rows(table: DataFrame) -> DataFrame:
    """(edge_id, nbr, prev, next, theta, info): pair tables in long form."""
    x = table.select("edge_id", F.explode(F.arrays_zip("nbrs", "pairs", "theta", "info")).alias("n"))
    return x.select("edge_id", F.col("n.nbrs").alias("nbr"), F.posexplode("n.pairs").alias("prev", "next"), F.col("n.theta").alias("theta"), F.col("n.info").alias("info"))


def parameter_space(nbrs: DataFrame, states: DataFrame) -> DataFrame:
    """(edge_id, k, log10_exact, linear): entries of the exact table (log10) and of the linear one."""
    own = states.select("edge_id", F.col("states").alias("s"))
    other = states.select(F.col("edge_id").alias("nbr"), F.col("states").alias("z"))
    rows = nbrs.join(own, "edge_id").join(other, "nbr")
    return rows.groupBy("edge_id").agg(
        F.count("*").alias("k"), (F.log10(F.max("s")) + F.sum(F.log10("z"))).alias("log10_exact"), F.sum(F.col("s") * F.col("z")).alias("linear"),
    )
