"""Near-future beliefs, cost distributions and edge weights."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roadstate.config import ModelParams
from roadstate.functions import density as D
from roadstate.operators import beliefs as B
from roadstate.operators.transitions import step_group
from roadstate.runtime import materialize, ship


def at_interval(beliefs: DataFrame, model: DataFrame, interval: int, p: ModelParams) -> DataFrame:
    """(edge_id, p) of every edge at one interval: the posterior where there is evidence, else the prior."""
    slot = interval % (p.cycle // p.alpha) - p.period[0] // p.alpha
    prior = B.slot_prior(model, p.eps).where(F.col("slot") == slot).select("edge_id", F.col("p").alias("q"))
    seen = beliefs.where(F.col("abs_interval") == interval).select("edge_id", "p")
    return prior.join(seen, "edge_id", "left").select("edge_id", F.coalesce("p", "q").alias("p"))


def step(now: DataFrame, table: DataFrame, p: ModelParams) -> DataFrame:
    """(edge_id, p, backoff): beliefs one interval later, through whichever form each edge's table has."""
    ship(now.sparkSession)
    asked = table.select("edge_id", F.posexplode("nbrs").alias("pos", "nbr")).join(now.select(F.col("edge_id").alias("nbr"), "p"), "nbr")
    held = asked.groupBy("edge_id").agg(F.array_sort(F.collect_list(F.struct("pos", "p"))).alias("a")).select("edge_id", F.transform("a", lambda x: x["p"]).alias("now"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for row in b.to_dict("records"):
                new, lost = step_group(row, [np.asarray(x, float)[None, :] for x in row["now"]], p)
                out.append((row["edge_id"], new[0].tolist(), float(lost[0])))
            yield pd.DataFrame(out, columns=["edge_id", "p", "backoff"])

    return held.join(table, "edge_id").mapInPandas(run, "edge_id int, p array<double>, backoff double")


def step_many(now: DataFrame, table: DataFrame, p: ModelParams) -> DataFrame:
    """(edge_id, abs_interval, p, backoff) from beliefs (edge_id, abs_interval, p) of many intervals: each interval's step into the next.

    An edge's intervals go through its table together, so the table travels once per edge.
    """
    ship(now.sparkSession)
    asked = table.select("edge_id", F.posexplode("nbrs").alias("pos", "nbr")).join(now.select(F.col("edge_id").alias("nbr"), "abs_interval", "p"), "nbr")
    held = asked.groupBy("edge_id", "abs_interval").agg(F.array_sort(F.collect_list(F.struct("pos", "p"))).alias("a"))
    held = held.select(F.col("edge_id").alias("edge_id"), "abs_interval", F.transform("a", lambda x: x["p"]).alias("now"))

    def run(rows: pd.DataFrame, laws: pd.DataFrame) -> pd.DataFrame:
        names = ["edge_id", "abs_interval", "p", "backoff"]
        if not len(rows) or not len(laws):
            return pd.DataFrame(columns=names)
        row = laws.to_dict("records")[0]
        beliefs = [np.array([list(x[j]) for x in rows["now"]], float) for j in range(len(row["nbrs"]))]
        new, lost = step_group(row, beliefs, p)
        return pd.DataFrame({"edge_id": row["edge_id"], "abs_interval": rows["abs_interval"].to_numpy() + 1, "p": list(new), "backoff": lost})

    return held.groupBy("edge_id").cogroup(table.groupBy("edge_id")).applyInPandas(run, "edge_id int, abs_interval bigint, p array<double>, backoff double")


def roll(now: DataFrame, table: DataFrame, p: ModelParams, intervals: int) -> DataFrame:
    """(edge_id, ahead, p): beliefs 1..``intervals`` ahead, edges taken as independent after each step."""
    out, current = None, now
    for h in range(1, intervals + 1):
        current = materialize(step(current, table, p).select("edge_id", "p"), "rolled")
        one = current.select("edge_id", F.lit(h).alias("ahead"), "p")
        out = one if out is None else out.unionByName(one)
    return out


def cold_start(initials: DataFrame, table: DataFrame, p: ModelParams, intervals: int) -> DataFrame:
    """(edge_id, ahead, p) from the initial distributions: ahead 0 is the first slot of a period."""
    first = initials.select("edge_id", F.col("tau").alias("p"))
    return first.select("edge_id", F.lit(0).alias("ahead"), "p").unionByName(roll(first, table, p, intervals))


def forward(series: DataFrame, model: DataFrame, table: DataFrame, p: ModelParams, start: int, intervals: int) -> DataFrame:
    """(edge_id, abs_interval, p): recursive beliefs; what was predicted, not the slot prior, meets the evidence."""
    seen = B.evidence(series.where((F.col("abs_interval") >= start) & (F.col("abs_interval") < start + intervals)), model).select("edge_id", "abs_interval", "ll")
    slot = start % (p.cycle // p.alpha) - p.period[0] // p.alpha
    before = B.slot_prior(model, p.eps).where(F.col("slot") == slot).select("edge_id", "p")
    out = None
    for u in range(start, start + intervals):
        rows = before.join(seen.where(F.col("abs_interval") == u).select("edge_id", "ll"), "edge_id", "left")
        now = materialize(rows.select("edge_id", F.when(F.col("ll").isNull(), F.col("p")).otherwise(D.belief(F.col("p"), F.coalesce("ll", "p"))).alias("p")), "filtered")
        one = now.select("edge_id", F.lit(u).cast("bigint").alias("abs_interval"), "p")
        out = one if out is None else out.unionByName(one)
        before = step(now, table, p).select("edge_id", "p")
    return out


def cost_distribution(beliefs: DataFrame, model: DataFrame) -> DataFrame:
    """``beliefs`` with dist (array of m, mu, var), expected_cost and cost_variance."""
    rows = beliefs.join(model.select("edge_id", "outputs", "mu", "var"), "edge_id")
    w = D.cost_weights(F.col("p"), F.col("outputs"))
    return rows.select(
        *beliefs.columns, F.arrays_zip(w.alias("m"), F.col("mu").alias("mu"), F.col("var").alias("var")).alias("dist"),
        D.expected_cost(F.col("p"), F.col("outputs"), F.col("mu")).alias("expected_cost"), D.cost_variance(F.col("p"), F.col("outputs"), F.col("mu"), F.col("var")).alias("cost_variance"),
    )


def quantile(dist: str, q: float, rounds: int = 50):
    """Column: the ``q`` quantile of a dist array by bisection of its distribution function."""
    d = F.col(dist)
    m, mu, var = F.transform(d, lambda x: x["m"]), F.transform(d, lambda x: x["mu"]), F.transform(d, lambda x: x["var"])
    low = F.array_min(F.zip_with(mu, var, lambda u, v: u - 10 * F.sqrt(v)))
    high = F.array_max(F.zip_with(mu, var, lambda u, v: u + 10 * F.sqrt(v)))
    def halve(a, _):
        mid = (a["lo"] + a["hi"]) / 2
        below = D.mixture_cdf(mid, m, mu, var) < q
        return F.struct(F.when(below, mid).otherwise(a["lo"]).alias("lo"), F.when(below, a["hi"]).otherwise(mid).alias("hi"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), F.struct(low.alias("lo"), high.alias("hi")), halve, lambda a: (a["lo"] + a["hi"]) / 2)


def update_weights(rows: DataFrame, path: str) -> None:
    """Write edge weights partitioned by target interval; a later write of an interval replaces it."""
    # an interval's weights are one small file, whatever the number of tasks
    rows.repartition("target_interval").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("target_interval").parquet(path)
