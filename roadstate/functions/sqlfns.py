"""SQL names of the column builders, as SQL functions of the session, and a table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

#: Bodies of the SQL functions; they inline into the plan, so nothing leaves the JVM.
FUNCTIONS = {
    "mix_density(c DOUBLE, m ARRAY<DOUBLE>, mu ARRAY<DOUBLE>, var ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(sequence(0, size(m) - 1), 0.0D, (a, i) -> a + m[i] * exp(-(c - mu[i]) * (c - mu[i]) / (2 * var[i])) / sqrt(2 * pi() * var[i]))",
    "smoothed_prior(state INT, states INT, eps DOUBLE) RETURNS ARRAY<DOUBLE>": "transform(sequence(0, states - 1), x -> if(x = state, 1 - eps * (states - 1), eps))",
    "belief(prior ARRAY<DOUBLE>, loglik ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE>": "transform(zip_with(prior, loglik, (p, l) -> p * exp(l - array_max(loglik))), x -> x / aggregate(zip_with(prior, loglik, (p, l) -> p * exp(l - array_max(loglik))), 0.0D, (a, y) -> a + y))",
}


class ExpandConfigs:
    """Rows (config, weight) of the product of the beliefs in the argument."""

    def eval(self, beliefs):
        rows = [("", 1.0)]
        for b in beliefs:
            rows = [(c + str(x), w * p) for c, w in rows for x, p in enumerate(b)]
        yield from rows


def register(spark: SparkSession) -> None:
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("expand_configs", udtf(ExpandConfigs, returnType="config string, weight double"))

