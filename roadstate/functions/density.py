"""Column builders: densities, priors, beliefs and expectations over arrays of components and states.

They stay in the JVM. Arrays are aligned by component; ``outputs`` is an array of weight arrays, one per state.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

TINY = 1e-300


def normal_pdf(c: Column, mu: Column, var: Column) -> Column:
    return F.exp(-((c - mu) * (c - mu)) / (2 * var)) / F.sqrt(2 * math.pi * var)


def total(array: Column) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda a, x: a + x)


def mix_density(c: Column, m: Column, mu: Column, var: Column) -> Column:
    """Density at ``c`` of the mixture with weights ``m``."""
    return F.aggregate(F.arrays_zip(m.alias("m"), mu.alias("u"), var.alias("v")), F.lit(0.0), lambda a, x: a + x["m"] * normal_pdf(c, x["u"], x["v"]))


def log_density(c: Column, m: Column, mu: Column, var: Column) -> Column:
    return F.log(F.greatest(mix_density(c, m, mu, var), F.lit(TINY)))


def log_evidence(hist: Column, outputs: Column, mu: Column, var: Column) -> Column:
    """Array over states: log-likelihood of a histogram under each state's output mixture."""
    return F.transform(outputs, lambda m: F.aggregate(hist, F.lit(0.0), lambda a, h: a + h["w"] * log_density(h["c"], m, mu, var)))


def smoothed_prior(default: Column, states: Column, eps: float) -> Column:
    """Array over states: eps each, the rest of the mass on the default state."""
    rest = 1 - eps * (states - 1)
    return F.transform(F.sequence(F.lit(0), states - 1), lambda x: F.when(x == default, rest).otherwise(F.lit(float(eps))).cast("double"))


def belief(prior: Column, log_like: Column) -> Column:
    """Posterior from a prior and log-likelihoods, in the log domain."""
    x = F.zip_with(prior, log_like, lambda p, e: F.log(F.greatest(p, F.lit(TINY))) + e)
    top = F.array_max(x)
    e = F.transform(x, lambda v: F.exp(v - top))
    s = total(e)
    return F.transform(e, lambda v: v / s)


def harden(p: Column) -> Column:
    """All mass on the first of the likeliest states."""
    best = F.array_position(p, F.array_max(p))
    return F.transform(p, lambda v, i: F.when(i + 1 == best, 1.0).otherwise(0.0))


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def expected_cost(p: Column, outputs: Column, mu: Column) -> Column:
    """Mean of the cost distribution of a belief."""
    return dot(p, F.transform(outputs, lambda m: dot(m, mu)))


def cost_weights(p: Column, outputs: Column) -> Column:
    """Weights of the edge's Gaussians in the cost distribution of a belief."""
    zero = F.transform(outputs[0], lambda _: F.lit(0.0))
    return F.aggregate(F.zip_with(p, outputs, lambda q, m: F.transform(m, lambda v: q * v)), zero, lambda a, x: F.zip_with(a, x, lambda u, v: u + v))


def cost_variance(p: Column, outputs: Column, mu: Column, var: Column) -> Column:
    w = cost_weights(p, outputs)
    mean = dot(w, mu)
    return dot(w, F.zip_with(mu, var, lambda u, v: v + u * u)) - mean * mean


def normal_cdf(x: Column) -> Column:
    """Standard normal distribution function by a published rational approximation (error below 7.5e-8).

    Fixed values: the five coefficients and the scale 0.2316419.
    """
    t = 1 / (1 + 0.2316419 * F.abs(x))
    poly = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    upper = F.exp(-x * x / 2) / math.sqrt(2 * math.pi) * poly
    return F.when(x >= 0, 1 - upper).otherwise(upper)


def mixture_cdf(c: Column, m: Column, mu: Column, var: Column) -> Column:
    return F.aggregate(F.arrays_zip(m.alias("m"), mu.alias("u"), var.alias("v")), F.lit(0.0), lambda a, x: a + x["m"] * normal_cdf((c - x["u"]) / F.sqrt(x["v"])))
