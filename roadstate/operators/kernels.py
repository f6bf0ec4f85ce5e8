"""Numpy kernels of one edge: mixtures, slot points, states, beliefs, transitions, steps.

An edge's data are small after histogramming (at most 96 slots, some hundred distinct costs), so they are worked
on whole in an Arrow group; the DataFrame forms of the same steps are in the sibling modules.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

from roadstate.config import ModelParams

LOG_2PI = float(np.log(2 * np.pi))
TINY = 1e-300


# ---- mixtures ---------------------------------------------------------------------------------------------

def log_normal(c: np.ndarray, mu: np.ndarray, var: np.ndarray) -> np.ndarray:
    """(costs, components) log densities."""
    return -0.5 * (LOG_2PI + np.log(var) + (c[:, None] - mu) ** 2 / var)


def log_mixture(c: np.ndarray, m: np.ndarray, mu: np.ndarray, var: np.ndarray) -> np.ndarray:
    x = log_normal(c, mu, var) + np.log(np.maximum(m, TINY))
    top = x.max(1)
    return top + np.log(np.exp(x - top[:, None]).sum(1))


def em(c: np.ndarray, w: np.ndarray, k: int, p: ModelParams, start: str = "quantile") -> tuple[np.ndarray, np.ndarray, np.ndarray, list[float]]:
    """Gaussian mixture of a histogram sorted by cost: (m, mu, var, log-likelihoods by round), by mean ascending.

    Starts from the means of ``k`` equal parts of the mass ('quantile') or from weighted K-means ('kmeans').
    """
    total = w.sum()
    mean = (w * c).sum() / total
    pooled = (w * (c - mean) ** 2).sum() / total
    floor = max(p.var_floor * pooled, 1e-12)
    if start == "kmeans":
        at = kmeans(c[:, None], k, weights=w)[0]
    else:
        at = np.minimum(((np.cumsum(w) - 0.5 * w) / total * k).astype(int), k - 1)
    # A part of the mass that a heavy cost swallowed starts at the cost at its quantile.
    spots = c[np.minimum(np.searchsorted(np.cumsum(w), (np.arange(k) + 0.5) / k * total), len(c) - 1)]
    n = np.bincount(at, w, k)
    mu = np.where(n > 0, np.bincount(at, w * c, k) / np.maximum(n, TINY), spots)
    m, var = np.full(k, 1 / k), np.full(k, max(pooled / max(k, 1) ** 2, floor))
    curve: list[float] = []
    for _ in range(p.em_iters):
        x = log_normal(c, mu, var) + np.log(np.maximum(m, TINY))
        top = x.max(1)
        e = np.exp(x - top[:, None])
        s = e.sum(1)
        curve.append(float((w * (top + np.log(s))).sum()))
        if len(curve) > 1 and abs(curve[-1] - curve[-2]) <= p.em_tol * max(1.0, abs(curve[-2])):
            break
        r = e / s[:, None] * w[:, None]
        n = np.maximum(r.sum(0), 1e-12)
        m, mu = n / total, (r * c[:, None]).sum(0) / n
        var = np.maximum((r * (c[:, None] - mu) ** 2).sum(0) / n, floor)
    order = np.argsort(mu, kind="stable")
    return m[order], mu[order], var[order], curve


def fold_weights(w: np.ndarray, folds: int, rule: str = "sorted") -> np.ndarray:
    """(folds, costs): how many records of each cost fall in each fold; sizes differ by one at most.

    ``sorted`` deals the sorted records in turn; ``shuffled`` draws each fold without replacement from a fixed seed, so that
    held-out records are not spread as evenly as the training ones.
    """
    if rule == "shuffled":
        rng, rest, out = np.random.default_rng(17), w.copy(), []
        for f in range(folds, 0, -1):
            out.append(rng.multivariate_hypergeometric(rest, -(-int(rest.sum()) // f), method="marginals"))
            rest = rest - out[-1]
        return np.stack(out)
    ends = np.cumsum(w)
    starts = ends - w
    upto = lambda x, f: (x - f + folds - 1) // folds  # noqa: E731  numbers below x that are f mod folds
    return np.stack([np.maximum(upto(ends, f), 0) - np.maximum(upto(starts, f), 0) for f in range(folds)])


def cv_score(c: np.ndarray, w: np.ndarray, k: int, p: ModelParams) -> tuple[float, np.ndarray]:
    """Held-out log-likelihood of ``k`` components over the folds, and by fold."""
    parts = []
    for held in fold_weights(w, p.folds, p.fold_rule):
        if not held.sum():
            continue
        rest = w - held
        keep = rest > 0
        if rest.sum() < 2:
            parts.append(-np.inf)
            continue
        m, mu, var, _ = em(c[keep], rest[keep].astype(float), k, p)
        parts.append(float((held * log_mixture(c, m, mu, var)).sum()))
    return float(np.sum(parts)), np.array(parts)


def choose_mixture(c: np.ndarray, w: np.ndarray, p: ModelParams) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[float]]:
    """The mixture of the first component count that one more component does not improve, and the score curve."""
    curve = [cv_score(c, w, 1, p)[0]]
    k = 1
    while k < min(p.k_mix_max, len(c)):
        curve.append(cv_score(c, w, k + 1, p)[0])
        if not curve[-1] > curve[-2]:
            break
        k += 1
    if p.final_fit == "last_fold":
        w = w - fold_weights(w, p.folds, p.fold_rule)[-1]
        keep = w > 0
        c, w = c[keep], w[keep]
    m, mu, var, _ = em(c, w.astype(float), k, p)
    return m, mu, var, curve


# ---- slot points ------------------------------------------------------------------------------------------

def is_dense(n: int, p: ModelParams) -> bool:
    return n > p.min_costs if p.min_costs_rule == "gt" else n >= p.min_costs


def reweight(c: np.ndarray, w: np.ndarray, m: np.ndarray, mu: np.ndarray, var: np.ndarray, p: ModelParams, rounds: int | None = None) -> np.ndarray:
    """Weights of the frozen Gaussians that fit the slot's costs."""
    x = log_normal(c, mu, var)
    density = np.exp(x - x.max(1, keepdims=True))
    new, n = m.copy(), w.sum()
    for _ in range(rounds or p.em_iters):
        r = new * density
        old, new = new, (w[:, None] * r / np.maximum(r.sum(1, keepdims=True), TINY)).sum(0) / n
        if rounds is None and np.abs(new - old).max() < p.em_tol:
            break
    return new


def divergence(before: np.ndarray, now: np.ndarray, mu: np.ndarray, var: np.ndarray, p: ModelParams) -> float:
    """Divergence of the mixture of ``before`` from that of ``now``, on the same Gaussians."""
    if np.array_equal(before, now):
        return 0.0
    if p.divergence == "variational":
        a = log_kl_gauss(mu, var)
        up = (before * np.exp(-a)).sum(1)
        low = (now * np.exp(-a)).sum(1)
        return float(max(0.0, (before * np.log(np.maximum(up, TINY) / np.maximum(low, TINY))).sum()))
    if p.divergence == "montecarlo":
        rng = np.random.default_rng(11)
        pick = rng.choice(len(mu), 20_000, p=before / before.sum())
        x = rng.normal(mu[pick], np.sqrt(var[pick]))
        return float(max(0.0, (log_mixture(x, before, mu, var) - log_mixture(x, now, mu, var)).mean()))
    sd = np.sqrt(var)
    x = np.linspace((mu - p.kl_sigma * sd).min(), (mu + p.kl_sigma * sd).max(), p.kl_nodes)
    a, b = log_mixture(x, before, mu, var), log_mixture(x, now, mu, var)
    y = np.exp(a) * (a - b)
    h = x[1] - x[0]
    return float(max(0.0, h / 3 * (y[0] + y[-1] + 4 * y[1:-1:2].sum() + 2 * y[2:-1:2].sum())))


def log_kl_gauss(mu: np.ndarray, var: np.ndarray) -> np.ndarray:
    """Divergences between the Gaussians, pairwise."""
    return 0.5 * (np.log(var[None, :] / var[:, None]) + (var[:, None] + (mu[:, None] - mu[None, :]) ** 2) / var[None, :] - 1)


def slot_points(slots: dict[int, tuple[np.ndarray, np.ndarray]], m: np.ndarray, mu: np.ndarray, var: np.ndarray, p: ModelParams) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(weights (M, K), divergences scaled to the unit range (M,), which slots were re-fitted)."""
    w, fitted = np.tile(m, (p.slots, 1)), np.zeros(p.slots, bool)
    for s, (c, n) in slots.items():
        if is_dense(int(n.sum()), p):
            w[s], fitted[s] = reweight(c, n.astype(float), m, mu, var, p), True
    kl = np.zeros(p.slots)
    for s in range(p.slots):
        if s or p.first_divergence == "wrap":
            kl[s] = divergence(w[s - 1], w[s], mu, var, p)
    return w, kl / kl.max() if kl.max() > 0 else kl, fitted


# ---- states -----------------------------------------------------------------------------------------------

def kmeans(x: np.ndarray, k: int, scale: np.ndarray | None = None, weights: np.ndarray | None = None, rounds: int = 100) -> tuple[np.ndarray, np.ndarray, float]:
    """(labels, centres, objective) under squared distances with ``scale`` per coordinate; farthest-first start."""
    s = np.ones(x.shape[1]) if scale is None else scale
    v = np.ones(len(x)) if weights is None else weights
    y = x * np.sqrt(s)
    first = ((y - (v[:, None] * y).sum(0) / v.sum()) ** 2).sum(1).argmin()
    chosen = [int(first)]
    gap = ((y - y[first]) ** 2).sum(1)
    while len(chosen) < k:
        chosen.append(int(gap.argmax()))
        gap = np.minimum(gap, ((y - y[chosen[-1]]) ** 2).sum(1))
    centre = y[chosen].copy()
    label = None
    for _ in range(rounds):
        d = ((y[:, None, :] - centre) ** 2).sum(2)
        new = d.argmin(1)
        if label is not None and np.array_equal(new, label):
            break
        label = new
        for j in range(k):
            own = label == j
            if own.any():
                centre[j] = (v[own, None] * y[own]).sum(0) / v[own].sum()
    d = ((y - centre[label]) ** 2).sum(1)
    plain = np.stack([(v[label == j, None] * x[label == j]).sum(0) / v[label == j].sum() if (label == j).any() else np.full(x.shape[1], np.nan) for j in range(k)])
    return label, plain, float((v * d).sum())


def elbow(curve: list[float], drop: float, run: int) -> int:
    """The k after which ``run`` successive drops of the objective are below ``drop`` of its value at k=1."""
    if not curve or curve[0] <= 1e-12:
        return 1
    small = [(a - b) / curve[0] < drop for a, b in zip(curve, curve[1:])]
    for k in range(len(small) - run + 1):
        if all(small[k : k + run]):
            return k + 1
    return len(curve)


def form_states(w: np.ndarray, kl: np.ndarray, m: np.ndarray, mu: np.ndarray, p: ModelParams) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[float]]:
    """(state of each slot, centre weights, centre divergences, objective curve); states by mean cost ascending."""
    x = np.column_stack((w, kl))
    scale = np.append(p.lam * m, 1 - p.lam)
    most = min(p.s_max + p.elbow_run, len(np.unique(x, axis=0)))
    curve = []
    for k in range(1, most + 1):
        curve.append(kmeans(x, k, scale)[2])
        if curve[0] <= 1e-12 or len(curve) > p.elbow_run and elbow(curve, p.elbow_drop, p.elbow_run) < len(curve):
            break
    k = min(elbow(curve, p.elbow_drop, p.elbow_run), p.s_max)
    label, centre, _ = kmeans(x, k, scale)
    used = np.unique(label)
    order = used[np.argsort(centre[used, :-1] @ mu, kind="stable")]
    rank = {int(j): i for i, j in enumerate(order)}
    return np.array([rank[int(j)] for j in label]), centre[order, :-1], centre[order, -1], curve


@dataclass
class EdgeModel:
    """What state formulation learns of an edge."""

    m: np.ndarray
    mu: np.ndarray
    var: np.ndarray
    cv: list[float]
    points: np.ndarray
    kl: np.ndarray
    fitted: np.ndarray
    slot_state: np.ndarray
    outputs: np.ndarray  # (S, K) weights
    centre_kl: np.ndarray
    objective: list[float]


def formulate_many(slots: dict[int, tuple[np.ndarray, np.ndarray]], ps: list[ModelParams]) -> list[EdgeModel]:
    """The two-step method for settings that differ in the weight of the distances or in the number of states only.

    Cost mixture and slot points are found once, under the first setting; states under each.
    """
    c, at = np.unique(np.concatenate([s[0] for s in slots.values()]), return_inverse=True)
    w = np.bincount(at, np.concatenate([s[1] for s in slots.values()])).astype(np.int64)
    m, mu, var, cv = choose_mixture(c, w, ps[0])
    points, kl, fitted = slot_points(slots, m, mu, var, ps[0])
    return [EdgeModel(m, mu, var, cv, points, kl, fitted, state, outputs, centre_kl, objective) for state, outputs, centre_kl, objective in (form_states(points, kl, m, mu, p) for p in ps)]


def formulate(slots: dict[int, tuple[np.ndarray, np.ndarray]], p: ModelParams) -> EdgeModel:
    """The two-step method: cost mixture, slot points, states."""
    return formulate_many(slots, [p])[0]


# ---- beliefs ----------------------------------------------------------------------------------------------

def prior(slot_state: np.ndarray, states: int, eps: float) -> np.ndarray:
    """(M, S) smoothed priors."""
    out = np.full((len(slot_state), states), eps if states > 1 else 1.0)
    out[np.arange(len(slot_state)), slot_state] = 1 - eps * (states - 1)
    return out


def posterior(before: np.ndarray, log_evidence: np.ndarray) -> np.ndarray:
    x = np.log(np.maximum(before, TINY)) + log_evidence
    e = np.exp(x - x.max(-1, keepdims=True))
    return e / e.sum(-1, keepdims=True)


# ---- transitions ------------------------------------------------------------------------------------------

#: Numbers that one block of an exact table may hold at once.
WORKING_SET = 1 << 22


def config_count(sizes: list[int]) -> int:
    """Configurations of neighbors with so many states each; refused where their numbers would not fit a word."""
    if sum(np.log2(sizes)) >= 62:
        raise ValueError("more configurations than numbers: use the additive or product form, or thin the neighborhood")
    return int(np.prod(sizes, dtype=np.int64))


def joint_rows(nbrs: list[np.ndarray], keep: float = 0.0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Products of neighbor beliefs over configurations: (rows, configuration numbers, weights), those above ``keep``.

    Configurations count the neighbors' states in order, the last neighbor fastest.
    """
    n = len(nbrs[0])
    rows, config, weight = np.arange(n), np.zeros(n, np.int64), np.ones(n)
    for b in nbrs:
        s = b.shape[1]
        rows, config = np.repeat(rows, s), (config[:, None] * s + np.arange(s)).ravel()
        weight = (weight[:, None] * b[rows.reshape(-1, s)[:, 0]]).ravel()
        if keep > 0:
            ok = weight >= keep
            rows, config, weight = rows[ok], config[ok], weight[ok]
    return rows, config, weight


def row_blocks(nbrs: list[np.ndarray], keep: float) -> Iterator[slice]:
    """Slices of rows whose configurations stay within the working set; pruned rows have at most 1 / keep each at any neighbor."""
    each = config_count([b.shape[1] for b in nbrs])
    if keep > 0:
        each = min(each, int(max(b.shape[1] for b in nbrs) / keep) + 1)
    step = max(1, WORKING_SET // each)
    for i in range(0, len(nbrs[0]), step):
        yield slice(i, i + step)


def exact_table(nbrs: list[np.ndarray], after: np.ndarray, keep: float = 0.0, v: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(configurations, masses, next-state laws) from beliefs of the neighbors before and the edge after, by pair with weight ``v``.

    Pairs are taken in blocks, so the work held at once does not grow with the number of pairs.
    """
    v = np.ones(len(after)) if v is None else v
    names, mass, law = np.zeros(0, np.int64), np.zeros(0), np.zeros((0, after.shape[1]))
    for part in row_blocks(nbrs, keep):
        rows, config, weight = joint_rows([b[part] for b in nbrs], keep)
        weight = weight * v[part][rows]
        both = np.concatenate((names, config))
        names, at = np.unique(both, return_inverse=True)
        joint = [np.bincount(at, np.concatenate((law[:, s], weight * after[part, s][rows])), len(names)) for s in range(after.shape[1])]
        mass, law = np.bincount(at, np.concatenate((mass, weight)), len(names)), np.stack(joint, 1)
    ok = mass > 0
    return names[ok], mass[ok], law[ok] / mass[ok, None]


def exact_step(nbrs: list[np.ndarray], names: np.ndarray, law: np.ndarray, backoff: np.ndarray, keep: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
    """(next beliefs, mass that met no known configuration), one row per row of the neighbors' beliefs."""
    out = np.zeros((len(nbrs[0]), law.shape[1] if len(names) else backoff.shape[1]))
    for part in row_blocks(nbrs, keep) if len(names) else ():
        rows, config, weight = joint_rows([b[part] for b in nbrs], keep)
        at = np.minimum(np.searchsorted(names, config), len(names) - 1)
        known = names[at] == config
        for s in range(out.shape[1]):
            out[part, s] = np.bincount(rows[known], weight[known] * law[at[known], s], len(out[part]))
    held = out.sum(1, keepdims=True)
    return np.where(held > 1e-12, out / np.maximum(held, 1e-12), backoff), 1 - held[:, 0]


def pair_table(before: np.ndarray, after: np.ndarray, v: np.ndarray | None = None) -> np.ndarray:
    """(neighbor's state, edge's next state): law of the next state given one neighbor's state, from pairs of weight ``v``."""
    v = np.ones(len(after)) if v is None else v
    joint = before.T @ (after * v[:, None])
    mass = joint.sum(1, keepdims=True)
    return np.where(mass > 1e-12, joint / np.maximum(mass, 1e-12), np.average(after, 0, v))


def theta_weights(nbrs: list[np.ndarray], tables: list[np.ndarray], after: np.ndarray, rounds: int, v: np.ndarray | None = None) -> np.ndarray:
    """Weights of the neighbors in the additive law, by expectation maximisation on the simplex."""
    v = np.ones(len(after)) if v is None else v
    laws = np.stack([b @ t for b, t in zip(nbrs, tables)])  # (k, rows, S)
    theta = np.full(len(nbrs), 1 / len(nbrs))
    for _ in range(rounds):
        r = theta[:, None, None] * laws
        r = r / np.maximum(r.sum(0, keepdims=True), TINY)
        theta = (r * after).sum(2) @ v
        theta = theta / theta.sum()
    return theta


def additive_step(nbrs: list[np.ndarray], tables: list[np.ndarray], theta: np.ndarray) -> np.ndarray:
    return sum(t * (b @ h) for t, b, h in zip(theta, nbrs, tables))


def product_step(nbrs: list[np.ndarray], tables: list[np.ndarray], own: int, base: np.ndarray) -> np.ndarray:
    """Own law times, for each other neighbor, the ratio of its law to the edge's overall law."""
    x = np.log(np.maximum(nbrs[own] @ tables[own], TINY))
    for j, (b, t) in enumerate(zip(nbrs, tables)):
        if j != own:
            x = x + np.log(np.maximum(b @ t, TINY)) - np.log(np.maximum(base, TINY))
    e = np.exp(x - x.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def mutual_information(before: np.ndarray, after: np.ndarray, v: np.ndarray | None = None) -> float:
    """Rounded, so that ranks do not hang on the order of summation."""
    v = np.ones(len(after)) if v is None else v
    joint = before.T @ (after * v[:, None]) / v.sum()
    a, b = joint.sum(1, keepdims=True), joint.sum(0, keepdims=True)
    return round(float((joint * np.log(np.maximum(joint, TINY) / np.maximum(a * b, TINY))).sum()), 9)
