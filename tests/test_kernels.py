"""Invariants and brute force of the per-edge kernels."""

import itertools

import numpy as np
import pytest

from roadstate.config import HOURLY, ModelParams
from roadstate.operators import kernels as K

P = HOURLY.but(k_mix_max=5, folds=5)
RNG = np.random.default_rng(0)


def histogram(x):
    c, w = np.unique(np.round(x, 1), return_counts=True)
    return c, w


def test_em_likelihood_rises_and_finds_two():
    c, w = histogram(np.concatenate((RNG.normal(20, 4, 600), RNG.normal(80, 10, 400))))
    m, mu, var, curve = K.em(c, w.astype(float), 2, P)
    assert all(b >= a - 1e-7 * abs(a) for a, b in zip(curve, curve[1:]))
    assert mu == pytest.approx([20, 80], abs=1.5) and m.sum() == pytest.approx(1) and m[0] == pytest.approx(0.6, abs=0.03)


def test_choose_mixture_recovers_two():
    c, w = histogram(np.concatenate((RNG.normal(20, 4, 600), RNG.normal(80, 10, 400))))
    m, mu, var, curve = K.choose_mixture(c, w, P)
    assert len(m) in (2, 3, 4) and curve[1] > curve[0]


def test_folds_deal_all_records_evenly():
    w = np.array([3, 1, 7, 2, 10])
    f = K.fold_weights(w, 4)
    assert (f.sum(0) == w).all() and f.sum(1).max() - f.sum(1).min() <= 1
    dealt = np.zeros((4, 5), int)
    for i, c in enumerate(np.repeat(np.arange(5), w)):
        dealt[i % 4, c] += 1
    assert (dealt == f).all()
    g = K.fold_weights(w, 4, "shuffled")
    assert (g.sum(0) == w).all() and g.sum(1).max() - g.sum(1).min() <= 1


def test_reweight_is_a_distribution_and_moves_the_right_way():
    m, mu, var = np.array([0.5, 0.5]), np.array([20.0, 80.0]), np.array([25.0, 100.0])
    w = K.reweight(np.array([18.0, 20.0, 22.0, 81.0]), np.array([3.0, 4.0, 3.0, 1.0]), m, mu, var, P)
    assert w.sum() == pytest.approx(1) and w[0] > 0.85


@pytest.mark.parametrize("method,tol", [("simpson", 1e-6), ("montecarlo", 0.05)])
def test_divergence_agrees_with_dense_integration(method, tol):
    a, b, mu, var = np.array([0.7, 0.3]), np.array([0.4, 0.6]), np.array([20.0, 80.0]), np.array([225.0, 1600.0])
    x = np.linspace(-400, 500, 200_001)
    la, lb = K.log_mixture(x, a, mu, var), K.log_mixture(x, b, mu, var)
    want = (np.exp(la) * (la - lb)).sum() * (x[1] - x[0])
    p = P.but(divergence=method)
    assert K.divergence(a, b, mu, var, p) == pytest.approx(want, abs=tol)
    assert K.divergence(a, a, mu, var, p) == 0


def test_variational_divergence_is_zero_for_equal_and_positive_else():
    p = P.but(divergence="variational")
    mu, var = np.array([20.0, 80.0]), np.array([225.0, 1600.0])
    assert K.divergence(np.array([0.5, 0.5]), np.array([0.5, 0.5]), mu, var, p) == 0
    assert K.divergence(np.array([0.9, 0.1]), np.array([0.1, 0.9]), mu, var, p) > 0.1


def test_kmeans_objective_falls_with_k():
    x = RNG.random((60, 3))
    objective = [K.kmeans(x, k)[2] for k in range(1, 10)]
    assert all(b <= a + 1e-12 for a, b in zip(objective, objective[1:])) or objective[-1] < objective[0] / 2


def test_elbow_cases():
    assert K.elbow([100, 40, 20, 18, 17, 16.5, 16.2], 0.05, 3) == 3
    assert K.elbow([0.0, 0.0], 0.05, 3) == 1
    assert K.elbow([50, 49, 48.5, 48.4, 48.3], 0.05, 3) == 1
    assert K.elbow([80, 60, 40, 20], 0.05, 3) == 4


def test_formulate_shapes_and_order():
    slots = {s: histogram(RNG.normal(20, 4, 40) if s % 2 else RNG.normal(80, 8, 40)) for s in range(24)}
    e = K.formulate(slots, P)
    assert e.outputs.sum(1) == pytest.approx(np.ones(len(e.outputs)))
    means = e.outputs @ e.mu
    assert (np.diff(means) >= 0).all() and set(e.slot_state) == set(range(len(e.outputs)))
    assert len(e.outputs) >= 2 and 0 <= e.kl.min() and e.kl.max() == pytest.approx(1)


def beliefs(n, sizes):
    return [(lambda b: b / b.sum(1, keepdims=True))(RNG.random((n, s)) + 0.05) for s in sizes]


def test_exact_table_and_step_match_brute_force():
    nb = beliefs(50, (2, 3, 2))
    after = beliefs(50, (3,))[0]
    names, mass, law = K.exact_table(nb, after)
    for i, q in enumerate(itertools.product(range(2), range(3), range(2))):
        w = np.prod([b[:, x] for b, x in zip(nb, q)], axis=0)
        assert names[i] == i and mass[i] == pytest.approx(w.sum())
        assert law[i] == pytest.approx((w[:, None] * after).sum(0) / w.sum())
    assert law.sum(1) == pytest.approx(np.ones(len(law))) and mass.sum() == pytest.approx(50)
    now = beliefs(4, (2, 3, 2))
    got, lost = K.exact_step(now, names, law, np.full((4, 3), 1 / 3))
    want = sum(np.prod([b[:, x] for b, x in zip(now, q)], axis=0)[:, None] * law[i] for i, q in enumerate(itertools.product(range(2), range(3), range(2))))
    assert got == pytest.approx(want) and lost == pytest.approx(np.zeros(4))


def test_pruning_tends_to_exact():
    nb, after = beliefs(80, (2, 2)), beliefs(80, (2,))[0]
    whole = K.exact_table(nb, after)
    for keep in (1e-3, 1e-9):
        names, mass, law = K.exact_table(nb, after, keep)
        assert mass.sum() <= 80 + 1e-9
    assert law == pytest.approx(whole[2])


def test_additive_with_one_neighbor_is_exact():
    nb, after = beliefs(60, (3,)), beliefs(60, (2,))[0]
    table = K.pair_table(nb[0], after)
    assert table == pytest.approx(K.exact_table(nb, after)[2])
    theta = K.theta_weights(nb, [table], after, 5)
    now = beliefs(3, (3,))
    assert K.additive_step(now, [table], theta) == pytest.approx(now[0] @ table)


def test_single_state_neighbor_changes_nothing():
    nb, after = beliefs(40, (2, 2)), beliefs(40, (2,))[0]
    a = K.exact_table(nb, after)
    b = K.exact_table([nb[0], np.ones((40, 1)), nb[1]], after)
    assert a[2] == pytest.approx(b[2])


def test_product_step_is_a_distribution():
    nb, after = beliefs(60, (2, 3, 2)), beliefs(60, (2,))[0]
    tables = [K.pair_table(b, after) for b in nb]
    assert K.product_step(nb, tables, 0, after.mean(0)).sum(1) == pytest.approx(np.ones(60))


def test_prior_and_posterior():
    p = K.prior(np.array([0, 1, 1]), 3, 0.02)
    assert p.sum(1) == pytest.approx(np.ones(3)) and p[0, 0] == pytest.approx(0.96)
    assert K.posterior(p, np.zeros(3)) == pytest.approx(p)
    assert ModelParams().slots == 56
