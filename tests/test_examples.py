"""Worked examples with literal expectations."""

import numpy as np
import pytest

from roadstate.config import ModelParams
from roadstate.operators import kernels as K
from roadstate.operators import network as N
from roadstate.operators import timeline as L


@pytest.fixture(scope="module")
def six(spark):
    rows = [(1, 1, 2), (2, 2, 3), (3, 3, 4), (4, 3, 2), (5, 2, 5), (6, 4, 3)]
    return spark.createDataFrame(rows, "edge_id int, src int, dst int")


def sets(df):
    return {r["edge_id"]: set(r["nbrs"]) for r in N.arrays(df).collect()}


def test_first_order(six):
    assert sets(N.first_order(six)) == {1: {1, 2, 5}, 2: {1, 2, 3}, 3: {2, 3}, 4: {4, 5, 6}, 5: {1, 4, 5}, 6: {4, 6}}


def test_second_order(six):
    assert sets(N.nth_order(six, 2)) == {1: {1, 2, 3, 4, 5}, 2: {1, 2, 3, 5}, 3: {1, 2, 3}, 4: {1, 4, 5, 6}, 5: {1, 2, 4, 5, 6}, 6: {4, 5, 6}}


def test_order_zero_is_self_and_cut_is_same(six):
    assert sets(N.nth_order(six, 0)) == {i: {i} for i in range(1, 7)}
    assert sets(N.nth_order(six, 3, cut=True)) == sets(N.nth_order(six, 3))


def test_dependents_mirror_neighbors(six):
    nb = sets(N.first_order(six))
    back = {r["edge_id"]: set(r["readers"]) for r in N.dependents(N.first_order(six)).collect()}
    assert back == {e: {o for o, s in nb.items() if e in s} for e in nb}


def test_interval_counts():
    assert L.interval_counts(30, ModelParams(alpha=15, period=(0, 1440))) == (2880, 96)
    assert ModelParams(alpha=15).slots == 56


def test_transition_example():
    e1, e2, e5 = np.array([0.8, 0.9]), np.array([0.01, 0.5]), np.array([0.1, 0.01])
    two = lambda p: np.column_stack((p, 1 - p))
    after = two(np.array([0.9, 0.7]))
    names, mass, law = K.exact_table([two(e1), two(e2), two(e5)], after)
    assert mass[0] == pytest.approx(0.0053)
    assert law[0, 0] == pytest.approx(0.730189, abs=1e-6)


def test_initial_example():
    assert np.mean([0.8, 0.99, 0.9]) == pytest.approx(0.897, abs=5e-4)


def test_parameters_are_checked():
    with pytest.raises(ValueError):
        ModelParams(lam=1.5)
    with pytest.raises(ValueError):
        ModelParams(s_max=60)
    with pytest.raises(ValueError):
        ModelParams(alpha=33)
