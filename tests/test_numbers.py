import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from projbin.functions import numbers as N
from projbin.functions.matrix import SCALE, random_directions
from projbin.operators.curve import optimal_subset, tricube


@pytest.mark.parametrize(("n", "r"), [(20, 5), (36, 6), (64, 7), (80, 7), (320, 9), (747, 10), (1280, 11)])
def test_target_dims(n, r):
    assert N.target_dims(n) == r


def test_hit_probability_is_that_of_counting():
    from itertools import combinations

    n, r0 = 8, 3
    for r in range(1, 7):
        picks = list(combinations(range(n), r))
        useful = [sum(x < r0 for x in p) for p in picks]
        assert math.isclose(N.projection_hit_prob(n, r0, r, "any"), sum(u > 0 for u in useful) / len(picks))
        assert math.isclose(N.projection_hit_prob(n, r0, r), sum(u == min(r, r0) for u in useful) / len(picks))
        assert math.isclose(sum(N.useful_dims_pmf(z, n, r0, r) for z in range(r + 1)), 1)


def test_windows_depths_and_costs():
    assert [N.window_of(b) for b in (32, 64, 128, 256, 512)] == [5, 9, 11, 17, 23]
    assert [N.choose_depth(m) for m in (500, 2_000, 60_000, 1_280_000)] == [3, 5, 8, 9]
    assert N.comm_cost(16, 11, 32) == {"cells": 11_264, "bytes": 90_112, "bytes_per_site": 5_632}
    mean, half = N.mean_ci([1.0, 2.0, 3.0])
    assert mean == 2.0 and math.isclose(half, 4.303 / math.sqrt(3))
    assert math.isclose(N.scaling_slope([1, 10, 100], [2, 20, 200]), 1.0)


@pytest.mark.parametrize("kind", ["gaussian", "sphere-uniform", "sign", "sparse-sign", "orthonormal"])
def test_directions_have_unit_length(kind):
    d = random_directions(40, 6, 3, kind=kind)
    assert np.allclose(np.linalg.norm(d.coef / SCALE, axis=-1), 1, atol=1e-4)
    assert (d.coef == random_directions(40, 6, 3, kind=kind).coef).all()


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 30), min_size=6, max_size=12), st.data())
def test_optimal_subset_is_the_best_of_all(counts, data):
    from itertools import combinations

    cuts = data.draw(st.lists(st.integers(1, len(counts) - 1), unique=True, max_size=4))

    def loss(chosen):
        edges, total = [0, *sorted(chosen), len(counts)], 0.0
        for a, b in zip(edges, edges[1:]):
            m, s, q = sum(counts[a:b]), sum(n * k for k, n in enumerate(counts[a:b], a)), sum(n * k * k for k, n in enumerate(counts[a:b], a))
            total += q - s * s / m if m else 0
        return total

    fee = 0.02 * loss([])
    best = min(loss(c) + fee * k for k in range(len(cuts) + 1) for c in combinations(cuts, k))
    got = optimal_subset(counts, cuts)
    assert math.isclose(loss(got) + fee * len(got), best, rel_tol=1e-9, abs_tol=1e-6)


def test_tricube_is_symmetric():
    assert tricube(3) == tricube(3)[::-1] and tricube(3)[3] == 1000
