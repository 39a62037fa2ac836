"""The numpy kernels: the programme, reserved budget, robust iteration, pruning, geometry."""

from __future__ import annotations

import itertools

import numpy as np
import pytest

from veilgrid.functions import hexgrid
from veilgrid.operators import audit, constraints, cost, lp, robust


def case(k=7, seed=1, eps=15.0, approx="graph"):
    rng = np.random.default_rng(seed)
    place = hexgrid.axial_np(np.arange(k))
    p = rng.exponential(1, k)
    c = cost.cost_np(place, p / p.sum(), place, np.full(k, 1 / k))
    i, j, w = constraints.pairs_np(place, approx)
    return place, p / p.sum(), c, i, j, eps * w


def test_known_cells_and_distances():
    place = hexgrid.axial_np(np.array([7, 48, 49, 342]))
    assert place.tolist() == [[2, 1], [4, -3], [7, 0], [11, -10]]
    everything = hexgrid.axial_np(np.arange(343))
    assert len({tuple(x) for x in everything.tolist()}) == 343
    assert hexgrid.euclid_np(place[:1] * 0, np.array([[1, 0], [1, 1]]))[0] == pytest.approx([0.3, 0.3 * 3**0.5])


@pytest.mark.parametrize(("k", "full", "graph"), [(7, 294, 252), (14, 2548, 1232), (49, 115248, 21756)])
def test_known_row_counts(k, full, graph):
    place = hexgrid.axial_np(np.arange(k))
    assert len(constraints.pairs_np(place, "none")[0]) * k == full
    assert len(constraints.pairs_np(place, "graph")[0]) * k == graph


def test_two_cells_have_a_closed_form():
    for x in (0.5, 4.5, 12.0):
        place = hexgrid.axial_np(np.arange(2))
        z, info = lp.solve_matrix(cost.cost_np(place, np.array([0.5, 0.5]), place, np.array([0.5, 0.5])), np.array([0, 1]), np.array([1, 0]), np.array([x, x]), tol=1e-6)
        assert info["status"] == "optimal" and z[0, 0] == pytest.approx(np.exp(x) / (1 + np.exp(x)), abs=1e-5)


def test_small_budget_gives_equal_rows_and_a_large_one_the_identity():
    place, p, c, i, j, x = case()
    z, _ = lp.solve_matrix(c, i, j, x * 1e-6)
    assert np.abs(z - z[0]).max() < 1e-2
    z, _ = lp.solve_matrix(c, i, j, x * 10)
    assert np.diag(z).min() > 0.999


def test_programmes_are_feasible_and_ordered():
    place, p, c, i, j, x = case(49)
    d = 15.0 * hexgrid.euclid_np(place, place)
    graph, a = lp.solve_matrix(c, i, j, x)
    fi, fj, fw = constraints.pairs_np(place, "none")
    full, b = lp.solve_matrix(c, fi, fj, 15.0 * fw)
    lazy, _ = lp.lazy_matrix(c, d / 15.0, *constraints.pairs_np(place, "lazy")[:2], 15.0)
    assert a["status"] == b["status"] == "optimal"
    for z in (graph, full, lazy):
        assert np.abs(z.sum(1) - 1).max() < 1e-9 and audit.violated_np(z, d) == 0
    assert (full * c).sum() < (graph * c).sum()
    assert (lazy * c).sum() == pytest.approx((full * c).sum(), rel=1e-3)


def test_against_random_feasible_matrices():
    """No mixture that keeps the constraints does better."""
    place, p, c, i, j, x = case(7)
    z, _ = lp.solve_matrix(c, i, j, x, tol=1e-6)
    rng = np.random.default_rng(0)
    for _ in range(200):
        other = lp.repair(np.abs(z + rng.normal(scale=0.05, size=z.shape)), i, j, x)
        assert (other * c).sum() >= (z * c).sum() - 1e-7


def test_reserve_bounds():
    rng = np.random.default_rng(2)
    for _ in range(40):
        z = rng.dirichlet(np.ones(6), size=6)
        i, j = np.nonzero(~np.eye(6, dtype=bool))
        for delta in (1, 2, 3):
            exact, slow, top = (robust.reserve(z, i, j, delta, how) for how in ("exact", "enumerate", "topk"))
            assert exact == pytest.approx(slow, abs=1e-9)
            assert (top <= exact + 1e-9).all()
    place, p, c, i, j, x = case(7)
    z, _ = lp.solve_matrix(c, i, j, x)
    assert (robust.reserve(z, i, j, 2, "row_bound", x) >= robust.reserve(z, i, j, 2, "exact") - 1e-6).all()
    assert (robust.reserve(z, i, j, 0) == 0).all()


def test_robust_matrix_survives_pruning():
    place, p, *_ = case(7)
    d = 15.0 * hexgrid.euclid_np(place, place)
    z, trace = robust.robust_matrix(place, p, place, np.full(7, 1 / 7), 2, 15.0, select="safe")
    sets, broken = audit.is_prunable_np(z, d, 2)
    assert sets == 29 and broken == 0
    base, first = robust.robust_matrix(place, p, place, np.full(7, 1 / 7), 0, 15.0)
    assert len(first) == 1 and len(trace) == 11
    assert audit.is_prunable_np(base, d, 2)[1] > 0
    assert trace[-1]["loss"] > first[0]["loss"]


def test_iteration_settles_and_stops():
    place, p, *_ = case(49)
    _, trace = robust.robust_matrix(place, p, place, np.full(49, 1 / 49), 2, 15.0)
    assert abs(trace[5]["loss"] / trace[10]["loss"] - 1) < 0.05
    _, short = robust.robust_matrix(place, p, place, np.full(49, 1 / 49), 2, 15.0, tol=0.05)
    assert len(short) < len(trace)


def test_pruning_order_does_not_matter():
    z = np.random.default_rng(3).dirichlet(np.ones(9), size=9)
    once = audit.pruned_np(z, np.array([1, 4, 7]))
    twice = audit.pruned_np(audit.pruned_np(z, np.array([1])), np.array([3, 6]))
    assert np.allclose(once, twice) and np.allclose(once.sum(1), 1)


def test_graph_of_thinned_leaves_is_mended():
    rng = np.random.default_rng(4)
    for _ in range(10):
        place = hexgrid.axial_np(np.sort(rng.choice(343, 49, replace=False)))
        i, j, w = constraints.pairs_np(place, "graph")
        d = hexgrid.euclid_np(place, place)
        way = np.full_like(d, np.inf)
        np.fill_diagonal(way, 0)
        way[i, j] = w
        for k in range(49):
            way = np.minimum(way, way[:, k, None] + way[None, k])
        assert (way <= d * (1 + 1e-9)).all()


def test_violations_count_is_the_plain_one():
    z = np.random.default_rng(5).dirichlet(np.ones(5), size=5)
    x = np.full((5, 5), 0.5)
    plain = sum(z[i, k] > np.exp(x[i, j]) * z[j, k] * (1 + audit.TOLERANCE) for i, j in itertools.permutations(range(5), 2) for k in range(5))
    assert audit.violated_np(z, x) == plain
