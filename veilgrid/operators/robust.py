"""Matrices that stay private after cells are pruned: reserved budget, and the iteration that grants it."""

from __future__ import annotations

import itertools

import numpy as np

from . import audit, constraints, cost, lp
from ..functions import hexgrid


def reserve(z: np.ndarray, i: np.ndarray, j: np.ndarray, delta: int, how: str = "exact", x: np.ndarray | None = None) -> np.ndarray:
    """What pruning up to delta cells can cost each pair, as log ratio.

    'enumerate': over all sets. 'exact': the same value by fractional programming; for a trial ratio the best set is that of the delta greatest gains, and the
    set's own ratio is the next trial. 'topk': of the two rows' greatest masses, each with its own set (never above the exact value, may be below 0).
    'row_bound': from row i alone, for pairs that keep exponent x; never below the exact value."""
    n = len(z)
    if delta == 0:
        return np.zeros(len(i))
    if how == "enumerate":
        best = np.ones(len(i))
        for k in range(1, delta + 1):
            for s in itertools.combinations(range(n), k):
                left = 1 - z[:, list(s)].sum(1)
                best = np.maximum(best, left[j] / np.maximum(left[i], 1e-300))
        return np.log(best)
    if how == "exact":
        a, b = z[i], z[j]
        ratio = np.ones(len(i))
        for _ in range(20):
            gain = ratio[:, None] * a - b
            top = np.argpartition(-gain, delta - 1, axis=1)[:, :delta]
            take = np.take_along_axis(gain, top, 1) > 0
            left_a = 1 - (np.take_along_axis(a, top, 1) * take).sum(1)
            left_b = 1 - (np.take_along_axis(b, top, 1) * take).sum(1)
            new = np.maximum(ratio, left_b / np.maximum(left_a, 1e-12))
            if np.allclose(new, ratio, rtol=1e-13, atol=0):
                break
            ratio = new
        return np.log(ratio)
    top = np.sort(z, axis=1)[:, -delta:].sum(1)
    if how == "topk":
        return np.log(np.maximum(1 - top[j], 1e-12) / np.maximum(1 - top[i], 1e-12))
    if how == "row_bound":
        return np.log((1 - np.exp(-x) * top[i]) / np.maximum(1 - top[i], 1e-12))
    raise ValueError(how)


def robust_matrix(place: np.ndarray, prior: np.ndarray, targets: np.ndarray, weights: np.ndarray, delta: int, eps: float, iters: int = 10, how: str = "exact", damping: float = 0.5, approx: str = "graph", tol: float | None = None, select: str = "last", spacing: float = hexgrid.SPACING_KM, metric_cost: np.ndarray | None = None) -> tuple[np.ndarray, list[dict]]:
    """The matrix of one leaf set, and a trace with a row for each pass (loss, change of the matrix, broken constraints at the promised distances).

    Pass 0 is the programme without reserve (the comparison without robustness, and the result for delta 0). Every further pass reserves what the last
    matrix needs, damped (undamped passes swing), and solves again: exactly iters passes, or fewer where the loss changes by less than tol. select: 'last'
    returns the last pass, whose need the reserve has met but for what still moves (column over of the trace); 'safe' the pass with the least overrun,
    then the least loss: the first pass never overruns, at a higher loss."""
    c = cost.cost_np(place, prior, targets, weights, spacing) if metric_cost is None else metric_cost
    i, j, w = constraints.pairs_np(place, approx, spacing)
    x = eps * w
    d = eps * hexgrid.euclid_np(place, place, spacing)
    if approx == "lazy":
        z, info = lp.lazy_matrix(c, d / eps, i, j, eps)
        i, j = np.nonzero(~np.eye(len(place), dtype=bool))
        x = d[i, j]
    else:
        z, info = lp.solve_matrix(c, i, j, x)
    trace = [_row(0, z, c, z, info, audit.violated_np(z, d), 0.0)]
    if delta == 0:
        return z, trace
    rho = np.zeros(len(i))
    best = None
    for t in range(1, iters + 1):
        rho = (1 - damping) * rho + damping * np.maximum(0, reserve(z, i, j, delta, how, x)) if t > 1 else np.maximum(0, reserve(z, i, j, delta, how, x))
        new, info = lp.solve_matrix(c, i, j, x - rho)
        # By how much the new matrix needs more than what it was granted.
        over = float(np.maximum(0, reserve(new, i, j, delta, "exact") - (x - _used(new, i, j))).max())
        trace.append(_row(t, new, c, z, info, audit.violated_np(new, d), over))
        if best is None or (round(over, 6), trace[-1]["loss"]) < best[0]:
            best = ((round(over, 6), trace[-1]["loss"]), new)
        done = tol is not None and abs(trace[-1]["loss"] - trace[-2]["loss"]) < tol
        z = new
        if done:
            break
    return (z if select == "last" else best[1]), trace


def _used(z: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The exponent that each pair really needs."""
    return np.log(np.maximum(z[i], 1e-300) / np.maximum(z[j], 1e-300)).max(1)


def _row(t: int, z: np.ndarray, c: np.ndarray, before: np.ndarray, info: dict, broken: int, over: float) -> dict:
    return {"pass": t, "loss": float((z * c).sum()), "change": float(np.abs(z - before).max()), "violated": int(broken), "over": over, "solver": info["status"], "steps": info["iterations"], "gap": float(info["gap"])}
