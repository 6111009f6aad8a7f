"""The E8 lattice: nearest points, and the cells next to them."""

from __future__ import annotations

import numpy as np


def _even_points(x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """For rows of 8 numbers: n near points with integer coordinates of even sum, and squared distances. Rounding
    gives the nearest integer point; where its sum is odd, one of the coordinates with the largest rounding error goes
    the other way, else none or two of them do."""
    near = np.rint(x)
    error = x - near
    turn = np.where(error >= 0, 1.0, -1.0)
    cost = 1 - 2 * np.abs(error)  # what turning a coordinate adds to the squared distance
    order = np.argsort(cost, axis=1)
    base = np.square(error).sum(axis=1)
    odd = near.sum(axis=1).astype(np.int64) & 1 == 1
    rows = np.arange(len(x))
    points, dist = np.empty((n, *x.shape)), np.empty((n, len(x)))
    pairs = [(0, None)] + [(0, k) for k in range(1, n)]
    for k in range(n):
        p, d = near.copy(), base.copy()
        one = order[:, k]
        p[rows[odd], one[odd]] += turn[rows[odd], one[odd]]
        d[odd] += cost[rows[odd], one[odd]]
        if k:
            for j in (order[:, 0], order[:, pairs[k][1]]):
                p[rows[~odd], j[~odd]] += turn[rows[~odd], j[~odd]]
                d[~odd] += cost[rows[~odd], j[~odd]]
        points[k], dist[k] = p, d
    return points, dist


def near_cells(x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(n x rows x 8) lattice points near each row, nearest first, doubled so that they are integers, and their
    squared distances. E8 is the even integer points and their copy shifted by one half."""
    a, da = _even_points(x, n)
    b, db = _even_points(x - 0.5, n)
    points, dist = np.concatenate((2 * a, 2 * b + 1)), np.concatenate((da, db))
    order = np.argsort(dist, axis=0, kind="stable")[:n]
    rows = np.arange(len(x))
    return np.stack([points[k, rows] for k in order]).astype(np.int64), np.stack([dist[k, rows] for k in order])
