"""A dense two-phase simplex for small systems: the exact answer that others are compared with."""

from __future__ import annotations

import numpy as np

MAX_CELLS = 4_000_000


def simplex(a: np.ndarray, b: np.ndarray, c: np.ndarray, max_cells: int = MAX_CELLS) -> tuple[np.ndarray, float]:
    """Minimise c x with a x <= b, x >= 0. Raises ValueError if no x is feasible, the objective has no bound, or the
    table is too large. Entering and leaving columns are the lowest possible ones, so it ends."""
    a, b, c = (np.asarray(x, float) for x in (a, b, c))
    m, n = a.shape
    if (m + 1) * (n + 2 * m + 1) > max_cells:
        raise ValueError("the system is too large for a dense table")
    sign = np.where(b < 0, -1.0, 1.0)
    need = np.flatnonzero(b < 0)
    t = np.zeros((m, n + m + len(need) + 1))
    t[:, :n], t[:, n : n + m], t[:, -1] = a * sign[:, None], np.diag(sign), b * sign
    basis = np.arange(n, n + m)
    for k, i in enumerate(need):
        t[i, n + m + k] = 1
        basis[i] = n + m + k

    def run(cost: np.ndarray, usable: int) -> None:
        while True:
            y = cost[basis] @ t[:, :-1]
            enter = np.flatnonzero(cost[:usable] - y[:usable] < -1e-9)
            if not len(enter):
                return
            j = enter[0]
            up = t[:, j] > 1e-9
            if not up.any():
                raise ValueError("the objective has no bound")
            ratio = np.full(m, np.inf)
            ratio[up] = t[up, -1] / t[up, j]
            low = np.flatnonzero(ratio <= ratio.min() + 1e-12)
            pivot(low[np.argmin(basis[low])], j)

    def pivot(i: int, j: int) -> None:
        t[i] /= t[i, j]
        for r in np.flatnonzero(np.abs(t[:, j]) > 0):
            if r != i:
                t[r] -= t[r, j] * t[i]
        basis[i] = j

    if len(need):
        cost = np.zeros(t.shape[1] - 1)
        cost[n + m :] = 1
        run(cost, n + m + len(need))
        if cost[basis] @ t[:, -1] > 1e-7:
            raise ValueError("no solution")
        for i in np.flatnonzero(basis >= n + m):
            j = np.flatnonzero(np.abs(t[i, : n + m]) > 1e-9)
            if len(j):
                pivot(i, j[0])
    cost = np.zeros(t.shape[1] - 1)
    cost[:n] = c
    run(cost, n + m)
    x = np.zeros(t.shape[1] - 1)
    x[basis] = t[:, -1]
    return x[:n], float(c @ x[:n])
