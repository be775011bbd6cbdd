"""Small covering programs: minimise cost.x under A x >= 1, x >= 0, and its 0/1-switched form."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Solution:
    value: float
    x: np.ndarray


def covering(cost, rows, need=None) -> Solution:
    """Solve by the dual, max sum(y) under A'y <= cost, which starts feasible at 0 (cost >= 0).

    Dense tableau with Bland's rule, so that it ends on degenerate programs; x are the reduced costs of the slacks.
    """
    a = np.asarray(rows, float)
    c = np.asarray(cost, float)
    b = np.ones(len(a)) if need is None else np.asarray(need, float)
    if (c < 0).any():
        raise ValueError("costs must not be negative")
    m, n = a.shape  # m constraints of the primal, n variables
    t = np.zeros((n + 1, m + n + 1))
    t[:n, :m], t[:n, m : m + n], t[:n, -1] = a.T, np.eye(n), c
    t[n, :m] = -b
    basis = list(range(m, m + n))
    while True:
        enter = next((j for j in range(m + n) if t[n, j] < -1e-10), None)
        if enter is None:
            break
        col = t[:n, enter]
        ok = np.flatnonzero(col > 1e-10)
        if not len(ok):
            raise ValueError("no x covers every row")
        ratio = t[ok, -1] / col[ok]
        tie = ok[ratio <= ratio.min() + 1e-12]
        leave = min(tie, key=lambda i: basis[i])
        t[leave] /= t[leave, enter]
        for i in range(n + 1):
            if i != leave:
                t[i] -= t[i, enter] * t[leave]
        basis[leave] = enter
    return Solution(float(t[n, -1]), t[n, m : m + n].copy())
