"""Small dense algebra on the driver: K-Means, spectral bases, matchings of clusters."""

from __future__ import annotations

import numpy as np


def kmeans_rows(x: np.ndarray, k: int, seed: int, weights: np.ndarray | None = None, steps: int = 50) -> np.ndarray:
    """Labels of weighted K-Means with spread-out seeds."""
    rng = np.random.default_rng(seed)
    w = np.ones(len(x)) if weights is None else weights
    centres = [x[rng.integers(len(x))]]
    for _ in range(1, k):
        gap = np.min([((x - c) ** 2).sum(1) for c in centres], axis=0) * w
        total = gap.sum()
        centres.append(x[rng.choice(len(x), p=gap / total)] if total > 0 else x[rng.integers(len(x))])
    c = np.array(centres)
    labels = np.zeros(len(x), np.int64)
    for _ in range(steps):
        new = ((x[:, None, :] - c[None]) ** 2).sum(2).argmin(1) if len(x) * k * x.shape[1] < 5e7 else (-2 * x @ c.T + (c**2).sum(1)).argmin(1)
        for j in range(k):
            at = new == j
            if at.any():
                c[j] = np.average(x[at], axis=0, weights=w[at])
        if (new == labels).all():
            break
        labels = new
    return labels


def hungarian(cost: np.ndarray) -> list[tuple[int, int]]:
    """Pairs (row, column) of a least-cost one-to-one matching of all rows; rows <= columns."""
    n, m = cost.shape
    if n > m:
        return sorted((i, j) for j, i in hungarian(cost.T))
    u, v, of = np.zeros(n + 1), np.zeros(m + 1), np.zeros(m + 1, int)
    for row in range(1, n + 1):
        of[0], column = row, 0
        slack, back, done = np.full(m + 1, np.inf), np.zeros(m + 1, int), np.zeros(m + 1, bool)
        while True:
            done[column] = True
            reduced = cost[of[column] - 1] - u[of[column]] - v[1:]
            better = ~done[1:] & (reduced < slack[1:])
            slack[1:][better], back[1:][better] = reduced[better], column
            free = np.where(done[1:], np.inf, slack[1:])
            nearest = int(free.argmin()) + 1
            step = free[nearest - 1]
            u[of[done]] += step
            v[done] -= step
            slack[1:][~done[1:]] -= step
            column = nearest
            if of[column] == 0:
                break
        while column:
            of[column] = of[back[column]]
            column = back[column]
    return sorted((int(of[j]) - 1, j - 1) for j in range(1, m + 1) if of[j])
