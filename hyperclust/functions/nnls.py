"""Nonnegative least squares for many right sides that share one Gram matrix."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame


def _solve_groups(gram: np.ndarray, rhs: np.ndarray, passive: np.ndarray) -> np.ndarray:
    """Least squares on each row's passive set; rows of one set share a factorization."""
    out = np.zeros_like(rhs)
    # a set as one number, if its bits have room, is sorted far faster than as a row
    k = passive.shape[1]
    which = passive @ (1 << np.arange(k)) if k < 63 else np.unique(passive, axis=0, return_inverse=True)[1].ravel()
    order = np.argsort(which, kind="stable")
    for rows in np.split(order, np.flatnonzero(np.diff(which[order])) + 1) if len(order) else []:
        pattern = passive[rows[0]]
        if pattern.any():
            out[np.ix_(rows, pattern)] = np.linalg.solve(gram[np.ix_(pattern, pattern)], rhs[np.ix_(rows, pattern)].T).T
    return out


def nnls_bpp(gram: np.ndarray, rhs: np.ndarray, max_iter: int = 200, tol: float = 1e-12, ridge: float = 1e-12) -> np.ndarray:
    """Rows ``x >= 0`` that minimise x·Gx/2 - r·x, by block principal pivoting.

    All wrong-signed entries of a row change sides together; a row whose count
    of them stops falling changes only its last one, which makes the search end.
    A small ridge keeps rank-deficient Grams solvable.
    """
    k = gram.shape[0]
    g = gram + ridge * max(np.trace(gram), 1e-300) / k * np.eye(k)
    passive = np.zeros(rhs.shape, bool)
    x, y = np.zeros(rhs.shape), -rhs.astype(float)
    fewest, tries = np.full(len(rhs), k + 1), np.full(len(rhs), 3)
    slack = tol * max(1.0, float(np.abs(rhs).max(initial=0.0)))
    for _ in range(max_iter):
        wrong = np.where(passive, x < -slack, y < -slack)
        count = wrong.sum(1)
        rows = np.flatnonzero(count)
        if not len(rows):
            break
        better = count[rows] < fewest[rows]
        fewest[rows[better]], tries[rows[better]] = count[rows[better]], 3
        spend = ~better & (tries[rows] > 0)
        tries[rows[spend]] -= 1
        last = ~better & ~spend
        swap = wrong[rows]
        if last.any():
            single = np.zeros((int(last.sum()), k), bool)
            single[np.arange(len(single)), k - 1 - swap[last][:, ::-1].argmax(1)] = True
            swap[last] = single
        passive[rows] ^= swap
        x[rows] = _solve_groups(g, rhs[rows], passive[rows])
        y[rows] = x[rows] @ g - rhs[rows]
        x[rows] = np.where(passive[rows], x[rows], 0.0)
        y[rows] = np.where(passive[rows], 0.0, y[rows])
    return np.maximum(x, 0.0)


def nnls_each(grams: np.ndarray, rhs: np.ndarray, max_iter: int = 200, tol: float = 1e-12, ridge: float = 1e-12) -> np.ndarray:
    """The solutions of ``nnls_bpp`` for rows that have a Gram matrix each, ``grams`` of shape (rows, k, k)."""
    m, k = rhs.shape
    eye = np.eye(k)
    g = grams + (ridge * np.maximum(np.trace(grams, axis1=1, axis2=2), 1e-300) / k)[:, None, None] * eye
    passive = np.zeros(rhs.shape, bool)
    x, y = np.zeros(rhs.shape), -rhs.astype(float)
    fewest, tries = np.full(m, k + 1), np.full(m, 3)
    slack = tol * np.maximum(1.0, np.abs(rhs).max(axis=1, initial=0.0))[:, None]
    for _ in range(max_iter):
        wrong = np.where(passive, x < -slack, y < -slack)
        count = wrong.sum(1)
        rows = np.flatnonzero(count)
        if not len(rows):
            break
        better = count[rows] < fewest[rows]
        fewest[rows[better]], tries[rows[better]] = count[rows[better]], 3
        last = ~better & (tries[rows] <= 0)
        tries[rows[~better & ~last]] -= 1
        swap = wrong[rows]
        swap[last] = eye[k - 1 - swap[last][:, ::-1].argmax(1)] > 0
        passive[rows] ^= swap
        # outside its passive set a row solves x = 0
        on = passive[rows]
        part = np.where(on[:, :, None] & on[:, None, :], g[rows], ~on[:, :, None] * eye)
        x[rows] = np.linalg.solve(part, np.where(on, rhs[rows], 0.0)[:, :, None])[:, :, 0]
        y[rows] = np.where(on, 0.0, (g[rows] @ x[rows][:, :, None])[:, :, 0] - rhs[rows])
    return np.maximum(x, 0.0)


def nnls(gram: np.ndarray, rhs: np.ndarray, method: str = "bpp", steps: int = 500) -> np.ndarray:
    """``bpp``, or ``coordinate``, ``gradient`` and ``multiplicative`` sweeps to check it by."""
    if method == "bpp":
        return nnls_bpp(gram, rhs)
    x = np.full(rhs.shape, 1.0)
    diagonal = np.maximum(np.diag(gram), 1e-12)
    step = 1 / max(np.linalg.eigvalsh(gram)[-1], 1e-12)
    for _ in range(steps):
        if method == "coordinate":
            for j in range(rhs.shape[1]):
                x[:, j] = np.maximum(0, x[:, j] - (x @ gram[:, j] - rhs[:, j]) / diagonal[j])
        elif method == "gradient":
            x = np.maximum(0, x - step * (x @ gram - rhs))
        elif method == "multiplicative":
            x = x * np.maximum(rhs, 0) / np.maximum(x @ gram, 1e-12)
        else:
            raise ValueError(f"unknown method {method!r}")
    return x


def nnls_df(df: DataFrame, gram: np.ndarray, key: str = "v", rhs: str = "r", out: str = "h") -> DataFrame:
    """``(key, out)``: the solution for the array ``rhs`` of every row, in Arrow batches.

    The Gram matrix is k x k and goes with the task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = len(gram)
        for batch in batches:
            r = np.asarray(batch.column(1).flatten(), np.float64).reshape(-1, k)
            yield pa.RecordBatch.from_arrays([batch.column(0), rows_of(nnls_bpp(gram, r))], [key, out])

    return df.select(key, rhs).mapInArrow(run, f"{key} long, {out} array<double>")


def nnls_own(df: DataFrame, gram: np.ndarray, key: str = "v", rhs: str = "r", own: str = "g", out: str = "h") -> DataFrame:
    """As ``nnls_df`` where a row may add its own k*k array ``own`` to the shared Gram matrix."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = len(gram)
        for batch in batches:
            r = np.asarray(batch.column(1).flatten(), np.float64).reshape(-1, k)
            x = np.zeros_like(r)
            extra = batch.column(2).to_pylist()
            plain = np.array([e is None for e in extra], bool)
            if plain.any():
                x[plain] = nnls_bpp(gram, r[plain])
            if not plain.all():
                x[~plain] = nnls_each(gram + np.array([e for e in extra if e is not None], float).reshape(-1, k, k), r[~plain])
            yield pa.RecordBatch.from_arrays([batch.column(0), rows_of(x)], [key, out])

    return df.select(key, rhs, own).mapInArrow(run, f"{key} long, {out} array<double>")


def rows_of(x: np.ndarray) -> pa.ListArray:
    offsets = np.arange(0, x.size + 1, x.shape[1], dtype=np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(x.ravel()))
