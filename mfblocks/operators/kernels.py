"""Least-squares kernels on arrays: normal equations of many rows, their solution, coordinate sweeps."""

from __future__ import annotations

import numpy as np


def pack_lower(g: np.ndarray) -> np.ndarray:
    """(..., k, k) symmetric to (..., k(k+1)/2): entry (a, b) stands at a(a+1)/2 + b."""
    return g[(..., *np.tril_indices(g.shape[-1]))]


def unpack_lower(packed: np.ndarray, rank: int) -> np.ndarray:
    g = np.zeros((*packed.shape[:-1], rank, rank), packed.dtype)
    a, b = np.tril_indices(rank)
    g[..., a, b] = packed
    g[..., b, a] = packed
    return g


def normal_equations(factors: np.ndarray, index: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, mode: str = "bucketed", dst: np.ndarray | None = None, limit: int = 1 << 24) -> tuple[np.ndarray, np.ndarray]:
    """G (n, k, k) and h (n, k) in double precision.

    ``sequential`` holds one system at a time beside the result, ``whole`` scatters every rating into
    its row's system as unsorted layouts (``dst``) need, ``bucketed`` multiplies rows of like degree
    together, ``limit`` numbers at once.
    """
    k, r = factors.shape[1], ratings.astype(np.float64)
    if mode == "whole":
        n = int(dst.max()) + 1 if ptr is None else len(ptr) - 1
        where = np.repeat(np.arange(n), np.diff(ptr)) if dst is None else dst
        g, h = np.zeros((n, k, k)), np.zeros((n, k))
        step = max(1, limit // (k * k))
        for lo in range(0, len(index), step):  # all systems are held, but of the ratings' products a slice
            f, at = factors[index[lo : lo + step]].astype(np.float64), where[lo : lo + step]
            for a in range(k):
                for b in range(a + 1):
                    g[:, a, b] += np.bincount(at, f[:, a] * f[:, b], n)
                h[:, a] += np.bincount(at, f[:, a] * r[lo : lo + step], n)
        for a in range(k):
            g[:, :a, a] = g[:, a, :a]
        return g, h
    n = len(ptr) - 1
    g, h = np.zeros((n, k, k)), np.zeros((n, k))
    if mode == "sequential":
        for i in range(n):
            f = factors[index[ptr[i] : ptr[i + 1]]].astype(np.float64)
            g[i], h[i] = f.T @ f, f.T @ r[ptr[i] : ptr[i + 1]]
        return g, h
    degree = np.diff(ptr)
    bucket = np.ceil(np.log2(np.maximum(degree, 1))).astype(int)
    zero = np.vstack([factors, np.zeros((1, k), factors.dtype)])
    for b in np.unique(bucket[degree > 0]):
        rows, width = np.flatnonzero((bucket == b) & (degree > 0)), 1 << int(b)
        step = max(1, limit // (width * k))
        for lo in range(0, len(rows), step):
            some = rows[lo : lo + step]
            at = ptr[some][:, None] + np.arange(width)
            real = np.arange(width) < degree[some][:, None]
            at = np.where(real, at, 0)
            f = zero[np.where(real, index[at], len(factors))].astype(np.float64)
            ft = f.transpose(0, 2, 1)
            g[some] = ft @ f
            h[some] = (ft @ np.where(real, r[at], 0.0)[:, :, None])[:, :, 0]
    return g, h


def solve_rows(g: np.ndarray, h: np.ndarray, lam: float, reg: str = "plain", count: np.ndarray | None = None) -> np.ndarray:
    """Rows x of (G + lam I) x = h; without a penalty, singular systems get their least-norm solution."""
    k = g.shape[-1]
    ridge = lam * (count if reg == "count" else np.ones(len(g)))
    a = g + ridge[:, None, None] * np.eye(k)
    if lam > 0:
        return np.linalg.solve(a, h[..., None])[..., 0]
    return (np.linalg.pinv(a, hermitian=True) @ h[..., None])[..., 0]


def sweep_rows(g: np.ndarray, h: np.ndarray, own: np.ndarray, lam: float, inner: int = 1) -> np.ndarray:
    """Coordinate descent on the same systems: each coordinate in turn is set to its minimum, the others held."""
    x = own.astype(np.float64).copy()
    k = g.shape[-1]
    for _ in range(inner):
        for t in range(k):
            rest = h[:, t] - np.einsum("nk,nk->n", g[:, t], x) + g[:, t, t] * x[:, t]
            x[:, t] = rest / (lam + g[:, t, t])
    return x


def slices(ptr: np.ndarray, rank: int, limit: int, one: bool = False) -> list[tuple[int, int]]:
    """Ranges of rows whose systems, and whose gathered vectors, stay within ``limit`` numbers each (or single rows)."""
    n = len(ptr) - 1
    if one:
        return [(i, i + 1) for i in range(n)]
    out, lo, rows, ratings = [], 0, max(1, limit // (rank * rank)), max(1, limit // rank)
    while lo < n:
        hi = min(n, lo + rows, max(lo + 1, int(np.searchsorted(ptr, ptr[lo] + ratings, side="right")) - 1))
        out.append((lo, hi))
        lo = hi
    return out


def solved(factors: np.ndarray, index: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, lam: float, reg: str = "plain", mode: str = "bucketed", limit: int = 1 << 22) -> tuple[np.ndarray, float, int]:
    """The rows' solutions, their squared error, and the bytes of the largest systems held at once.

    ``whole`` holds the systems of all rows, ``sequential`` one, ``bucketed`` a slice of bounded size.
    """
    k, n = factors.shape[1], len(ptr) - 1
    x, error, peak = np.zeros((n, k)), 0.0, 0
    for lo, hi in [(0, n)] if mode == "whole" else slices(ptr, k, limit, mode == "sequential"):
        a, b = int(ptr[lo]), int(ptr[hi])
        r = ratings[a:b].astype(np.float64)
        g, h = normal_equations(factors, index[a:b], ptr[lo : hi + 1] - a, r, mode)
        y = x[lo:hi] = solve_rows(g, h, lam, reg, np.diff(ptr[lo : hi + 1]))
        error += float(r @ r - 2 * np.einsum("nk,nk->", y, h) + np.einsum("na,nab,nb->", y, g, y, optimize=True))
        peak = max(peak, g.nbytes + h.nbytes)
    return x, error, peak


def descended(factors: np.ndarray, index: np.ndarray, ptr: np.ndarray, ratings: np.ndarray, own: np.ndarray, lam: float, reg: str = "plain", inner: int = 1, groups: list[list[int]] | None = None, chosen: np.ndarray | None = None, limit: int = 1 << 22) -> tuple[np.ndarray, float, int]:
    """Rows after ``inner`` sweeps over the coordinates, their squared error, and the bytes held at once.

    Residuals are kept up to date, so a sweep takes a multiple of ratings times rank and forms no
    system. Coordinates of one group are updated together, from the same residuals; rows that are
    not ``chosen`` stay as they are.
    """
    k, n = factors.shape[1], len(ptr) - 1
    x, error, peak = own.astype(np.float64).copy(), 0.0, 0
    groups = groups or [[t] for t in range(k)]
    for lo, hi in slices(ptr, 1, max(1, limit // k)):
        a, b = int(ptr[lo]), int(ptr[hi])
        degree = np.diff(ptr[lo : hi + 1])
        y, starts = x[lo:hi], ptr[lo:hi] - a
        f = np.ascontiguousarray(factors[index[a:b]].T, dtype=np.float64)
        e = ratings[a:b].astype(np.float64) - np.einsum("kn,kn->n", np.repeat(y.T, degree, axis=1), f)
        ridge = lam * (degree if reg == "count" else np.ones(hi - lo))
        may = np.ones(hi - lo, bool) if chosen is None else chosen[lo:hi]
        for _ in range(inner):
            for group in groups:
                steps = []
                for t in group:
                    square = np.add.reduceat(f[t] * f[t], starts)
                    pull = np.add.reduceat(e * f[t], starts)
                    total = ridge + square
                    new = np.divide(pull + square * y[:, t], total, out=np.zeros(hi - lo), where=total > 0)
                    steps.append(np.where(may, new - y[:, t], 0.0))
                for t, step in zip(group, steps, strict=True):
                    y[:, t] += step
                    e -= np.repeat(step, degree) * f[t]
        error += float(e @ e)
        peak = max(peak, 2 * f.nbytes + 2 * e.nbytes)
    return x, error, peak


def sgd_cell(u: np.ndarray, v: np.ndarray, users: np.ndarray, items: np.ndarray, ratings: np.ndarray, rate: float, lam: float, du: np.ndarray, dv: np.ndarray, seed: int) -> None:
    """One pass over a cell's ratings, in place; each step's penalty is lam over the row's degree.

    Ratings come in seeded rounds that share neither users nor items (a round is a diagonal of the
    shuffled cell), so taking a round at once gives what taking its ratings one by one gives.
    """
    if not len(ratings):
        return
    rng, m = np.random.default_rng(seed), max(len(u), len(v))
    turn = (rng.permutation(m)[users] + rng.permutation(m)[items]) % m
    order = np.lexsort((users, turn))
    turn, a, b, r = turn[order], users[order], items[order], ratings[order]
    again = np.flatnonzero((turn[1:] == turn[:-1]) & (a[1:] == a[:-1])) + 1
    if len(again):  # a pair that is there again: later rounds
        first = np.ones(len(turn), bool)
        first[again] = False
        starts = np.flatnonzero(first)
        turn = turn + m * (np.arange(len(turn)) - starts[np.cumsum(first) - 1])
        order = np.argsort(turn, kind="stable")
        turn, a, b, r = turn[order], a[order], b[order], r[order]
    cuts = np.append(np.flatnonzero(np.diff(turn, prepend=-1)), len(turn))
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        i, j = a[lo:hi], b[lo:hi]
        x, y = u[i], v[j]
        e = (r[lo:hi] - np.einsum("nk,nk->n", x, y))[:, None]
        u[i] = x + rate * (e * y - (lam / du[i])[:, None] * x)
        v[j] = y + rate * (e * x - (lam / dv[j])[:, None] * y)
