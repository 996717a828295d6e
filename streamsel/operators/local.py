"""Small dense linear algebra on one machine: truncated SVD by several kernels."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

KERNELS = ("auto", "svd", "colgram", "rowgram", "power", "rrqr")


def eig_descending(s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Eigenvectors and eigenvalues of a symmetric matrix, largest first."""
    values, vectors = np.linalg.eigh(s)
    return vectors[:, ::-1], values[::-1]


def is_psd(s: np.ndarray, tol: float = 1e-9) -> bool:
    return bool(np.linalg.eigvalsh(s).min() >= -tol * max(1.0, float(np.abs(s).max())))


def precedes(a: np.ndarray, b: np.ndarray, tol: float = 1e-9) -> bool:
    """Whether b - a is positive semidefinite."""
    return is_psd(b - a, tol)


def pivoted_qr(a: np.ndarray, rank: int) -> tuple[np.ndarray, np.ndarray]:
    """Orthonormal q (rows x rank) by column pivoting, and q.T a."""
    rest, q = a.copy(), np.zeros((a.shape[0], min(rank, *a.shape)))
    for j in range(q.shape[1]):
        sizes = (rest * rest).sum(0)
        pick = int(sizes.argmax())
        if sizes[pick] <= 1e-24:
            q = q[:, :j]
            break
        v = rest[:, pick] - q[:, :j] @ (q[:, :j].T @ rest[:, pick])
        q[:, j] = v / np.linalg.norm(v)
        rest = rest - np.outer(q[:, j], q[:, j] @ rest)
    return q, q.T @ a


def thin(u: np.ndarray, s: np.ndarray, rank: int) -> tuple[np.ndarray, np.ndarray]:
    """Exactly `rank` triplets: cut, or filled with zeros."""
    u, s = u[:, :rank], np.maximum(s[:rank], 0)
    if len(s) < rank:
        u, s = np.pad(u, ((0, 0), (0, rank - u.shape[1]))), np.pad(s, (0, rank - len(s)))
    return u, s


def top_left(c: np.ndarray, rank: int, kernel: str = "auto", seed: int = 0, rounds: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """Left singular vectors and values of c, `rank` of them."""
    m, n = c.shape
    if kernel == "auto":
        kernel = "rowgram" if m <= n else "colgram"
    if kernel == "svd":
        u, s, _ = np.linalg.svd(c, full_matrices=False)
        return thin(u, s, rank)
    if kernel == "rowgram":
        u, values = eig_descending(c @ c.T)
        return thin(u, np.sqrt(np.maximum(values, 0)), rank)
    if kernel == "colgram":
        v, values = eig_descending(c.T @ c)
        s = np.sqrt(np.maximum(values[:rank], 0))
        live = s > 1e-8 * max(s.max(initial=0.0), 1e-300)
        u = np.zeros((m, len(s)))
        u[:, live] = c @ v[:, : len(s)][:, live] / s[live]
        return thin(u, np.where(live, s, 0.0), rank)
    if kernel == "power":
        q = np.linalg.qr(c @ np.random.default_rng(seed).standard_normal((n, min(rank + 8, m, n))))[0]
        for _ in range(rounds):
            q = np.linalg.qr(c @ (c.T @ q))[0]
    elif kernel == "rrqr":
        q, _ = pivoted_qr(c, min(m, n, 4 * rank))
    else:
        raise ValueError(f"unknown kernel {kernel!r}")
    u, s, _ = np.linalg.svd(q.T @ c, full_matrices=False)
    return thin(q @ u, s, rank)


def csr_rows(idx: list, val: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Offsets, feature numbers and values of packed points."""
    sizes = [len(x) for x in idx]
    cells = (np.concatenate([np.asarray(x, np.int64) for x in idx]), np.concatenate([np.asarray(x, float) for x in val])) if sum(sizes) else (np.zeros(0, np.int64), np.zeros(0))
    return np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), *cells


#: Features in more points of a step than this are multiplied as dense rows, the rest pair by pair.
HEAVY = 24


class SparseColumns:
    """Points of one step as sparse columns, with the three products that a column Gram needs."""

    def __init__(self, m: int, idx: list, val: list):
        self.m, self.n = m, len(idx)
        off, self.i, self.v = csr_rows(idx, val)
        if len(self.i) and (self.i.min() < 0 or self.i.max() >= m):
            raise ValueError("a feature number is outside the feature space")
        if not np.isfinite(self.v).all():
            raise ValueError("values must be finite")
        self.col = np.repeat(np.arange(self.n), np.diff(off))
        self.count = np.bincount(self.i, minlength=m)
        self.heavy = np.flatnonzero(self.count > HEAVY)
        place = np.full(m, -1)
        place[self.heavy] = np.arange(len(self.heavy))
        at = place[self.i]
        self.dense = np.zeros((len(self.heavy), self.n))
        np.add.at(self.dense, (at[at >= 0], self.col[at >= 0]), self.v[at >= 0])
        rest = np.flatnonzero(at < 0)
        self.rest = rest[np.argsort(self.i[rest], kind="stable")]

    @property
    def energy(self) -> float:
        return float((self.v * self.v).sum())

    def gram(self) -> np.ndarray:
        g = self.dense.T @ self.dense
        size = self.count[self.i[self.rest]]
        for d in range(1, HEAVY + 1):  # features by how many points have them
            own = self.rest[size == d].reshape(-1, d)
            if len(own):
                c, v = self.col[own], self.v[own]
                np.add.at(g, (c[:, :, None], c[:, None, :]), v[:, :, None] * v[:, None, :])
        return g

    def under(self, b: np.ndarray) -> np.ndarray:
        """b.T times the points."""
        out = b[self.heavy].T @ self.dense
        order = self.rest[np.argsort(self.col[self.rest], kind="stable")]
        for lo in range(0, len(order), 50_000):
            part = order[lo : lo + 50_000]
            cols, first = np.unique(self.col[part], return_index=True)
            out[:, cols] += np.add.reduceat(b[self.i[part]] * self.v[part, None], first, axis=0).T
        return out

    def times(self, w: np.ndarray) -> np.ndarray:
        """The points (m x n) times w."""
        out = np.zeros((self.m, w.shape[1]))
        out[self.heavy] = self.dense @ w
        for lo in range(0, len(self.rest), 50_000):
            part = self.rest[lo : lo + 50_000]
            rows, first = np.unique(self.i[part], return_index=True)
            out[rows] += np.add.reduceat(w[self.col[part]] * self.v[part, None], first, axis=0)
        return out


def dense_columns(m: int, idx: list, val: list) -> np.ndarray:
    """Points as the columns of a dense m x n matrix."""
    off, i, v = csr_rows(idx, val)
    return _dense(m, np.diff(off), i, v)


def dense_lists(m: int, idx: pa.Array, val: pa.Array) -> np.ndarray:
    """The same from Arrow lists, without a Python object for each cell."""
    sizes = pc.fill_null(pc.list_value_length(idx), 0).to_numpy(zero_copy_only=False)
    return _dense(m, sizes, idx.flatten().to_numpy(zero_copy_only=False).astype(np.int64), val.flatten().to_numpy(zero_copy_only=False).astype(float))


def _dense(m: int, sizes: np.ndarray, i: np.ndarray, v: np.ndarray) -> np.ndarray:
    if len(i) and (i.min() < 0 or i.max() >= m):
        raise ValueError("a feature number is outside the feature space")
    if not np.isfinite(v).all():
        raise ValueError("values must be finite")
    y = np.zeros((m, len(sizes)))
    np.add.at(y, (i, np.repeat(np.arange(len(sizes)), sizes)), v)
    return y
