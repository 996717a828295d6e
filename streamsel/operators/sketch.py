"""The batch-update matrix sketch and weights from it; the published row form and the scalar ancestor.

State between timesteps is m x ell doubles. One update appends the step's points to the sketch,
takes the leading ell singular triplets, and lowers all squared singular values by the last one.
"""

from __future__ import annotations

import warnings
from collections.abc import Iterable
from dataclasses import dataclass, field
from math import ceil, sqrt

import numpy as np

from streamsel.operators.local import SparseColumns, dense_columns, eig_descending, top_left


def default_ell(m: int, k: int) -> int:
    return min(max(ceil(sqrt(m)), k + 1), m)


@dataclass(frozen=True)
class FixedAlpha:
    value: float

    def at(self, sigma_k: float) -> float:
        return self.value


@dataclass(frozen=True)
class RelativeAlpha:
    """2 ** exponent times the current k-th singular value."""

    exponent: float = 3

    def at(self, sigma_k: float) -> float:
        return 2.0**self.exponent * sigma_k


def as_alpha(alpha) -> FixedAlpha | RelativeAlpha:
    alpha = alpha if hasattr(alpha, "at") else FixedAlpha(float(alpha))
    if isinstance(alpha, FixedAlpha) and alpha.value < 0:
        raise ValueError("alpha must not be negative")
    return alpha


def ridge_from_svd(u: np.ndarray, s: np.ndarray, alpha: float) -> np.ndarray:
    """Ridge coefficients for the singular-vector targets; a zero direction gives zero."""
    base = s * s + alpha
    return u * np.divide(s, base, out=np.zeros_like(s), where=base > 0)


def score_max(x: np.ndarray) -> np.ndarray:
    return np.abs(x).max(1) if x.shape[1] else np.zeros(x.shape[0])


def lowered(s: np.ndarray) -> np.ndarray:
    """Singular values after their squares have fallen by the last one; what rounding leaves is 0."""
    rest = s * s - s[-1] ** 2
    return np.sqrt(np.where(rest > 1e-12 * s[0] ** 2, rest, 0.0))


def with_ties(sigma: np.ndarray, k: int) -> int:
    """k, and as many more as have the k-th value: a cut among equal values would be arbitrary."""
    squares = sigma * sigma
    if squares[k - 1] == 0:
        return k
    return max(k, int((squares >= squares[k - 1] - 1e-10 * squares[0]).sum()))


@dataclass
class SketchState:
    m: int
    ell: int
    kernel: str = "auto"
    decay: float = 1.0
    u: np.ndarray = field(init=False)
    sigma: np.ndarray = field(init=False)
    taken: float = 0.0  # sum of what the shrinking took, a bound on the error
    energy: float = 0.0  # squared Frobenius norm of all that came in
    steps: int = 0

    def __post_init__(self):
        if not 1 <= self.ell:
            raise ValueError("ell must be at least 1")
        self.u, self.sigma = np.zeros((self.m, self.ell)), np.zeros(self.ell)

    @property
    def b(self) -> np.ndarray:
        return self.u * self.sigma

    def absorb(self, y: np.ndarray) -> SketchState:
        """One timestep; y is m x n_t. Few rows are occupied by sparse points, so the kernels see
        the rows that the sketch or the step occupies only."""
        if y.shape[0] != self.m:
            raise ValueError("the step's feature space differs from the sketch's")
        self.steps += 1
        if y.shape[1] == 0:
            return self
        self.energy = self.energy * self.decay + float((y * y).sum())
        self.taken *= self.decay
        return self._reduce(self.b * sqrt(self.decay), y)

    def absorb_points(self, idx: list, val: list) -> SketchState:
        """One timestep of packed points. Where features outnumber columns the sparse points are never
        made dense: the Gram matrix of sketch and points has a diagonal, a thin and a sparse part."""
        n = len(idx)
        if n == 0 or self.m <= self.ell + n or self.kernel not in ("auto", "colgram"):
            return self.absorb(dense_columns(self.m, idx, val))
        y = SparseColumns(self.m, idx, val)
        self.steps += 1
        self.energy, self.taken = self.energy * self.decay + y.energy, self.taken * self.decay
        old = self.b * sqrt(self.decay)
        cross = y.under(old)
        gram = np.block([[np.diag(self.sigma**2 * self.decay), cross], [cross.T, y.gram()]])
        v, values = eig_descending(gram)
        s = np.sqrt(np.maximum(values[: self.ell], 0))
        live = s > 1e-8 * max(s[0], 1e-300)
        w = v[:, : self.ell][:, live] / s[live]
        u = np.zeros((self.m, self.ell))
        u[:, live] = old @ w[: self.ell] + y.times(w[self.ell :])
        s = np.where(live, s, 0.0)
        self.taken += s[-1] ** 2
        self.u, self.sigma = u, lowered(s)
        return self

    def _reduce(self, old: np.ndarray, y: np.ndarray) -> SketchState:
        live = np.flatnonzero(old.any(1) | y.any(1))
        u, s = top_left(np.hstack([old[live], y[live]]), self.ell, self.kernel)
        self.taken += s[-1] ** 2
        self.u = np.zeros((self.m, self.ell))
        self.u[live] = u
        self.sigma = lowered(s)
        return self

    def merge(self, other: SketchState) -> SketchState:
        """Sketches merge like steps; what both have lost adds up."""
        self.taken, self.energy, self.steps = self.taken + other.taken, self.energy + other.energy, self.steps + other.steps
        return self._reduce(self.b, other.b)

    def coefficients(self, k: int, alpha) -> np.ndarray:
        alpha = as_alpha(alpha).at(float(self.sigma[k - 1]))
        k = with_ties(self.sigma, k)
        return ridge_from_svd(self.u[:, :k], self.sigma[:k], alpha)

    def weights(self, k: int, alpha) -> np.ndarray:
        return score_max(self.coefficients(k, alpha))

    def residual(self, y: np.ndarray) -> np.ndarray:
        """Share of each point's energy outside the sketch's directions, a diagnostic."""
        u = self.u[:, self.sigma > 0]
        return (y * y).sum(0) - ((u.T @ y) ** 2).sum(0)

    def rank_k(self, k: int) -> np.ndarray:
        return self.u[:, :k] * self.sigma[:k]

    def copy(self) -> SketchState:
        twin = SketchState(self.m, self.ell, self.kernel, self.decay)
        twin.u, twin.sigma, twin.taken, twin.energy, twin.steps = self.u.copy(), self.sigma.copy(), self.taken, self.energy, self.steps
        return twin


class SketchSelector:
    """Feature weights at every timestep, from one pass."""

    def __init__(self, m: int, k: int, ell: int | None = None, alpha=RelativeAlpha(3), kernel: str = "auto", decay: float = 1.0, window: int | None = None):
        ell = default_ell(m, k) if ell is None else ell
        if k > ell:
            raise ValueError("k must not exceed ell")
        if k == ell:
            warnings.warn("the last value of a sketch is zero, so with k = ell one direction is dead", stacklevel=2)
        self.k, self.alpha, self.window = k, as_alpha(alpha), window
        self.state = SketchState(m, ell, kernel, decay)
        self.ring: list[SketchState] = []

    def update_points(self, idx: list, val: list) -> np.ndarray:
        if self.window:
            return self.update(dense_columns(self.state.m, idx, val))
        return self.state.absorb_points(idx, val).weights(self.k, self.alpha)

    def update(self, y: np.ndarray) -> np.ndarray:
        if self.window:
            step = SketchState(self.state.m, self.state.ell, self.state.kernel)
            self.ring = [*self.ring, step.absorb(y)][-self.window :]
            self.state = self.ring[0].copy()
            for later in self.ring[1:]:
                self.state.merge(later)
        else:
            self.state.absorb(y)
        return self.state.weights(self.k, self.alpha)

    def alpha_used(self) -> float:
        return self.alpha.at(float(self.state.sigma[self.k - 1]))


def row_sketch(z: np.ndarray, q: int) -> np.ndarray:
    """The published form for single rows: rows fill empty places; when none is left, the
    squared singular values fall by the middle one, which empties half."""
    kept = np.zeros((q, z.shape[1]))
    used = 0
    for row in z:
        if used == q:
            _, s, vt = np.linalg.svd(kept, full_matrices=False)
            s = np.pad(s, (0, q - len(s)))
            lower = np.sqrt(np.maximum(s * s - s[q // 2] ** 2, 0))
            kept = np.zeros_like(kept)
            kept[: len(vt)] = lower[: len(vt), None] * vt
            used = int((lower > 0).sum())
        kept[used] = row
        used += 1
    return kept


def frequent_items(stream: Iterable, counters: int) -> dict:
    """Counts that are too low by at most n / (counters + 1)."""
    kept: dict = {}
    for item in stream:
        if item in kept or len(kept) < counters:
            kept[item] = kept.get(item, 0) + 1
        else:
            kept = {x: n - 1 for x, n in kept.items() if n > 1}
    return kept
