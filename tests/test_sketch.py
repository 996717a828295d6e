"""Guarantees of the sketch, the regressions and the measures, against plain numpy."""

import warnings

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from streamsel.operators import baselines, measures, regression
from streamsel.operators.affinity import RandomFourier
from streamsel.operators.local import KERNELS, eig_descending, is_psd, precedes, thin, top_left
from streamsel.operators.sketch import FixedAlpha, RelativeAlpha, SketchSelector, SketchState, default_ell, frequent_items, ridge_from_svd, row_sketch, score_max


def low_rank(n=600, m=40, rank=5, noise=0.05, seed=0):
    rng = np.random.default_rng(seed)
    y = rng.standard_normal((m, rank)) @ rng.standard_normal((rank, n)) + noise * rng.standard_normal((m, n))
    return y / np.linalg.norm(y, axis=0)


def steps(y, n_t):
    return [y[:, i : i + n_t] for i in range(0, y.shape[1], n_t)]


def bounds_hold(y, state):
    gram = y @ y.T
    gap = np.linalg.eigvalsh(gram - state.b @ state.b.T)
    lam = np.sort(np.linalg.eigvalsh(gram))[::-1]
    assert gap.min() > -1e-8 and gap.max() <= state.taken + 1e-8
    assert state.taken <= (np.trace(gram) - (state.sigma**2).sum()) / state.ell + 1e-8
    for k in range(1, state.ell):
        assert gap.max() <= lam[k:].sum() / (state.ell - k) + 1e-8
    assert state.sigma[-1] == 0
    assert np.allclose(state.b.T @ state.b, np.diag(state.sigma**2), atol=1e-7)
    s = np.linalg.svd(y, compute_uv=False)[: state.ell]
    assert (state.sigma[: len(s)] <= s + 1e-8).all()


@pytest.mark.parametrize("n_t", [1, 7, 50, 600])
def test_bounds_for_any_batch_size(n_t):
    y = low_rank()
    state = SketchState(40, 12)
    for part in steps(y, n_t):
        state.absorb(part)
    bounds_hold(y, state)


def test_bounds_after_merges():
    y = low_rank(seed=3)
    parts = [SketchState(40, 12).absorb(p) for p in steps(y, 75)]
    while len(parts) > 1:
        parts = [parts[i].merge(parts[i + 1]) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    bounds_hold(y, parts[0])
    assert parts[0].energy == pytest.approx(600)


@pytest.mark.parametrize("kernel", [k for k in KERNELS])
def test_kernels_agree(kernel):
    y = low_rank(seed=1)
    u, s = top_left(y, 5, kernel)
    want = np.linalg.svd(y, full_matrices=False)
    assert np.allclose(s, want[1][:5], rtol=2e-3 if kernel == "rrqr" else 1e-5)  # a cut QR is near only
    assert np.allclose(np.abs((u * want[0][:, :5]).sum(0)), 1, atol=0.05 if kernel == "rrqr" else 1e-4)


def test_sparse_points_equal_dense_ones():
    rng = np.random.default_rng(5)
    idx = [sorted(rng.choice(400, rng.integers(1, 30), replace=False).tolist()) + [400, 401] for _ in range(90)]
    val = [rng.random(len(i)).tolist() for i in idx]
    a, b = SketchState(402, 12), SketchState(402, 12, kernel="svd")
    for lo in (0, 30, 60):
        a.absorb_points(idx[lo : lo + 30], val[lo : lo + 30])
        b.absorb_points(idx[lo : lo + 30], val[lo : lo + 30])
    assert np.allclose(a.b @ a.b.T, b.b @ b.b.T, atol=1e-8) and a.energy == pytest.approx(b.energy) and a.taken == pytest.approx(b.taken)
    with pytest.raises(ValueError):
        a.absorb_points([[402]], [[1.0]])


def test_lossless_sketch_equals_offline():
    y = low_rank(noise=0)
    chooser = SketchSelector(40, 4, 12, FixedAlpha(2.0))
    for part in steps(y, 60):
        w = chooser.update(part)
    u, s = thin(*np.linalg.svd(y, full_matrices=False)[:2], 4)
    assert np.allclose(w, score_max(ridge_from_svd(u, s, 2.0)), atol=1e-6)


def test_window_and_decay():
    y = low_rank(noise=0)
    chooser = SketchSelector(40, 4, 12, FixedAlpha(2.0), window=3)
    for part in steps(y, 100):
        w = chooser.update(part)
    u, s = thin(*np.linalg.svd(y[:, -300:], full_matrices=False)[:2], 4)
    assert np.allclose(w, score_max(ridge_from_svd(u, s, 2.0)), atol=1e-6)
    plain, same, faded = SketchState(40, 12), SketchState(40, 12, decay=1.0), SketchState(40, 12, decay=0.5)
    for part in steps(y, 100):
        plain.absorb(part), same.absorb(part), faded.absorb(part)
    assert np.allclose(plain.b, same.b) and faded.sigma[0] < plain.sigma[0]


def test_permuted_and_rotated_input():
    y = low_rank()
    order, rng = np.random.default_rng(1).permutation(40), np.random.default_rng(2)
    a, b, c = (SketchSelector(40, 3, 12) for _ in range(3))
    turn = np.linalg.qr(rng.standard_normal((600, 600)))[0]
    wa, wb, wc = a.update(y), b.update(y[order]), c.update(y @ turn)
    assert np.allclose(wa[order], wb, atol=1e-8) and np.allclose(wa, wc, atol=1e-8)


def test_edges():
    assert default_ell(64, 10) == 11 and default_ell(2000, 4) == 45 and default_ell(3, 4) == 3
    with pytest.raises(ValueError):
        SketchSelector(10, 5, 4)
    with pytest.raises(ValueError):
        SketchSelector(10, 2, 4, -1.0)
    with warnings.catch_warnings(record=True) as seen:
        warnings.simplefilter("always")
        SketchSelector(10, 4, 4)
        assert seen
    state = SketchState(6, 4)
    state.absorb(np.zeros((6, 0)))
    assert not state.b.any()
    with pytest.raises(ValueError):
        state.absorb(np.zeros((5, 1)))
    state.absorb(np.eye(6)[:, :2])
    assert np.allclose(state.b @ state.b.T, np.diag([1, 1, 0, 0, 0, 0]))
    assert (state.weights(4, 0.0) <= 1).all()  # a dead direction gives zero, not a division by zero
    assert np.allclose(state.residual(np.eye(6)[:, 4:]), 1)
    assert RelativeAlpha(3).at(2.0) == 16


def test_published_row_form():
    z = low_rank().T
    for q in (10, 20):
        kept = row_sketch(z, q)
        gap = np.linalg.eigvalsh(z.T @ z - kept.T @ kept)
        assert gap.min() > -1e-8 and gap.max() <= 2 * (z**2).sum() / q
        k = 4
        s = np.linalg.svd(kept, compute_uv=False)
        tail = (np.linalg.svd(z, compute_uv=False)[k:] ** 2).sum()
        assert (z**2).sum() - (s[:k] ** 2).sum() <= q / (q - k) * tail * 2 + 1e-8


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 12), max_size=200), st.integers(1, 6))
def test_frequent_items(items, counters):
    kept = frequent_items(items, counters)
    for x in set(items):
        true = items.count(x)
        assert true - len(items) / (counters + 1) <= kept.get(x, 0) <= true


def test_ridge_and_lasso():
    y = low_rank(noise=0.2)
    g = y @ y.T
    u, values = eig_descending(g)
    u, s = thin(u, np.sqrt(values), 4)
    v = y.T @ u / s
    assert np.allclose(ridge_from_svd(u, s, 3.0), regression.ridge_normal(g, y @ v, 3.0), atol=1e-9)
    q = (y @ v)[:, 0]
    for alpha in (0.01, 0.2, 1.0):
        x = regression.lasso_cd(g, q, alpha, tol=1e-12, most_sweeps=20000)
        assert regression.lasso_kkt(g, q, alpha, x) < 1e-4
    tiny = regression.lasso_cd(g, q, 1e-9, most_sweeps=20000, tol=1e-12)
    assert np.allclose(g @ tiny, q, atol=1e-3)
    capped = regression.lars_path(g, q, 6)
    assert 1 <= (capped != 0).sum() <= 6
    level = 2 * np.abs(q - g @ capped)[capped != 0].max()
    assert np.allclose(capped, regression.lasso_cd(g, q, level, most_sweeps=20000, tol=1e-13), atol=1e-4)


def test_orthogonal_design():
    q = np.random.default_rng(0).standard_normal(12)
    x = regression.lasso_cd(np.eye(12), q, 0.8)
    assert np.allclose(x, np.sign(q) * np.maximum(np.abs(q) - 0.4, 0))
    assert np.allclose(regression.ridge_normal(np.eye(12), q[:, None], 0.8)[:, 0], q / 1.8)
    n = (x != 0).sum()
    assert (np.argsort(-np.abs(x))[:n] == np.argsort(-np.abs(q))[:n]).all()


def test_error_chain_and_bounds():
    y = low_rank(noise=0.1)
    u, values = eig_descending(y @ y.T)
    s_all = np.sqrt(np.maximum(values, 0))
    u, s = thin(u, s_all, 3)
    state = SketchState(40, 15)
    for part in steps(y, 50):
        state.absorb(part)
    chain = measures.error_chain(u, s, state.u[:, :3], state.sigma[:3], 8 * s[-1])
    assert chain["weights"] <= chain["coefficients"] + 1e-12 <= chain["split"] + 2e-12 <= chain["bound"] + 3e-12
    d, bound = measures.d_error(s, state.sigma[:3], 8 * s[-1])
    assert d <= bound
    terms = measures.spectrum_terms(s_all, state.sigma, 3, 15, 8 * s[-1], 40)
    assert terms["kappa"] >= 1 and terms["gamma_a"] >= 1 and terms["gamma_b"] > 1 and terms["d_bound"] >= d
    error = measures.sketch_error(y @ y.T, state, 3)
    assert error["least"] > -1e-8 and error["error"] <= min(error["taken"], error["energy_bound"], error["tail_bound"]) + 1e-8
    assert is_psd(y @ y.T) and precedes(state.b @ state.b.T, y @ y.T, 1e-7)


def test_nmi():
    a = np.array([0, 0, 1, 1, 2, 2])
    assert measures.local_nmi(a, np.array([5, 5, 9, 9, 7, 7])) == pytest.approx(1)
    assert measures.local_nmi(a, np.zeros(6)) == 0
    b = np.array([0, 1, 1, 1, 2, 0])
    for norm in ("max", "min", "mean", "sqrt"):
        assert measures.local_nmi(a, b, norm) == pytest.approx(measures.local_nmi(b, a, norm))


def test_kernel_error_falls_with_dimension():
    y = low_rank(40, 10)
    exact = np.exp(-np.maximum(2 - 2 * y.T @ y, 0) / (2 * 0.5))
    errors = [np.abs(z.T @ z - exact).mean() for d in (100, 1600) for z in [RandomFourier(10, d, 0.5, seed=1).local(y)]]
    assert errors[1] < errors[0] / 2.5
    assert np.array_equal(RandomFourier(10, 50, seed=4).basis, RandomFourier(10, 50, seed=4).basis)


def test_coreset_tree():
    rng = np.random.default_rng(0)
    centres = rng.standard_normal((4, 8)) * 6
    y = centres[rng.integers(0, 4, 4000)] + rng.standard_normal((4000, 8))
    tree = baselines.CoresetKMeans(4, 200)
    for i in range(0, 4000, 500):
        tree.update(y[i : i + 500])
    assert tree.coreset()[1].sum() == pytest.approx(4000)
    assert len([x for x in tree.levels if x is not None]) <= 6
    cost = lambda c: ((y[:, None] - c[None]) ** 2).sum(2).min(1).sum()
    assert cost(tree.finalize()) <= 1.3 * baselines.local_kmeans(y, 4)[2]


def test_direction_bound_by_hand():
    """Singular values 2 and 1: kappa 2, norm 2, gap 3, so the root factors are 131 and 9 + 16 * 16 * 16."""
    terms = measures.spectrum_terms(np.array([2.0, 1.0]), np.array([2.0, 1.0, 0.0]), 2, 3, 1.0, 4)
    low = (131.0 * (9.0 + 4096.0)) ** 0.5
    assert abs(terms["u_bound"] - 6.0**0.5 / low) < 1e-12 and abs(terms["u_bound_theorem"] - 3 * 2.0**0.5 / low) < 1e-12


def test_equal_values_at_the_cut_all_count():
    """A step of one-hot points whose third and fourth counts are equal."""
    from streamsel.operators.sketch import RelativeAlpha, SketchState

    counts = np.array([9.0, 4.0, 4.0, 1.0, 16.0, 1.0])
    w = SketchState(6, 5).absorb(np.diag(np.sqrt(counts))).weights(3, RelativeAlpha(3))
    left = counts - 1
    want = np.where(left >= 3, np.sqrt(left) / (left + 8 * np.sqrt(3)), 0)
    assert np.allclose(w, want)
