"""The tiny recursion, tensor algebra and the theorems behind the rewrites, on numpy."""

import numpy as np
import pytest

from meetwalk.linalg.core import core_fixed_point, core_kron_solve, core_projected, core_squaring, core_weight, spectral_radius, squaring_steps, symmetric_root
from meetwalk.linalg.tensor import stack_columns, tensor, unstack_columns
from meetwalk.methods.pairs_iter import dense_fixed_point, exact_closed_form
from meetwalk.methods.squaring import dense_squaring_local
from meetwalk.params import BudgetExceeded, DivergentCoreError, WalkParams


def random_transition(rng, n):
    a = (rng.random((n, n)) < 0.4).astype(float)
    s = a.sum(axis=0)
    return a / np.where(s, s, 1)


def orthonormal(rng, n, r):
    return np.linalg.qr(rng.standard_normal((n, r)))[0]


@pytest.mark.parametrize("c,eps,turns", [(0.6, 1e-5, 5), (0.8, 1e-5, 6), (0.6, 1e-2, 4), (0.6, 0.9, 0)])
def test_turns(c, eps, turns):
    assert squaring_steps(c, eps) == turns


def test_solvers_agree_and_bound_holds():
    rng = np.random.default_rng(0)
    for _ in range(30):
        k = rng.standard_normal((4, 4))
        k *= 0.9 / spectral_radius(k)
        best = core_kron_solve(k, 0.6)
        got = core_squaring(k, 0.6, 1e-5)
        assert np.abs(got.value - best).max() < 1e-5
        assert got.last_increment < 1e-5
        assert np.abs(core_fixed_point(k, 0.6, 1e-12).value - best).max() < 1e-9


def test_shorter_reading_is_less_exact():
    rng = np.random.default_rng(1)
    k = orthonormal(rng, 5, 5)
    best = core_kron_solve(k, 0.6)
    long, short = core_squaring(k, 0.6, 1e-5), core_squaring(k, 0.6, 1e-5, extra_step=False)
    assert short.turns == 5 and long.turns >= 6
    assert np.abs(long.value - best).max() <= np.abs(short.value - best).max()


def test_divergence_guard():
    k = np.eye(3) * 1.2
    with pytest.raises(DivergentCoreError):
        core_squaring(k, 0.8, 1e-5)
    with pytest.warns(UserWarning):
        assert np.allclose(core_squaring(k, 0.8, 1e-5, on_divergence="kron_solve").value, core_kron_solve(k, 0.8))


def test_theorem_identities():
    rng = np.random.default_rng(2)
    n, r, c = 7, 3, 0.6
    b, v, d = orthonormal(rng, n, r), orthonormal(rng, n, r), np.array([1.2, 0.7, 0.3])
    bb, vv, dd = np.kron(b, b), np.kron(v, v), np.kron(np.diag(d), np.diag(d))
    small = v.T @ b
    assert np.allclose(vv.T @ bb, np.kron(small, small), atol=1e-12)
    assert np.allclose(vv.T @ stack_columns(np.eye(n)), stack_columns(np.eye(r)), atol=1e-12)
    middle = np.linalg.inv(np.linalg.inv(dd) - c * vv.T @ bb)
    step = small * d[None, :]
    assert np.allclose(middle, dd @ np.linalg.inv(np.eye(r * r) - c * np.kron(step, step)), atol=1e-10)
    inner = middle @ stack_columns(np.eye(r))
    w = core_weight(d, core_kron_solve(step, c))
    assert np.allclose(inner, stack_columns(w), atol=1e-10)
    assert np.allclose(unstack_columns(bb @ inner, n), b @ w @ b.T, atol=1e-10)


def test_projected_form_solves_the_equation_for_any_basis():
    rng = np.random.default_rng(3)
    m = random_transition(rng, 9)
    b = orthonormal(rng, 9, 3)
    y = m @ b
    w = core_projected(y.T @ y, y.T @ b, 0.6, 1e-14).value
    s = np.eye(9) + 0.6 * b @ w @ b.T
    other = m @ b @ b.T
    assert np.abs(s - (0.6 * other.T @ s @ other + np.eye(9))).max() < 1e-12
    root = symmetric_root(w)
    assert np.allclose(root @ root.T, w, atol=1e-12)


def test_projected_equals_paper_form_when_converged():
    rng = np.random.default_rng(4)
    m = random_transition(rng, 8)
    b, d, ct = np.linalg.svd(m.T)
    b, d, v = b[:, :4], d[:4], ct[:4].T
    y = m @ b
    w = core_weight(d, core_squaring((v.T @ b) * d[None, :], 0.6, 1e-14).value)
    assert np.allclose(w, core_projected(y.T @ y, y.T @ b, 0.6, 1e-14).value, atol=1e-12)


def test_invariants_of_exact_scores():
    rng = np.random.default_rng(5)
    for c in (0.3, 0.6, 0.75):
        m = random_transition(rng, 8)
        s = exact_closed_form(m, c)
        assert np.allclose(s, s.T) and (s >= -1e-12).all()
        d = np.diag(s)
        assert (d >= 1 - 1e-12).all() and (d <= 1 / (1 - c) + 1e-12).all()
        assert (s**2 <= np.outer(d, d) + 1e-12).all()
        off = s - np.diag(d)
        assert (d > off.max(axis=1)).all()
        assert np.allclose(s, c * m.T @ s @ m + np.eye(8))
        empty = m.sum(axis=0) == 0
        assert np.allclose(s[empty], np.eye(8)[empty])
        assert np.abs(dense_squaring_local(m, c, 7) - s).max() < 1e-9
        assert np.abs(dense_fixed_point(m, c, 120) - s).max() < 1e-9


def test_scaled_score_is_a_multiple():
    m = random_transition(np.random.default_rng(6), 6)
    s = exact_closed_form(m, 0.6)
    scaled = 0.4 * s
    assert np.allclose(scaled, 0.6 * m.T @ scaled @ m + 0.4 * np.eye(6))


def test_budget_and_parameters():
    with pytest.raises(BudgetExceeded):
        tensor(np.ones((100, 100)), np.ones((100, 100)), max_cells=1e6)
    for bad in ({"c": 1.0}, {"c": 0.0}, {"r": 0}, {"eps": 2.0}):
        with pytest.raises(ValueError):
            WalkParams(**bad)
    assert 0.6 ** (WalkParams().exact_steps(1e-10) + 1) / 0.4 <= 1e-10
