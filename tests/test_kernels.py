"""Kernels of one window: worked values, identities, optimality."""

from dataclasses import replace

import numpy as np
import pytest

from tailsieve.functions import linalg as L
from tailsieve.operators.subspace import q_limit

RNG = np.random.default_rng(0)
X = RNG.normal(size=(20, 8)) + np.sin(np.arange(20) / 3)[:, None]
G = L.gram(X)


def test_row_shrink_worked_values():
    row = np.array([[5.0, 3, 4]])
    assert np.allclose(L.row_shrink(row, 1, 1), [[5, 2.4, 3.2]])
    assert np.allclose(L.row_shrink(row, 1, 5), [[5, 0, 0]])
    assert np.allclose(L.row_shrink(row, 1, 0), row)


def test_row_shrink_minimises():
    c = RNG.normal(size=(1, 4))
    b = L.row_shrink(c, 1, 0.7)
    cost = lambda z: 0.5 * np.sum((z - c) ** 2) + 0.7 * np.linalg.norm(z[0, 1:])
    assert all(cost(b) <= cost(b + 0.05 * RNG.normal(size=b.shape)) for _ in range(500))


def test_scores_worked_values():
    raw, norm, clear = L.scores(np.array([[9.0, 1, -1], [9, 0, 0], [9, 2, 0]]), 1)
    assert raw.tolist() == [1, 0, 1] and norm.tolist() == [1, 0, 1] and not clear
    assert L.scores(np.zeros((3, 3)), 1)[1].tolist() == [0, 0, 0] and L.scores(np.zeros((3, 3)), 1)[2]


def test_laplacian_is_strict():
    c = np.array([[1, 0.6], [0.6, 1]])
    assert L.laplacian(c, 0.5).tolist() == [[1, -1], [-1, 1]]
    assert not L.laplacian(c, 0.6).any()
    assert L.laplacian(-c, 0.5, mode="absolute").tolist() == [[1, -1], [-1, 1]]


def test_pca_of_two():
    w, v = L.eigen(np.array([[2.0, 1], [1, 2]]))
    assert np.allclose(w, [3, 1]) and np.allclose(np.abs(v), 2**-0.5)
    assert np.allclose(L.scores(v, 1)[1], [1, 1])


def test_gradient_by_differences():
    a, b, lap = L.eigen(G)[1], RNG.normal(size=(8, 8)), L.laplacian(L.correlation(X), 0.2)
    d = L.gradient(G, a, b, 2, 0.5, lap)
    for _ in range(20):
        i, j = RNG.integers(8, size=2)
        e = np.zeros((8, 8))
        e[i, j] = 1e-5
        slope = (L.smooth(G, a, b + e, 2, 0.5, lap) - L.smooth(G, a, b - e, 2, 0.5, lap)) / 2e-5
        assert abs(slope - d[i, j]) < 1e-5 * max(1, abs(slope))


def test_majorizer_lies_above():
    a, at, b = L.eigen(G)[1], RNG.normal(size=(8, 8)), RNG.normal(size=(8, 8))
    bound = np.linalg.eigvalsh(G)[-1]
    assert L.majorizer(L.smooth(G, a, at, 1), L.gradient(G, a, at, 1), at, b, bound) >= L.smooth(G, a, b, 1) - 1e-9


@pytest.mark.parametrize("lam2", [0.0, 2.0])
def test_alternation_is_certified(lam2):
    spec = L.Spec(lam1=4.0, lam2=lam2)
    lap = L.laplacian(L.correlation(X), 0.3)
    assert all(L.certificate(G, L.alternate(G, spec, lap), spec, lap).values())


def test_certificate_refuses_what_is_no_solution():
    spec = L.Spec(lam1=4.0)
    good = L.alternate(G, spec)

    def flags(**change):
        return L.certificate(G, replace(good, **change), spec)

    tail = good.b.copy()
    tail[:, 1:] *= 1.001
    assert not flags(b=RNG.normal(size=good.b.shape))["ok_rows"] and not flags(b=tail)["ok_rows"]
    assert not flags(b=np.hstack((good.b[:, :1], np.zeros((8, 7)))))["ok_rows"]
    assert not flags(a=good.a[:, ::-1])["ok_rows"] and not flags(a=1.01 * good.a)["ok_orthonormal"]
    assert not flags(trace=[1.0, 2.0])["ok_monotone"] and not flags(trace=[])["ok_monotone"]
    one = L.alternate(G, L.Spec(lam1=4.0, max_outer=1))
    assert not L.certificate(G, one, spec)["ok_converged"] and not L.certificate(G, one, spec)["ok_rotation"]


def test_extrapolated_rounds_end_where_plain_ones_end():
    plain = L.alternate(G, L.Spec(lam1=4.0, extrapolate=False, tol=1e-9, max_outer=20_000))
    fast = L.alternate(G, L.Spec(lam1=4.0, tol=1e-9))
    assert plain.converged and fast.converged and len(fast.trace) <= len(plain.trace)
    assert abs(plain.trace[-1] - fast.trace[-1]) < 1e-5 and np.allclose(*(np.linalg.norm(x.b[:, 1:], axis=1) for x in (plain, fast)), atol=2e-3)


def test_penalty_bound():
    for k in (1, 2, 3):
        top, below, above = L.bound_holds(G, k)
        assert top > 0 and below and above


def test_prediction_error_limit():
    """Two tail eigenvalues: moments 3, 5, 9 give h = 0.28; a limit by hand, and no limit without a tail."""
    t1, t2, t3, z = 3.0, 5.0, 9.0, 1.6448536269514722
    h = 1 - 2 * t1 * t3 / (3 * t2**2)
    want = t1 * (z * np.sqrt(2 * t2 * h**2) / t1 + 1 + t2 * h * (h - 1) / t1**2) ** (1 / h)
    assert abs(q_limit(np.array([2.0, 1.0]), z) - want) < 1e-12 and abs(h - 0.28) < 1e-12
    assert q_limit(np.zeros(3), z) == 0.0


def test_baseline_scores_by_hand():
    """Entry-wise sparse loadings fulfil their own optimality; compressed equations of two sources are known."""
    sol = L.entry_sparse(G, 1, 2.0, tol=1e-10, max_outer=400)
    d = G @ (sol.b - sol.a)
    d_last = G @ (L.entry_sparse(G, 1, 2.0, tol=1e-10, max_outer=400).b - sol.a)
    assert np.allclose(d, d_last) and np.abs(d[sol.b == 0]).max() <= 2.0 + 0.1
    part = L.compressed_eigen(np.array([[1.0, 0.6], [0.6, 1.0]]), np.array([0, 1]), 2)
    assert np.allclose(part, np.array([[1, 0.6], [0.6, 1]]) / (np.sqrt(2) * 1.6))


def test_all_clear_bound():
    v = L.eigen(G)[1]
    top = L.lambda_max(G, v, 1)
    one = lambda lam: L.proximal(G, v, v, 1, lam, 0, None, L.Spec(tol=1e-12))[0][:, 1:]
    assert not one(1.02 * top).any() and one(0.98 * top).any()


def test_variants_agree():
    s = L.Spec(lam1=4.0)
    base = L.alternate(G, s)
    assert np.array_equal(base.b, L.alternate(G, L.Spec(lam1=4.0, lam2=0.0), L.laplacian(L.correlation(X), 0.1)).b)
    assert np.allclose(L.alternate(G, L.Spec(lam1=0.0)).b, L.eigen(G)[1], atol=1e-6)
    none = L.alternate(G, L.Spec(lam1=4.0, lam2=2.0), L.laplacian(L.correlation(X), 1.0))
    assert np.allclose(none.b, base.b, atol=1e-6)


def test_order_of_sources_does_not_matter_from_pca():
    fwd = L.scores(L.alternate(G, L.Spec(lam1=4.0, tol=1e-10)).b, 1)[1]
    rev = L.scores(L.alternate(G[::-1, ::-1], L.Spec(lam1=4.0, tol=1e-10)).b, 1)[1]
    assert np.allclose(fwd, rev[::-1], atol=1e-5)


def test_scaling_law():
    one = L.alternate(G, L.Spec(lam1=4.0, tol=1e-10)).b
    nine = L.alternate(9 * G, L.Spec(lam1=36.0, tol=9e-10)).b
    assert np.allclose(one, nine, atol=1e-4)


def test_head_sizes_and_constant_source():
    with pytest.raises(ValueError):
        L.alternate(G, L.Spec(k=8))
    x = X.copy()
    x[:, 3] = 5.0
    c = L.correlation(x)
    assert not L.laplacian(c, 0.1)[3].any()
    assert np.isfinite(L.scores(L.alternate(L.gram(x), L.Spec(lam1=2.0)).b, 1)[1]).all()
    wide = RNG.normal(size=(5, 12))
    assert np.isfinite(L.alternate(L.gram(wide), L.Spec(lam1=1.0)).b).all()


def test_compressed_parts_add_up():
    c = L.correlation(X)
    label = L.clusters(np.abs(c), 3)
    assert np.allclose(L.compressed_eigen(c, label, 3).sum(axis=1), np.abs(L.eigen(np.abs(c))[1][:, 0]))
