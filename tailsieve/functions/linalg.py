"""Dense kernels of one window; numpy only.

G is the p x p Gram matrix of a window's panel, A the rotation (orthogonal), B the
loadings. Columns up to k are the head (normal), the rest the tail (abnormal).
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np

#: The final rows are solved to this share of the tolerance.
FINE = 1e-4


def normalise(x: np.ndarray, how: str = "zscore") -> np.ndarray:
    """Each column centred, scaled, rebased or left alone; a constant column becomes 0 where a scale is needed."""
    if how == "none":
        return x
    if how == "rebase":
        first = x[:1]
        return np.divide(x, first, out=np.zeros_like(x), where=first != 0)
    if how == "minmax":
        lo, span = x.min(axis=0), np.ptp(x, axis=0)
        return np.divide(x - lo, span, out=np.zeros_like(x), where=span > 0)
    x = x - x.mean(axis=0)
    if how == "center":
        return x
    sd = x.std(axis=0)
    return np.divide(x, sd, out=np.zeros_like(x), where=sd > 1e-12)


def gram(x: np.ndarray, how: str = "zscore", scale: str = "sum") -> np.ndarray:
    z = normalise(x, how)
    g = z.T @ z
    return g / len(x) if scale == "mean" else g


def correlation(x: np.ndarray) -> np.ndarray:
    """Pairwise correlation; 0 with a constant source."""
    return gram(x, "zscore", "mean")


def eigen(g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Eigenvalues, falling, and vectors with a fixed order among equals and fixed signs."""
    w, v = np.linalg.eigh(g)
    top = np.abs(v).argmax(axis=0)
    order = np.lexsort((top, -np.round(w, 9)))
    w, v = w[order], v[:, order]
    sign = np.sign(v[np.abs(v).argmax(axis=0), np.arange(len(w))])
    return w, v * np.where(sign == 0, 1, sign)


def laplacian(corr: np.ndarray, delta: float, mode: str = "signed", weighting: str = "binary", kind: str = "combinatorial") -> np.ndarray:
    """Degree minus adjacency of the graph of pairs with correlation above delta (strictly)."""
    c = np.abs(corr) if mode == "absolute" else corr
    edge = c > delta
    np.fill_diagonal(edge, False)
    w = np.where(edge, 1.0 if weighting == "binary" else c, 0.0)
    d = w.sum(axis=1)
    lap = np.diag(d) - w
    if kind == "normalized":
        s = np.divide(1, np.sqrt(d), out=np.zeros_like(d), where=d > 0)
        lap = s[:, None] * lap * s[None, :]
    return lap


def row_shrink(c: np.ndarray, k: int, tau: float) -> np.ndarray:
    """Proximal map: head entries pass, a tail row shortens by tau, or vanishes if it is no longer than tau."""
    norm = np.linalg.norm(c[:, k:], axis=1, keepdims=True)
    factor = np.where(norm > tau, 1 - tau / np.where(norm > 0, norm, 1), 0.0)
    return np.hstack((c[:, :k], c[:, k:] * factor))


def smooth(g, a, b, k, lam2=0.0, lap=None) -> float:
    t = b[:, k:]
    value = 0.5 * np.trace(g) - np.sum(a * (g @ b)) + 0.5 * np.sum(b * (g @ b))
    return float(value + (0.5 * lam2 * np.sum(t * (lap @ t)) if lam2 and lap is not None else 0.0))


def objective(g, a, b, k, lam1, lam2=0.0, lap=None) -> float:
    return smooth(g, a, b, k, lam2, lap) + lam1 * float(np.linalg.norm(b[:, k:], axis=1).sum())


def strict_objective(g, b, k, lam1, lam2=0.0, lap=None) -> float:
    """The one-matrix form: the loadings rotate and rebuild the data themselves."""
    return objective(g, b, b, k, lam1, lam2, lap)


def gradient(g, a, b, k, lam2=0.0, lap=None) -> np.ndarray:
    out = g @ (b - a)
    if lam2 and lap is not None:
        out[:, k:] += lam2 * (lap @ b[:, k:])
    return out


def majorizer(f_at: float, grad: np.ndarray, at: np.ndarray, b: np.ndarray, bound: float) -> float:
    """Quadratic upper model of the smooth part around a point."""
    step = b - at
    return f_at + float(np.sum(grad * step)) + 0.5 * bound * float(np.sum(step * step))


def lambda_max(g: np.ndarray, a: np.ndarray, k: int) -> float:
    """Penalty from which on all tail rows vanish for this rotation."""
    return float(np.linalg.norm(g @ a[:, k:], axis=1).max()) if a.shape[1] > k else 0.0


def bound_holds(g: np.ndarray, k: int) -> tuple[float, bool, bool]:
    """The all-clear penalty for the PCA start; whether a row survives just below it, and none just above."""
    _, v = eigen(g)
    top = lambda_max(g, v, k)
    rows = lambda lam: proximal(g, v, v, k, lam, 0.0, None, Spec(k=k, tol=1e-12, max_inner=5000))[0][:, k:]
    return top, bool(np.abs(rows(0.98 * top)).max() > 0), not np.abs(rows(1.02 * top)).any()


def proximal(g, a, b, k, lam1, lam2, lap, spec) -> tuple[np.ndarray, int, int]:
    """Minimises over B for fixed A; (B, steps, doublings of the bound).

    The head has its optimum at A's head. The tail moves by proximal gradient steps from
    an extrapolated point; the bound doubles until the quadratic model lies above.
    """
    head, tail = a[:, :k], a[:, k:]
    t_old = t = b[:, k:].copy()
    curve = g + lam2 * lap if lam2 and lap is not None else g
    linear = g @ tail
    half = lambda x: 0.5 * float(np.sum(x * (curve @ x))) - float(np.sum(linear * x))
    lipschitz = max(float(np.linalg.eigvalsh(curve)[-1]), 1e-12)
    bound = lipschitz if spec.step == "fixed" else spec.bound
    theta = theta_old = 1.0
    last, doublings = np.inf, 0
    for n in range(1, spec.max_inner + 1):
        y = t + ((theta_old - 1) / theta) * (t - t_old) if spec.accelerate else t
        d = curve @ y - linear
        f_y = half(y)
        while True:
            new = row_shrink(y - d / bound, 0, lam1 / bound)
            if spec.step == "fixed" or bound >= lipschitz or half(new) <= majorizer(f_y, d, y, new, bound) + 1e-12:
                break
            bound *= 2
            doublings += 1
        t_old, t = t, new
        theta_old, theta = theta, (1 + np.sqrt(1 + 4 * theta * theta)) / 2
        value = half(t) + lam1 * float(np.linalg.norm(t, axis=1).sum())
        if abs(last - value) < spec.tol:
            break
        last = value
    return np.hstack((head, t)), n, doublings


def rotation(g: np.ndarray, b: np.ndarray, before: np.ndarray) -> np.ndarray:
    """The orthogonal A that fits best: the polar factor of G B; where that is not unique, nearest to the one before."""
    u, s, vt = np.linalg.svd(g @ b)
    full = s > 1e-12 * max(s[0], 1e-300)
    if full.all():
        return u @ vt
    u0, v0 = u[:, ~full], vt[~full].T
    x, _, yt = np.linalg.svd(u0.T @ before @ v0)
    return u[:, full] @ vt[full] + u0 @ (x @ yt) @ v0.T


@dataclass(frozen=True)
class Spec:
    k: int = 1
    lam1: float = 4.0
    lam2: float = 0.0
    delta: float = 0.6
    init: str = "pca"
    freeze_head: bool = False
    accelerate: bool = True
    step: str = "search"
    bound: float = 1.0
    tol: float = 1e-5
    max_inner: int = 500
    max_outer: int = 300
    extrapolate: bool = True
    polish: bool = True
    corr_mode: str = "signed"
    weighting: str = "binary"
    kind: str = "combinatorial"
    normalize: str = "zscore"
    gram_scale: str = "sum"
    norm: str = "l1"


@dataclass
class Solution:
    a: np.ndarray
    b: np.ndarray
    trace: list = field(default_factory=list)
    inner: int = 0
    doublings: int = 0
    converged: bool = False
    head_cosine: float = 1.0


def _frozen(new: np.ndarray, head: np.ndarray) -> np.ndarray:
    """The rotation with its head replaced and its tail orthonormal beside it."""
    k = head.shape[1]
    rest = new[:, k:] - head @ (head.T @ new[:, k:])
    u, _, wt = np.linalg.svd(rest, full_matrices=False)
    return np.hstack((head, u @ wt))


def alternate(g: np.ndarray, spec: Spec, lap: np.ndarray | None = None) -> Solution:
    """B for fixed A, A for fixed B, until the objective settles; lam2 = 0 leaves the graph out.

    Rounds of plain alternation get slow where two sources compete, so after each round
    the rotation is also moved on along its last change, back onto the orthogonal group;
    that point counts only if its objective is lower, so the trace never rises. In the end
    B is solved once more, finely, for the rotation that is returned.
    """
    p = len(g)
    if not 0 <= spec.k < p:
        raise ValueError(f"k must be from 0 to {p - 1}")
    _, v = eigen(g)
    a = v.copy() if spec.init == "pca" else np.eye(p)
    out = Solution(a, a.copy())
    lam2 = spec.lam2 if lap is not None else 0.0
    k, last = spec.k, np.inf
    if spec.init == "pca" and spec.lam1 >= lambda_max(g, a, k) and not lam2:
        out.b[:, k:] = 0  # nothing can survive: known without iterating

    def one_round(a, b):
        b, n, d = proximal(g, a, b, k, spec.lam1, lam2, lap, spec)
        out.inner, out.doublings = out.inner + n, out.doublings + d
        new = rotation(g, b, a)
        if spec.freeze_head and k:
            new = _frozen(new, v[:, :k])
        return new, b, objective(g, new, b, k, spec.lam1, lam2, lap)

    before, reach = None, 1.0
    for _ in range(spec.max_outer):
        new, b, value = one_round(out.a, out.b)
        if spec.freeze_head and value > (out.trace[-1] if out.trace else np.inf) + 1e-9:
            break
        settled = abs(last - value) < spec.tol
        out.a, out.b, last = new, b, value
        if spec.extrapolate and not spec.freeze_head and not settled:
            if before is not None:
                u, _, vt = np.linalg.svd(new + reach * (new - before))
                far, far_b, far_value = one_round(u @ vt, b)
                if far_value < value:
                    out.a, out.b, last, reach = far, far_b, far_value, min(1.5 * reach + 0.5, 50.0)
                else:
                    reach /= 4
            before = new
        out.trace.append(last)
        if settled:
            out.converged = True
            break
    if not spec.polish:
        return out
    fine = replace(spec, tol=FINE * spec.tol, max_inner=40 * spec.max_inner, step="fixed", accelerate=True)
    out.b, n, _ = proximal(g, out.a, out.b, k, spec.lam1, lam2, lap, fine)
    out.inner += n
    out.trace.append(objective(g, out.a, out.b, k, spec.lam1, lam2, lap))
    if k:
        out.head_cosine = float(abs(out.a[:, 0] @ v[:, 0]))
    return out


def certificate(g, sol: Solution, spec: Spec, lap=None) -> dict[str, bool]:
    """Whether a solution, as it is, fulfils what defines one.

    Its rows are optimal for its rotation (head equal, a zero tail row within the penalty,
    any other one balanced by it), the rotation is orthonormal and no other one lowers the
    objective, the objective never rose, and the alternation ended by settling.
    """
    k, lam2 = spec.k, spec.lam2 if lap is not None else 0.0
    d = gradient(g, sol.a, sol.b, k, lam2, lap)[:, k:]
    tail = sol.b[:, k:]
    norm = np.linalg.norm(tail, axis=1)
    curve = g + lam2 * lap if lam2 else g
    # a step of the method that gains less than the tolerance has a gradient of about this length at most
    eps = 10 * float(np.sqrt(2 * max(np.linalg.eigvalsh(curve)[-1], 1e-12) * FINE * spec.tol)) + 1e-9
    unit = np.divide(tail, norm[:, None], out=np.zeros_like(d), where=norm[:, None] > 0)
    kept, zero = np.linalg.norm(d + spec.lam1 * unit, axis=1) <= eps, np.linalg.norm(d, axis=1) <= spec.lam1 + eps
    here = objective(g, sol.a, sol.b, k, spec.lam1, lam2, lap)
    turned = objective(g, rotation(g, sol.b, sol.a), sol.b, k, spec.lam1, lam2, lap)
    return {
        "ok_orthonormal": bool(np.allclose(sol.a.T @ sol.a, np.eye(len(g)), atol=1e-9)),
        "ok_rows": bool(np.where(norm > 0, kept, zero).all() and np.allclose(sol.b[:, :k], sol.a[:, :k], atol=1e-9)),
        "ok_rotation": bool(here - turned <= 100 * spec.tol),
        "ok_monotone": bool(len(sol.trace) > 0 and np.all(np.diff(sol.trace) <= 1e-9)),
        "ok_converged": bool(sol.converged),
    }


def entry_sparse(g, k, lam1, ridge=0.0, tol=1e-5, max_inner=500, max_outer=100) -> Solution:
    """The same alternation with every entry shrunk by itself (no shared rows, no head)."""
    _, v = eigen(g)
    out = Solution(v.copy(), v.copy())
    bound = max(float(np.linalg.eigvalsh(g)[-1]), 1e-12) + ridge
    last = np.inf
    for _ in range(max_outer):
        b, before, inner_last = out.b, out.b, np.inf
        theta = theta_old = 1.0
        for _ in range(max_inner):
            y = b + ((theta_old - 1) / theta) * (b - before)
            z = y - (g @ (y - out.a) + ridge * y) / bound
            before, b = b, np.sign(z) * np.maximum(np.abs(z) - lam1 / bound, 0)
            theta_old, theta = theta, (1 + np.sqrt(1 + 4 * theta * theta)) / 2
            value = smooth(g, out.a, b, k) + lam1 * np.abs(b).sum() + 0.5 * ridge * np.sum(b * b)
            out.inner += 1
            if abs(inner_last - value) < tol:
                break
            inner_last = value
        out.b, out.a = b, rotation(g, b, out.a)
        out.trace.append(smooth(g, out.a, b, k) + lam1 * np.abs(b).sum() + 0.5 * ridge * np.sum(b * b))
        if abs(last - out.trace[-1]) < tol:
            out.converged = True
            break
        last = out.trace[-1]
    return out


def scores(b: np.ndarray, k: int, norm: str = "l1") -> tuple[np.ndarray, np.ndarray, bool]:
    """Raw score per source (tail row length over its entries), the share of the largest, and whether all are 0."""
    tail = b[:, k:]
    raw = (np.abs(tail).sum(axis=1) if norm == "l1" else np.linalg.norm(tail, axis=1)) / tail.shape[1]
    top = raw.max()
    return raw, raw / top if top > 1e-12 else np.zeros_like(raw), bool(top <= 1e-12)


def clusters(rows: np.ndarray, c: int, rounds: int = 20) -> np.ndarray:
    """k-means labels from a farthest-point start; no randomness."""
    c = min(c, len(rows))
    centre = [int(np.linalg.norm(rows - rows.mean(axis=0), axis=1).argmax())]
    far = np.linalg.norm(rows - rows[centre[0]], axis=1)
    while len(centre) < c:
        centre.append(int(far.argmax()))
        far = np.minimum(far, np.linalg.norm(rows - rows[centre[-1]], axis=1))
    mid = rows[centre]
    for _ in range(rounds):
        label = np.linalg.norm(rows[:, None] - mid[None], axis=2).argmin(axis=1)
        new = np.array([rows[label == i].mean(axis=0) if (label == i).any() else mid[i] for i in range(c)])
        if np.allclose(new, mid):
            break
        mid = new
    return label


def compressed_eigen(corr: np.ndarray, label: np.ndarray, c: int) -> np.ndarray:
    """For each source its eigen equation of the leading eigenpair of |corr|, summed per cluster; rows add to the eigenvector."""
    w = np.abs(corr)
    value, vec = eigen(w)
    u = np.abs(vec[:, 0])
    part = w * u[None, :] / value[0]
    return np.stack([part[:, label == i].sum(axis=1) for i in range(c)], axis=1)
