"""The dual problem that classification, regression and one-class models share.

Minimise ``beta' Q beta / 2 + p' beta`` subject to ``0 <= beta <= upper`` and
``signs' beta = total``, with ``Q[t, u] = signs[t] signs[u] K(row t, row u)``. Every
function here runs inside one task on a bounded sample and needs NumPy only.
"""

from __future__ import annotations

from collections import OrderedDict
from dataclasses import dataclass, field

import numpy as np


@dataclass
class Kernel:
    """A kernel and a count of its evaluations."""

    kind: str = "gaussian"
    sigma: float = 1.0
    evaluations: int = 0

    def block(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        self.evaluations += len(a) * len(b)
        dots = a @ b.T
        if self.kind == "linear":
            return dots
        if self.kind == "polynomial":
            return (dots + 1.0) ** 2
        if self.kind == "sigmoid":
            return np.tanh(dots)
        far = (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * dots
        return np.exp(-np.maximum(far, 0.0) / (2 * self.sigma**2))


class RowCache:
    """Kernel rows within a byte budget, the least recently used going first."""

    def __init__(self, kernel: Kernel, x: np.ndarray, bytes_: int = 40 << 20):
        self.kernel, self.x = kernel, x
        self.most = max(2, bytes_ // (8 * max(1, len(x))))
        self.rows: OrderedDict[int, np.ndarray] = OrderedDict()
        self.hits = self.misses = 0

    def get(self, at: np.ndarray) -> np.ndarray:
        missing = [int(i) for i in dict.fromkeys(at.tolist()) if i not in self.rows]
        self.hits += len(at) - len(missing)
        self.misses += len(missing)
        fresh = dict(zip(missing, self.kernel.block(self.x[missing], self.x), strict=True)) if missing else {}
        out = np.stack([fresh[int(i)] if int(i) in fresh else self.rows[int(i)] for i in at]) if len(at) else np.zeros((0, len(self.x)))
        for i in at.tolist():
            if i in self.rows:
                self.rows.move_to_end(i)
        for i, row in fresh.items():
            self.rows[i] = row
        while len(self.rows) > self.most:
            self.rows.popitem(last=False)
        return out


def working_set_size(n: int, kernel: str, cache_bytes: int = 40 << 20, fixed: int = 200) -> int:
    """Linear models: fixed; others: as many rows as have kernel rows in the cache (at least 2, at most n)."""
    return min(n, fixed if kernel == "linear" else max(2, cache_bytes // (8 * max(1, n))))


@dataclass
class Dual:
    x: np.ndarray
    rows: np.ndarray
    signs: np.ndarray
    p: np.ndarray
    upper: np.ndarray
    total: float = 0.0
    start: np.ndarray | None = None

    def __post_init__(self):
        if self.start is None:
            self.start = np.zeros(len(self.p))


def binary(x: np.ndarray, y: np.ndarray, c: float, weights: dict[int, float] | None = None) -> Dual:
    """Labels -1 and 1; a label's weight scales its records' bound."""
    y = y.astype(float)
    w = np.array([(weights or {}).get(int(v), 1.0) for v in y])
    return Dual(x, np.arange(len(y)), y, -np.ones(len(y)), c * w)


def regression(x: np.ndarray, y: np.ndarray, c: float, epsilon: float) -> Dual:
    n = len(y)
    both = np.concatenate([np.arange(n), np.arange(n)])
    return Dual(x, both, np.concatenate([np.ones(n), -np.ones(n)]), np.concatenate([epsilon - y, epsilon + y]), np.full(2 * n, c))


def one_class(x: np.ndarray, c: float, copies: np.ndarray | None = None) -> Dual:
    """Multipliers in [0, c] that sum to one; c is raised to 1/n at least. A row that stands for ``copies`` equal ones has their joint bound."""
    m = np.ones(len(x)) if copies is None else copies.astype(float)
    c = min(1.0, max(c, 1.0 / m.sum()))
    upper = np.minimum(1.0, c * m)
    before = np.cumsum(upper) - upper
    start = np.clip(1.0 - before, 0.0, upper)
    return Dual(x, np.arange(len(x)), np.ones(len(x)), np.zeros(len(x)), upper, 1.0, start)


@dataclass
class Solution:
    beta: np.ndarray
    bias: float
    margins: np.ndarray
    rounds: int = 0
    swaps: int = 0
    objective: float = 0.0
    trace: list[dict] = field(default_factory=list)


def _pairs(k: np.ndarray, s: np.ndarray, p: np.ndarray, upper: np.ndarray, beta: np.ndarray, tol: float, most: int) -> tuple[np.ndarray, int]:
    """Two-variable steps on a kernel block until no pair violates by ``tol``; beta is changed in place."""
    diag = np.diag(k).copy()
    grad = s * (k @ (beta * s)) + p
    eps = 1e-10 * np.maximum(upper, 1e-12)
    steps = 0
    while steps < most:
        can_rise = np.where(s > 0, beta < upper - eps, beta > eps)
        can_fall = np.where(s > 0, beta > eps, beta < upper - eps)
        score = -s * grad
        up = np.where(can_rise, score, -np.inf)
        i = int(np.argmax(up))
        low = np.where(can_fall, score, np.inf)
        if not np.isfinite(up[i]) or up[i] - low.min() < tol:
            break
        gap = up[i] - score
        curve = np.maximum(diag[i] + diag - 2 * k[i], 1e-12)
        gain = np.where(can_fall & (gap > 0), gap * gap / curve, -np.inf)
        j = int(np.argmax(gain))
        step = gap[j] / curve[j]
        room_i = upper[i] - beta[i] if s[i] > 0 else beta[i]
        room_j = beta[j] if s[j] > 0 else upper[j] - beta[j]
        step = min(step, room_i, room_j)
        beta[i] += s[i] * step
        beta[j] -= s[j] * step
        grad += s * (k[i] - k[j]) * step
        steps += 1
    np.clip(beta, 0.0, upper, out=beta)
    return beta, steps


def _bias(signs: np.ndarray, grad: np.ndarray, beta: np.ndarray, upper: np.ndarray) -> float:
    eps = 1e-8 * np.maximum(upper, 1e-12)
    free = (beta > eps) & (beta < upper - eps)
    score = -signs * grad
    if free.any():
        return float(score[free].mean())
    rise = np.where(signs > 0, beta < upper - eps, beta > eps)
    fall = np.where(signs > 0, beta > eps, beta < upper - eps)
    top = score[rise].max() if rise.any() else None
    low = score[fall].min() if fall.any() else top
    return float(low if top is None else (top + low) / 2)


def violations(signs: np.ndarray, grad: np.ndarray, beta: np.ndarray, upper: np.ndarray, bias: float) -> np.ndarray:
    """How far each variable is from its optimality condition."""
    e = grad + signs * bias
    eps = 1e-8 * np.maximum(upper, 1e-12)
    return np.where(beta <= eps, np.maximum(0.0, -e), np.where(beta >= upper - eps, np.maximum(0.0, e), np.abs(e)))


def retained(beta: np.ndarray, upper: np.ndarray, old: np.ndarray, most: int) -> np.ndarray:
    """Members that stay in the working set: unbounded support vectors first, then bounded ones."""
    eps = 1e-8 * np.maximum(upper[old], 1e-12)
    free = (beta[old] > eps) & (beta[old] < upper[old] - eps)
    rank = np.where(free, 0, np.where(beta[old] > eps, 1, 2))
    return old[np.argsort(rank, kind="stable")][:most]


def selected(viol: np.ndarray, taken: np.ndarray, need: int, start: int, tol: float) -> np.ndarray:
    """Sort-free choice: from ``start``, wrapping around, worse than the mean first, then any violator."""
    n = len(viol)
    order = np.roll(np.arange(n), -start)
    open_ = ~taken[order]
    first = order[open_ & (viol[order] > max(viol.mean(), tol))][:need]
    if len(first) < need:
        more = order[open_ & (viol[order] > tol)]
        first = np.concatenate([first, more[~np.isin(more, first)][: need - len(first)]])
    return first


def selected_top(viol: np.ndarray, taken: np.ndarray, need: int, tol: float) -> np.ndarray:
    """The usual choice: rank all candidates and take the worst."""
    order = np.argsort(-viol, kind="stable")
    return order[~taken[order] & (viol[order] > tol)][:need]


def decompose(
    dual: Dual, kernel: Kernel, tol: float = 1e-3, size: int | None = None, choice: str = "smooth", cache_bytes: int = 40 << 20,
    shrink_after: int | None = 5, seed: int = 1, most_rounds: int = 2000,
) -> Solution:
    """Optimise working sets of ``size`` variables until all of them meet the conditions.

    ``shrink_after``: rounds after which a variable that stays satisfied at a bound is set
    aside; when the rest has converged all come back and are checked again.
    """
    n = len(dual.p)
    size = size or max(2, working_set_size(len(dual.x), kernel.kind, cache_bytes))
    cache = RowCache(kernel, dual.x, cache_bytes)
    beta, signs, upper = dual.start.copy(), dual.signs, dual.upper
    plain = np.zeros(len(dual.x))
    used = np.flatnonzero(beta)
    for part in np.array_split(used, max(1, len(used) // 256)):
        if len(part):
            plain += (beta[part] * signs[part]) @ cache.get(dual.rows[part])
    active, streak, swaps, trace = np.ones(n, bool), np.zeros(n, int), 0, []
    work = np.zeros(0, int)
    rng = np.random.default_rng(seed)
    for rounds in range(most_rounds):  # noqa: B007
        grad = signs * plain[dual.rows] + dual.p
        bias = _bias(signs, grad, beta, upper)
        viol = violations(signs, grad, beta, upper, bias)
        trace.append({"round": rounds, "active": int(active.sum()), "mean": float(viol[active].mean()), "max": float(viol[active].max()), "objective": float(0.5 * beta @ (grad + dual.p))})
        if viol[active].max() <= tol:
            if active.all():
                break
            active[:], streak[:] = True, 0
            continue
        if shrink_after:
            bound = (beta <= 0) | (beta >= upper)
            streak = np.where(bound & (viol <= tol), streak + 1, 0)
            active &= ~((streak >= shrink_after) & (streak < 1_000_000))
        taken = np.zeros(n, bool)
        stay = retained(beta, upper, work, size // 2)
        taken[stay] = True
        masked = np.where(active, viol, 0.0)
        pick = selected_top if choice == "top" else None
        # the worst pair of either side is always a member, so every round lowers the objective
        score = -signs * grad
        rise = np.flatnonzero(active & np.where(signs > 0, beta < upper, beta > 0))
        fall = np.flatnonzero(active & np.where(signs > 0, beta > 0, beta < upper))
        worst = [rise[np.argmax(score[rise])]] if len(rise) else []
        worst += [fall[np.argmin(score[fall])]] if len(fall) else []
        worst = [i for i in dict.fromkeys(worst) if not taken[i]]
        taken[worst] = True
        need = max(0, size - len(stay) - len(worst))
        fresh = pick(masked, taken, need, tol) if pick else selected(masked, taken, need, int(rng.integers(n)), tol)
        swaps += len(fresh) + len(worst)
        work = np.concatenate([stay, worst, fresh]).astype(int)
        rows = dual.rows[work]
        block = cache.get(rows)
        k = block[:, rows]
        old = beta[work].copy()
        outside = dual.p[work] + signs[work] * (plain[rows] - k @ (old * signs[work]))
        new, _ = _pairs(k, signs[work], outside, upper[work], old.copy(), tol / 2, 20 * len(work) + 2000)
        plain += ((new - old) * signs[work]) @ block
        beta[work] = new
    grad = signs * plain[dual.rows] + dual.p
    bias = _bias(signs, grad, beta, upper)
    return Solution(beta, bias, plain + bias, rounds + 1, swaps, float(0.5 * beta @ (grad + dual.p)), trace)


def active_learning(x: np.ndarray, y: np.ndarray, c: float, kernel: Kernel, most: int = 500, first: int = 20, tol: float = 1e-2, weights: dict[int, float] | None = None, batch: int = 1) -> Solution:
    """Grow a small model from a pool: add the record nearest to the boundary, refine, repeat.

    Stops when no pool record violates its condition or ``most`` records are in the model.
    """
    n = len(y)
    dual = binary(x, y, c, weights)
    inside = np.zeros(n, bool)
    for label in (-1, 1):
        inside[np.flatnonzero(y == label)[:first]] = True
    members = np.flatnonzero(inside)
    columns = kernel.block(x[members], x)
    beta = np.zeros(n)
    rounds, trace = 0, []
    while True:
        k = columns[:, members]
        s = dual.signs[members]
        local, _ = _pairs(k, s, dual.p[members], dual.upper[members], beta[members].copy(), tol / 2, 20 * len(members) + 2000)
        beta[members] = local
        plain = (local * s) @ columns
        grad = dual.signs * plain + dual.p
        bias = _bias(s, grad[members], local, dual.upper[members])
        margins = plain + bias
        viol = violations(dual.signs, grad, beta, dual.upper, bias)
        rounds += 1
        trace.append({"round": rounds, "members": len(members), "sv": int((beta > 0).sum()), "max": float(viol.max())})
        room = most - len(members)
        open_ = np.flatnonzero(~inside & (viol > tol))
        if not len(open_) or room <= 0:
            break
        nearest = open_[np.argsort(np.abs(margins[open_]), kind="stable")][: min(batch, room)]
        inside[nearest] = True
        members = np.concatenate([members, nearest])
        columns = np.vstack([columns, kernel.block(x[nearest], x)])
    return Solution(beta, bias, margins, rounds, len(members), float(0.5 * beta @ (grad + dual.p)), trace)


def linear_coordinates(x: np.ndarray, y: np.ndarray, c: float, weights: dict[int, float] | None = None, tol: float = 1e-3, shrink_after: int | None = 5, most: int = 1000, seed: int = 1, bias_scale: float = 1.0) -> tuple[np.ndarray, float, Solution]:
    """Linear model by coordinate steps on its coefficients (no kernel matrix); the bias is a constant attribute.

    Returns (coefficients, bias, solution with the multipliers).
    """
    n = len(y)
    z = np.column_stack([x, np.full(n, bias_scale)]) * y[:, None]
    upper = c * np.array([(weights or {}).get(int(v), 1.0) for v in y])
    norm = np.maximum((z * z).sum(1), 1e-12)
    w, alpha = np.zeros(z.shape[1]), [0.0] * n
    active, streak, seen, trace = np.ones(n, bool), [0] * n, 0, []
    rows, upper, norm = list(z), upper.tolist(), norm.tolist()  # plain numbers: the loop below spends its time on single places
    rng = np.random.default_rng(seed)
    for rounds in range(most):  # noqa: B007
        order = rng.permutation(np.flatnonzero(active))
        worst = 0.0
        for i in order.tolist():
            g = float(rows[i] @ w) - 1.0
            a = alpha[i]
            pg = min(g, 0.0) if a <= 0 else max(g, 0.0) if a >= upper[i] else g
            seen += 1
            if abs(pg) > 1e-12:
                alpha[i] = min(max(a - g / norm[i], 0.0), upper[i])
                w += (alpha[i] - a) * rows[i]
                worst = max(worst, abs(pg))
            if shrink_after:
                calm = abs(pg) <= tol and (alpha[i] <= 0 or alpha[i] >= upper[i])
                streak[i] = streak[i] + 1 if calm else 0
        trace.append({"round": rounds, "active": int(active.sum()), "max": worst})
        if worst <= tol:
            if active.all():
                break
            active[:], streak = True, [0] * n
            continue
        if shrink_after:
            active &= np.array(streak) < shrink_after
            if not active.any():
                active[:], streak = True, [0] * n
    alpha = np.array(alpha)
    bias = float(w[-1] * bias_scale)
    return w[:-1], bias, Solution(alpha, bias, x @ w[:-1] + bias, rounds + 1, seen, float(0.5 * w @ w - alpha.sum()), trace)
