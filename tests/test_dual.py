"""The solvers against closed forms, invariants and each other."""

from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from margin_engine.operators import dual as dl
from margin_engine.operators import estimate as es
from margin_engine.operators import models, prep, sample, tune


def problem(n=300, noise=0.05, seed=0):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, 4))
    y = np.where((x**2).sum(1) < 3.4, 1, -1)
    y[rng.random(n) < noise] *= -1
    return x, y


def test_hard_margin_in_one_dimension():
    x = np.arange(1, 51, dtype=float)[:, None]
    y = np.where(x[:, 0] >= 26, 1, -1)
    s = dl.decompose(dl.binary(x, y, 1e6), dl.Kernel("linear"), tol=1e-6)
    assert ((s.beta * y) @ x)[0] == pytest.approx(2, abs=1e-4) and s.bias == pytest.approx(-51, abs=1e-3)


def test_two_records_any_kernel():
    x, y = np.array([[0.0, 1.0], [1.0, 0.5]]), np.array([1, -1])
    k = dl.Kernel("gaussian", 0.8)
    s = dl.decompose(dl.binary(x, y, 1e6), k, tol=1e-8)
    assert s.beta == pytest.approx([1 / (1 - k.block(x, x)[0, 1])] * 2, rel=1e-5) and s.bias == pytest.approx(0, abs=1e-6)


def test_flattest_line_in_the_tube():
    x = np.linspace(0, 9.99, 100)[:, None]
    s = dl.decompose(dl.regression(x, 900 + 10 * x[:, 0], 1e5, 5.0), dl.Kernel("linear"), tol=1e-5)
    coef = s.beta[:100] - s.beta[100:]
    assert coef @ x[:, 0] == pytest.approx(10 - 10 / 9.99, abs=1e-3)


def test_constant_target_has_no_vectors():
    x, _ = problem(50)
    s = dl.decompose(dl.regression(x, np.full(50, 3.0), 1.0, 0.5), dl.Kernel())
    assert not s.beta.any() and np.abs(s.margins - 3.0).max() <= 0.5 + 1e-6


def test_one_class_limits():
    x, _ = problem(200)
    all_equal = dl.decompose(dl.one_class(x, 1 / 200), dl.Kernel("gaussian", 1.0), tol=1e-6)
    assert np.allclose(all_equal.beta, 1 / 200)
    for eta in (0.02, 0.1, 0.3):
        s = dl.decompose(dl.one_class(x, 1 / (eta * 200)), dl.Kernel("gaussian", 1.0), tol=1e-7)
        assert s.beta.sum() == pytest.approx(1) and (s.margins < -1e-6).mean() <= eta + 1 / 200 and (s.beta > 1e-9).mean() >= eta - 1 / 200


@pytest.mark.parametrize("kw", [{"size": 40}, {"size": 40, "choice": "top"}, {"size": 40, "shrink_after": None}, {"cache_bytes": 20_000, "size": 30}])
def test_every_variant_reaches_the_same_optimum(kw):
    x, y = problem()
    full = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("gaussian", 1.2), tol=1e-4)
    s = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("gaussian", 1.2), tol=1e-4, **kw)
    assert s.objective == pytest.approx(full.objective, rel=1e-4) and s.trace[-1]["max"] <= 1e-4
    assert abs(y @ s.beta) < 1e-8 and (s.beta >= 0).all() and (s.beta <= 1 + 1e-12).all()


def test_projected_gradient_agrees_on_a_small_block():
    x, y = problem(40)
    k = dl.Kernel("gaussian", 1.2)
    q = np.outer(y, y) * k.block(x, x)
    s = dl.decompose(dl.binary(x, y, 1.0), k, tol=1e-6)
    best = 0.5 * s.beta @ q @ s.beta - s.beta.sum()
    b = np.zeros(40)
    for _ in range(20_000):
        g = b - 0.02 * (q @ b - 1)
        lo, hi = -50.0, 50.0  # projection on the box and the plane by bisection
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if y @ np.clip(g - mid * y, 0, 1) > 0 else (lo, mid)
        b = np.clip(g - mid * y, 0, 1)
    assert best <= 0.5 * b @ q @ b - b.sum() + 1e-4


def test_active_learning_is_small_and_close():
    x, y = problem(800)
    full = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("gaussian", 1.2), tol=1e-2)
    act = dl.active_learning(x, y, 1.0, dl.Kernel("gaussian", 1.2), most=150)
    assert (act.beta > 0).sum() <= 150 < (full.beta > 0).sum()
    assert (np.sign(act.margins) == y).mean() > (np.sign(full.margins) == y).mean() - 0.06


def test_linear_path_equals_the_kernel_form():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(200, 3))
    y = np.where(x[:, 0] - x[:, 1] + 0.2 * rng.normal(size=200) > 0, 1, -1)
    w, b, s = dl.linear_coordinates(x, y, 1.0, tol=1e-4, bias_scale=10.0, most=5000)
    k = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("linear"), tol=1e-5)
    assert w == pytest.approx((k.beta * y) @ x, rel=0.02, abs=0.02) and b == pytest.approx(k.bias, abs=0.05)


def test_shrinking_sets_rows_aside_and_brings_them_back():
    x, y = problem(400)
    s = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("gaussian", 1.2), size=30, shrink_after=2)
    active = [t["active"] for t in s.trace]
    assert min(active) < 400 and active[-1] == 400


def test_weights_raise_rare_recall():
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.normal(0, 1, (300, 2)), rng.normal(1.5, 1, (15, 2))])
    y = np.array([-1] * 300 + [1] * 15)
    recall = [(np.sign(dl.decompose(dl.binary(x, y, 1.0, w), dl.Kernel("gaussian", 1.0)).margins)[300:] == 1).mean() for w in (None, {1: 20.0, -1: 1.0})]
    assert recall[1] > recall[0]


def test_working_set_rules():
    viol = np.array([0, 5, 0.1, 0, 4, 0.2, 6, 0])
    none = np.zeros(8, bool)
    assert dl.selected(viol, none, 2, 5, 1e-3).tolist() == [6, 1]  # worse than the mean, from place 5, wrapping around
    assert dl.selected(viol, none, 5, 0, 1e-3).tolist() == [1, 4, 6, 2, 5]
    assert dl.selected_top(viol, none, 2, 1e-3).tolist() == [6, 1]
    kept = dl.retained(np.array([0.0, 0.5, 1.0, 0.7]), np.ones(4), np.arange(4), 2)
    assert kept.tolist() == [1, 3]
    assert dl.working_set_size(10_000, "gaussian", 8 * 10_000 * 50) == 50 and dl.working_set_size(10_000, "linear") == 200


def test_cache_stays_within_its_budget():
    x, _ = problem(100)
    c = dl.RowCache(dl.Kernel(), x, 8 * 100 * 10)
    for i in range(0, 100, 5):
        c.get(np.arange(i, i + 5))
    assert len(c.rows) <= 10
    c.get(np.array([99, 98]))
    assert c.hits == 2


@given(st.dictionaries(st.text("abcdef", min_size=1, max_size=3), st.integers(0, 60), max_size=8), st.integers(0, 150), st.integers(1, 40))
@settings(max_examples=150, deadline=None)
def test_quota_filling(counts, total, cap):
    q = sample.fill_quotas(counts, total, cap)
    assert sum(q.values()) == min(total, sum(min(n, cap) for n in counts.values()))
    assert all(q[k] <= min(n, cap) for k, n in counts.items())
    short = [k for k in q if q[k] < min(counts[k], cap)]
    assert not short or max(q.values(), default=0) <= min(q[k] for k in short) + 1


def test_quota_example():
    assert sample.fill_quotas({"a": 2, "b": 9, "c": 9}, 10) == {"a": 2, "b": 4, "c": 4}


def test_epsilon_search_halves_towards_the_residual():
    x, _ = problem(120)
    y = np.sin(x[:, 0]) + 5
    eps, trace = es.epsilon_search(x[:60], y[:60], x[60:], y[60:], "gaussian", 1.5, 3.0)
    assert len(trace) == 8 and trace[0][1] == pytest.approx(0.01 * y[:60].mean())
    assert all(b[1] == pytest.approx((a[1] + a[2]) / 2) for a, b in zip(trace, trace[1:]))
    assert eps == min(trace, key=lambda t: t[2])[1]
    assert es.epsilon_search(x[:60], -y[:60], x[60:], -y[60:], "gaussian", 1.5, 3.0)[0] > 0


def test_outlier_rate_search_beats_the_fixed_fraction():
    x, _ = problem(300)
    c, share, trace = es.outlier_rate_search(x, 0.1, "gaussian", 1.0)
    assert abs(share - 0.1) <= min(abs(t[2] - 0.1) for t in trace) + 1e-12


def test_sigmoid_orders_probabilities():
    m = np.array([-2, -1, -0.5, 0.5, 1, 2.0])
    a, b = models.fit_sigmoid(m, np.sign(m))
    p = 1 / (1 + np.exp(a * m + b))
    assert a < 0 and (np.diff(p) > 0).all() and p[0] < 0.5 < p[-1]


def test_factorisation_error_never_rises():
    _, _, errors = prep.nmf(np.abs(problem(30)[0]), 2, 60)
    assert all(b <= a + 1e-9 for a, b in zip(errors, errors[1:]))


def test_loo_bounds_hold():
    x, y = problem(40)
    b = tune.loo_bounds(x, y, 1.0, 1.2)
    assert tune.loo_exact(x, y, 1.0, 1.2) <= b["sv_share"] + 1e-9
    c, s, trace = tune.loo_descend(x, y, 1.0, 1.2, 3)
    assert trace[-1] <= trace[0] and c > 0 and s > 0
    assert tune.loo_regression_bound(x, x[:, 0], 1.0, 1.2, 0.1) >= 0.1


def test_degenerate_blocks():
    o = models.Options()
    x = np.zeros((3, 2))
    v, a, b, w, _ = models.solve_block(x, np.array([1.0, 1.0, 1.0]), "binary", o, "gaussian", 1.0, 1.0, 0.0)
    assert len(v) == 0 and b == 1.0
    assert es.kernel_choice(100) == "linear" and es.kernel_choice(99) == "gaussian" and es.sigma_sqrt_d(9) == 3.0
