"""Worked examples, brute force and invariants of the NumPy kernels."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from autok.functions import stats
from autok.operators import kdtree as kt
from autok.operators import kmeans as km
from autok.operators import merge as mg
from autok.operators import splitting as sp
from autok.operators.boxes import Boxes, Criteria


def boxes_of(x, label):
    rows = []
    for j in np.unique(label):
        p = x[label == j]
        rows.append({"n": len(p), "g": p.mean(axis=0), "mins": p.min(axis=0), "maxes": p.max(axis=0), "sse": ((p - p.mean(axis=0)) ** 2).sum(), "j": int(j)})
    return Boxes.of(rows, lambda r: ((1, r["j"]),))


def test_union_error_example():
    b = boxes_of(np.array([[0.0], [2], [4], [6]]), np.array([0, 0, 1, 1]))
    m = b.merged()
    assert m.g[0, 0] == 3 and m.sse[0] == 20


def test_leaf_cap_example():
    for w, cap in ((4, 12.5), (8, math.sqrt(50)), (100, math.sqrt(50))):
        assert sp.leaf_cap(50, w) == pytest.approx(cap) == pytest.approx(max(math.sqrt(50), 50 / w))


def test_apd_and_min_dist_examples():
    b = Boxes.of([{"n": 1, "g": g, "mins": g, "maxes": g, "sse": 0} for g in ((0, 0), (3, 4), (0, 8))], lambda r: ())
    assert b.apd() == 6
    b = Boxes.of([{"n": 1, "g": m, "mins": m, "maxes": (m[0] + 1, m[1] + 1), "sse": 0} for m in ((0, 0), (4, 5), (1, 1), (0.2, 0.2))], lambda r: ())
    assert b.min_dist(0).tolist() == [0, 5, 0, 0]


def test_adapted_limit_example():
    assert mg.adapt_th_evo(0.30, 50, 40) == pytest.approx(0.05)
    assert mg.adapt_th_evo(0.30, 50, 100) == 0.30
    assert mg.adapt_th_evo(0.30, 50, 100, "equation") == pytest.approx(0.80)
    assert mg.adapt_th_evo(0.30, 50, 40, "off") == 0.30


def test_small_box_limit():
    b = Boxes.of([{"n": n, "g": (0,), "mins": (0,), "maxes": (1,), "sse": 0} for n in (99, 100)], lambda r: ())
    assert mg.small(b, 10_000).tolist() == [True, False]


def test_log_phi_against_erfc():
    z = np.linspace(-12, 12, 401)
    exact = [math.log(0.5 * math.erfc(-v / math.sqrt(2))) for v in z]
    assert np.allclose(stats.log_phi(z), exact, atol=1e-6)


def test_normality_test():
    rng = np.random.default_rng(0)
    u = (np.arange(1000) + 0.5) / 1000
    q = np.sqrt(2) * np.array([_erfinv(2 * v - 1) for v in u])
    assert stats.ad_statistic(q) < 1.8692
    assert stats.ad_statistic(np.concatenate([rng.normal(-3, 1, 500), rng.normal(3, 1, 500)])) > 1.8692
    assert stats.ad_critical(0.05) == pytest.approx(0.752, abs=0.02)


def _erfinv(y):
    lo, hi = -6.0, 6.0
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if math.erf(mid) < y else (lo, mid)
    return lo


def test_power_method_equals_decomposition():
    a = np.random.default_rng(1).standard_normal((200, 5))
    cov = np.cov(a.T, bias=True)
    p, e = stats.principal_axis(cov, "power"), stats.principal_axis(cov, "eig")
    assert p[0] == pytest.approx(e[0], rel=1e-6) and np.allclose(p[1], e[1], atol=1e-4)


@settings(max_examples=20, deadline=None)
@given(st.integers(0, 10_000), st.integers(2, 6))
def test_bounded_kmeans_equals_plain(seed, k):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((120, 3))
    c0 = km.kmeanspp(x, k, rng)
    a, b = km.lloyd(x, c0, 40), km.elkan(x, c0, 40)
    assert np.allclose(a[0], b[0]) and (a[1] == b[1]).all()


def test_objective_never_rises():
    rng = np.random.default_rng(2)
    x = rng.standard_normal((300, 2))
    c, last = km.kmeanspp(x, 5, rng), math.inf
    for _ in range(10):
        label = km.nearest(x, c)
        now = float(((x - c[label]) ** 2).sum())
        assert now <= last + 1e-9
        c, last = km.means(x, label, c), now


def brute_merge(b, tau, length, th, sse, c):
    """The merge rule by plain loops over box tuples."""
    items = [(b.n[i], b.g[i], b.mins[i], b.maxes[i], b.sse[i]) for i in range(len(b))]

    def ok(x, y):
        dg = math.dist(x[1], y[1])
        dc = math.dist((x[2] + x[3]) / 2, (y[2] + y[3]) / 2)
        mh = math.sqrt(sum(max(0, x[2][k] - y[3][k], y[2][k] - x[3][k]) ** 2 for k in range(len(x[1]))))
        joint = x[4] + y[4] + x[0] * y[0] / (x[0] + y[0]) * dg * dg
        return dg / length < tau / c.eps1 and dg < dc and ((mh == 0 and dg < c.lam * dc) or (joint / sse <= th and mh / length <= tau / c.eps4))

    at = 0
    while at < len(items) - 1:
        t = [j for j in range(len(items)) if j != at and ok(items[at], items[j])]
        if not t:
            at += 1
            continue
        group = [items[at], *[items[j] for j in t]]
        n = sum(g[0] for g in group)
        mean = sum(g[0] * g[1] for g in group) / n
        err = sum(g[4] + g[0] * ((g[1] - mean) ** 2).sum() for g in group)
        items = [it for j, it in enumerate(items) if j != at and j not in t] + [(n, mean, np.min([g[2] for g in group], axis=0), np.max([g[3] for g in group], axis=0), err)]
        at = 0
    return items


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10_000))
def test_local_merge_equals_brute_force_and_conserves(seed):
    rng = np.random.default_rng(seed)
    x = np.concatenate([rng.normal(m, 0.6, (60, 2)) for m in rng.uniform(0, 6, (4, 2))])
    b = boxes_of(x, km.nearest(x, km.kmeanspp(x, 14, rng)))
    length, sse, c = b.length(), float(b.merged().sse[0]), Criteria()
    tau = b.apd() / length
    out = mg.local_merge(b, tau, length, 0.3, sse, c)
    exact = brute_merge(b, tau, length, 0.3, sse, c)
    assert np.allclose(out.n, [e[0] for e in exact]) and np.allclose(out.g, [e[1] for e in exact]) and np.allclose(out.sse, [e[4] for e in exact])
    assert out.n.sum() == b.n.sum() and out.merged().sse[0] == pytest.approx(sse) and len(out) <= len(b)
    assert sorted(m for ms in out.members for m in ms) == sorted(m for ms in b.members for m in ms)
    again = mg.local_merge(out, tau, length, 0.3, sse, c)
    assert np.allclose(again.n, out.n)


@settings(max_examples=15, deadline=None)
@given(st.integers(0, 10_000))
def test_criteria_are_symmetric_and_monotone(seed):
    rng = np.random.default_rng(seed)
    x = rng.normal(0, 1, (200, 2))
    b = boxes_of(x, km.nearest(x, km.kmeanspp(x, 10, rng)))
    length, sse = b.length(), float(b.merged().sse[0])
    tau = b.apd() / length
    m = lambda c, th: np.stack([mg.mergeable(b, i, tau, length, th, sse, c)[0] for i in range(len(b))])
    base = m(Criteria(), 0.3)
    assert (base == base.T).all()
    for stricter in (m(Criteria(eps1=3), 0.3), m(Criteria(lam=0.5), 0.3), m(Criteria(), 0.1)):
        assert (stricter <= base).all()


def test_two_boxes_never_merge():
    x = np.random.default_rng(3).normal(0, 1, (400, 2))
    b = boxes_of(x, (x[:, 0] > 0).astype(int))
    assert len(mg.local_merge(b, b.apd() / b.length(), b.length(), 1.0, float(b.merged().sse[0]))) == 2


def test_tree_invariants():
    x = np.random.default_rng(4).uniform(0, 1, (1024, 3))
    t = kt.build_local(x, ["a", "b", "c"], 2 * 64, math.log2(1024))
    at = t.route(x)
    for i, n in t.nodes.items():
        if n.is_leaf:
            mine = x[at == i]
            assert len(mine) == n.n > 0 and (mine >= n.mins).all() and (mine <= n.maxes).all()
        else:
            assert n.n >= 128 and n.depth < 10 and n.n == t.nodes[2 * i].n + t.nodes[2 * i + 1].n
    order = t.post_order()
    assert all(order.index(2 * i) < order.index(i) > order.index(2 * i + 1) for i, n in t.nodes.items() if not n.is_leaf)


def test_tree_of_equal_points_is_a_leaf():
    assert kt.build_local(np.ones((50, 2)), ["a", "b"], 2, 10).leaves == [1]


def test_searches_find_separated_clusters():
    rng = np.random.default_rng(5)
    x = np.concatenate([rng.normal(m, 1, (300, 2)) for m in ((0, 0), (20, 0), (0, 20), (20, 20), (40, 10))])
    c, label = sp.g_search(x)
    assert len(c) == 5 and np.bincount(label).sum() == len(x)
    c, _ = sp.x_search(x, 25)
    assert 5 <= len(c) <= 25
    trace = []
    c, _ = sp.g_search(x, cap=2, trace=trace)
    assert 2 <= len(c) <= 4 and all(k <= 2**i for i, (k, _, _) in enumerate(trace))
    assert len(sp.g_search(x, cap=3, cap_mode="hard")[0]) <= 3


def test_small_samples_are_not_split():
    assert len(sp.g_search(np.array([[0.0], [100.0], [200.0]]))[0]) == 1
    assert len(sp.g_search(np.ones((100, 2)))[0]) == 1


def test_regularization_joins_near_and_keeps_far():
    rows = [{"n": n, "g": g, "mins": np.array(g) - 0.5, "maxes": np.array(g) + 0.5, "sse": 1.0} for n, g in ((5000, (0, 0)), (5000, (10, 10)), (20, (1.2, 0)), (20, (50, 50)))]
    b = Boxes.of(rows, lambda r: ((1, int(r["n"])),))
    out = mg.regularize(b, 10_040)
    assert sorted(out.n.tolist()) == [20, 5000, 5020]
