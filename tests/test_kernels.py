"""Local searches, bounds and the index against brute force on small random grids."""

import itertools
import math
import random

import numpy as np
import pytest

from upaths.operators import kernels as K
from upaths.operators.partition_tree import LocalIndex


def grid(trial, width=3, m=4):
    r = random.Random(trial)
    edges, e = [], 0
    for i in range(width * width):
        if i % width < width - 1:
            edges.append((e, i, i + 1))
            e += 1
        if i + width < width * width and r.random() < 0.8:
            edges.append((e, i, i + width))
            e += 1
    p = {e: np.random.default_rng(trial * 100 + e).dirichlet([1] * m) for e, _, _ in edges}
    samples = [(e, i, x, float(p[e][i])) for e, _, _ in edges for i, x in enumerate(sorted(r.sample(range(1, 40), m)))]
    joints = []
    if trial % 2:
        for (a, u1, v1), (b, u2, v2) in itertools.combinations(edges, 2):
            if {u1, v1} & {u2, v2}:
                z = {k: 1 - 2 * (np.cumsum(p[k]) - p[k] / 2) for k in (a, b)}
                rho = r.uniform(-1, 1)
                joints += [(a, b, i, j, float(p[a][i] * p[b][j] * (1 + rho * z[a][i] * z[b][j]))) for i in range(m) for j in range(m)]
    return K.LocalGraph(edges, samples, joints)


def members(width=3):
    half = lambda v: v >= 2
    rows = [(v, 0, 1) for v in range(width * width)]
    rows += [(v, 1, 2 + half(v // width)) for v in range(width * width)]
    return rows + [(v, 2, 4 + 2 * half(v // width) + half(v % width)) for v in range(width * width)]


def every_path(g, u, v):
    out = []

    def walk(path, edges):
        if path[-1] == v:
            calc = K.Exact(g)
            s = calc.start(edges[0])
            for a, b in zip(edges, edges[1:]):
                s = calc.extend(s, a, b, math.inf)
            out.append((path, calc.pmf(s)))
            return
        for b, e in g.next.get(path[-1], ()):
            if b not in path:
                walk((*path, b), [*edges, e])

    walk((u,), [])
    return out


@pytest.mark.parametrize("trial", range(12))
def test_all_searches_give_the_naive_answers(trial):
    g, r = grid(trial), random.Random(trial)
    index, paths = LocalIndex(g, members()), every_path(g, 0, 8)
    limit, tau = r.randint(40, 110), r.choice([0.05, 0.2, 0.5, 0.8])
    reach = {p: float(m[1][m[0] <= limit].sum()) for p, m in paths}
    for bound, order in itertools.product(("constant", "min", "stochastic", "combined", "tree"), ("best", "depth")):
        q = {"u": 0, "v": 8, "l": limit, "tau": tau, "k": 3}
        th, _ = K.search(g, q | {"kind": "th"}, "exact", bound, order, index=index)
        assert {x[2] for x in th} == {p for p, f in reach.items() if f >= tau - 1e-9}
        wt, _ = K.search(g, q | {"kind": "wt"}, "exact", bound, order, index=index)
        assert np.allclose([x[0] for x in wt], sorted((f for f in reach.values() if f > 0), reverse=True)[:3], atol=1e-9)
        pt, _ = K.search(g, q | {"kind": "pt", "l": None}, "exact", bound, order, index=index)
        assert [x[1] for x in pt] == sorted(K.quantile(*m, tau) for _, m in paths)[:3]


@pytest.mark.parametrize("trial", range(6))
@pytest.mark.parametrize("t", [2, 5, 10])
def test_bucket_interval_holds_and_counts(trial, t):
    g = grid(trial)
    for path, (w, p) in every_path(g, 0, 8):
        edges = [next(e for b, e in g.next[x] if b == y) for x, y in zip(path, path[1:])]
        calc = K.Bucket(g, t)
        s = calc.start(edges[0])
        for a, b in zip(edges, edges[1:]):
            s = calc.extend(s, a, b, math.inf)
        lo, hi = calc.lo.pmf(s[0]), calc.hi.pmf(s[1])
        for limit in (40, 70, 100):
            truth = p[w <= limit].sum()
            a, b = lo[1][lo[0] <= limit].sum(), hi[1][hi[0] <= limit].sum()
            assert a <= truth + 1e-9 and b >= truth - 1e-9
            assert abs((a + b) / 2 - truth) <= (len(edges) - 1) / (2 * t) + 1e-9
        assert len(K._bucket(w, p, t, "lo")[0]) <= 2 * t


def test_marginal_dominance_fails_where_conditional_holds():
    """Two perfectly anti-correlated edges: the sum is always 11, which the marginal virtual path bounds by 0.75... so
    conditionals must enter the dominating weight."""
    samples = [(0, 0, 1, 0.5), (0, 1, 10, 0.5), (1, 0, 1, 0.5), (1, 1, 10, 0.5)]
    g = K.LocalGraph([(0, 0, 1), (1, 1, 2)], samples, [(0, 1, 0, 1, 0.5), (0, 1, 1, 0, 0.5)])
    (_, (w, p)), = every_path(g, 0, 2)
    assert w.tolist() == [11] and p.tolist() == [1.0]
    start = (g.x[0], g.p[0])
    assert K.Bound(g, 2, "stochastic", "marginal").mass(1, *start, 11) == pytest.approx(0.75)
    assert K.Bound(g, 2, "stochastic", "conditional").mass(1, *start, 11) >= 1 - 1e-9


def test_edge_cases():
    g = K.LocalGraph([(0, 0, 1), (1, 2, 3)], [(0, 0, 5, 1.0), (1, 0, 5, 1.0)])
    q = {"kind": "th", "l": 10, "tau": 1.0, "k": 9}
    assert K.search(g, q | {"u": 0, "v": 0})[0] == []
    assert K.search(g, q | {"u": 0, "v": 3})[0] == []
    assert [r[2] for r in K.search(g, q | {"u": 0, "v": 1})[0]] == [(0, 1)]
    assert len(K.search(g, q | {"kind": "wt", "u": 0, "v": 1})[0]) == 1


def test_sample_size():
    from upaths.operators.distributions import achieved_eps, sample_size

    assert (sample_size(0.1, 0.05), sample_size(0.05, 0.05)) == (1107, 4427)
    assert achieved_eps(500, 0.05) == pytest.approx(0.149, abs=1e-3)
