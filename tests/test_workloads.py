"""Workloads make each network once and in flat arrays; faster kernels keep the results of the plain ones."""

from bisect import bisect_right

import numpy as np
import pytest

from upaths.operators import kernels as K
from upaths.operators.packed import PackedGraph
from upaths.plans import workloads as W


def _bucket_starts(p, t):
    """A step a bucket."""
    sums, starts = np.cumsum(p).tolist(), [0]
    cap = sums[-1] / t + 1e-12
    while True:
        at = starts[-1]
        after = max(at + 1, bisect_right(sums, (sums[at - 1] if at else 0.0) + cap, at))
        if after >= len(p):
            return starts
        starts.append(after)


@pytest.mark.parametrize("seed", range(20))
def test_buckets_and_sums_equal_the_plain_ones(seed):
    rng = np.random.default_rng(seed)
    w = np.unique(rng.integers(0, 2000, 400))
    p = rng.random(len(w)) ** 4
    p[rng.random(len(w)) < 0.1] = 0
    got = K._bucket(w, p, 20, "hi")
    starts = _bucket_starts(p, 20)
    assert got[0].tolist() == w[starts].tolist() and got[1].tolist() == np.add.reduceat(p, starts).tolist()
    for step in (1, 3, 10**9):  # without gaps, with gaps, far apart
        cells = [(np.arange(n, dtype=np.int64) * step + a, rng.random(n)) for n, a in zip(rng.integers(0, 50, 5), rng.integers(0, 90, 5))]
        every, mass = np.concatenate([c[0] for c in cells]), np.concatenate([c[1] for c in cells])
        at, inverse = np.unique(every, return_inverse=True)
        for found in (K._together(cells), K._combine(every, mass)):
            assert found[0].tolist() == at.tolist() and found[1].tolist() == np.bincount(inverse, weights=mass, minlength=len(at)).tolist()


def test_draws_are_those_of_the_path():
    """The edges of a path seed its draws, one number each, as a plain list would."""
    g = K.LocalGraph([(1, 0, 1), (2**40 + 7, 1, 2)], [(e, s, 10 + s, q) for e in (1, 2**40 + 7) for s, q in enumerate((0.2, 0.3, 0.5))])
    calc = K.Sampling(g, 300)
    state = calc.extend(calc.start(1), 1, 2**40 + 7, float("inf"))
    total = np.zeros(300, np.int64)
    for path, e in (((1,), 1), ((1, 2**40 + 7), 2**40 + 7)):
        u = np.random.default_rng([42, *(x % 2**32 for x in path)]).random(300)
        total += g.x[e][np.minimum((np.cumsum(g.p[e]) <= u[:, None]).sum(1), 2)]
    assert state[1].tolist() == total.tolist()


def test_settings_of_one_network_share_it(spark, monkeypatch):
    made = []

    class Counted(W.Network):
        def __init__(self, *args, **options):
            super().__init__(*args, **options)
            made.append(type(self.g))

    monkeypatch.setattr(W, "Network", Counted)
    W.quality(spark, "/root/testdata/sf0.001")  # made, not searched
    assert made == [PackedGraph] * 3


def test_memory_is_that_of_whole_searches(spark, monkeypatch):
    monkeypatch.setattr(W, "EXPANSIONS", 1)
    monkeypatch.setattr(W, "SHARES", (5, 20))
    rows = W.memory(spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == 6 and all(r.finished == r.queries == 20 for r in rows) and max(r.visited for r in rows) > 1


def test_quality_compares_all_answers(spark, monkeypatch):
    found, search = [], W.S.local_search
    monkeypatch.setattr(W, "EXPANSIONS", 0)
    monkeypatch.setattr(W, "TAUS", (0.5,))
    monkeypatch.setattr(W.S, "local_search", lambda held, q, *args, **options: found.append((held, q, search(held, q, *args, **options))) or found[-1][2])
    W.quality(spark, "/root/testdata/sf0.001")
    held, q, exact = found[0]
    rows = lambda df: sorted((r.qid, r.path, round(r.reach, 9), r.complete) for r in df.collect())
    assert rows(exact) == rows(search(held, q, "exact", "min")) and exact.where("complete").count() > 0


def test_exact_states_without_joint_tables_hold_their_law_alone():
    edges = [(e, e, e + 1) for e in range(6)]
    samples = [(e, s, 3 + 4**s + e, 0.25) for e in range(6) for s in range(4)]
    joint = [(4, 5, s, s, 0.25) for s in range(4)]
    g, h = K.LocalGraph(edges, samples), K.LocalGraph(edges, samples, joint)
    calcs, states = (K.Exact(g), K.Exact(h)), [K.Exact(g).start(0)] * 2
    for e in range(1, 4):  # the joint table is further on
        states = [c.extend(s, e - 1, e, float("inf")) for c, s in zip(calcs, states)]
        assert all(not len(s) and c.size(s) == sum(a.nbytes for a in s.law) for c, s in zip(calcs, states))
    state = calcs[1].extend(states[1], 3, 4, float("inf"))
    assert len(state) == 4 and calcs[1].pmf(calcs[1].extend(state, 4, 5, float("inf")))[1].sum() == pytest.approx(1)
