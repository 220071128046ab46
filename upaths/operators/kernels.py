"""Local search kernels: one query at a time over a graph held in arrays; run inside grouped maps."""

from __future__ import annotations

import heapq
import math
import pickle
from dataclasses import dataclass

import numpy as np

EPS = 1e-9


class LocalGraph:
    """Neighbours, samples, joint tables and certain minima of a graph small enough to broadcast."""

    def __init__(self, edges, samples, joints=(), directed=False):
        self.next: dict[int, list[tuple[int, int]]] = {}
        self.prev: dict[int, list[tuple[int, int]]] = {}
        for e, u, v in edges:
            self.next.setdefault(u, []).append((v, e))
            self.prev.setdefault(v, []).append((u, e))
            if not directed:
                self.next.setdefault(v, []).append((u, e))
                self.prev.setdefault(u, []).append((v, e))
        for d in (self.next, self.prev):
            for k in d:
                d[k].sort()
        rows: dict[int, list] = {}
        for e, s, x, p in samples:
            rows.setdefault(e, []).append((s, x, p))
        self.x = {e: np.array([r[1] for r in sorted(v)], np.int64) for e, v in rows.items()}
        self.p = {e: np.array([r[2] for r in sorted(v)], float) for e, v in rows.items()}
        self.cond: dict[tuple[int, int], np.ndarray] = {}
        cells: dict[tuple[int, int], list] = {}
        for a, b, i, j, p in joints:
            cells.setdefault((a, b), []).append((i, j, p))
        for (a, b), c in cells.items():
            m = np.zeros((len(self.p[a]), len(self.p[b])))
            for i, j, p in c:
                m[i, j] = p
            self.cond[a, b] = m / self.p[a][:, None]
            self.cond[b, a] = m.T / self.p[b][:, None]
        self.least = {e: int(x.min()) for e, x in self.x.items()}
        self.mean = {e: float(x @ self.p[e]) for e, x in self.x.items()}
        self.ends = {e: (u, v) for e, u, v in edges}
        self.given: dict[int, list[int]] = {}  # the neighbours that an edge has a joint table with
        for a, b in self.cond:
            self.given.setdefault(b, []).append(a)
        self._points: dict[str, dict[int, list]] = {}
        self._sky: dict[str, tuple] = {}

    def points(self, dominance: str) -> dict[int, list[tuple[int, float]]]:
        """(value, cdf) points of every edge, made once."""
        if dominance not in self._points:
            self._points[dominance] = {e: edge_points(self, e, dominance) for e in self.x}
        return self._points[dominance]

    def sky(self, dominance: str, edges=None) -> tuple[np.ndarray, np.ndarray]:
        """The dominating weight of some edges; that of all edges is made once."""
        points = self.points(dominance)
        if edges is not None:
            return skyline([p for e in edges for p in points[e]])
        if dominance not in self._sky:
            self._sky[dominance] = skyline([p for own in points.values() for p in own])
        return self._sky[dominance]

    def distances(self, target: int, weight=None, forward: bool = False, without=frozenset(), until: int | None = None, cap: float = math.inf) -> dict[int, float]:
        """Least certain weight (or hops) from every vertex to the target; forward: from the target to every vertex.

        without: vertices that may not be used; until: the vertex whose distance is enough;
        cap: greater distances are left out."""
        weight = weight or self.least.__getitem__
        links = self.next if forward else self.prev
        best, heap = {target: 0}, [(0, target)]
        while heap:
            d, v = heapq.heappop(heap)
            if d > best[v]:
                continue
            if v == until:
                break
            for u, e in links.get(v, ()):
                n = d + weight(e)
                if n < best.get(u, math.inf) and n <= cap and u not in without:
                    best[u] = n
                    heapq.heappush(heap, (n, u))
        return best


@dataclass
class Held:
    """A broadcast of a pickled graph and its index, and a name for it."""

    token: str
    data: object


_loaded: dict[str, tuple] = {}


def loaded(held: Held) -> tuple:
    """The graph and the index, unpickled once a worker process; only the latest few are kept."""
    if held.token not in _loaded:
        while len(_loaded) >= 2:
            del _loaded[next(iter(_loaded))]
        _loaded[held.token] = pickle.loads(held.data.value)
    return _loaded[held.token]


def step_cdf(x: np.ndarray, c: np.ndarray, at: np.ndarray) -> np.ndarray:
    i = np.searchsorted(x, at, side="right")
    return np.where(i > 0, c[np.maximum(i - 1, 0)], 0.0)


def skyline(points: list[tuple[int, float]]) -> tuple[np.ndarray, np.ndarray]:
    """Of (value, cdf) points, those not dominated: ascending in both."""
    xs, cs, top = [], [], 0.0
    for x, c in sorted(points, key=lambda r: (r[0], -r[1])):
        if c > top + 1e-15:
            xs.append(x)
            cs.append(c)
            top = c
    return np.array(xs, np.int64), np.array(cs, float)


def edge_points(g: LocalGraph, e: int, dominance: str) -> list[tuple[int, float]]:
    """(value, cdf) of an edge; 'conditional' also takes its law given each value of each neighbour."""
    order = np.argsort(g.x[e])
    out = list(zip(g.x[e][order].tolist(), np.cumsum(g.p[e][order]).tolist()))
    if dominance == "conditional":
        for a in g.given.get(e, ()):
            for row in g.cond[a, e]:
                out += list(zip(g.x[e][order].tolist(), np.cumsum(row[order]).tolist()))
    return out


def virtual_cdf(segments: list[tuple[int, tuple[np.ndarray, np.ndarray]]], at: np.ndarray) -> np.ndarray:
    """Upper bound of the cdf of any path with so many hops of each segment's edges: the least, over segments, of the
    segment's dominating cdf after all other hops took their smallest values."""
    segments = [s for s in segments if s[0] > 0]
    out = (at >= 0).astype(float)
    total = sum(n * int(x[0]) for n, (x, _) in segments)
    for _, (x, c) in segments:
        out = np.minimum(out, step_cdf(x, c, at - total + int(x[0])))
    return out


def scope_edges(g: LocalGraph, source: int, target: int, limit: float, scope: str):
    """The edges that a dominating weight has to cover for one query: None for all of them."""
    if scope == "all":
        return None
    if hasattr(g, "scope") and (found := g.scope(source, target, limit, scope)) is not None:
        return found
    if scope == "component":
        reached = g.distances(target, lambda e: 1)
        return [e for e, (a, b) in g.ends.items() if a in reached or b in reached]
    there, on = g.distances(source, forward=True), g.distances(target)
    fits = [e for a, row in g.next.items() for b, e in row if there.get(a, math.inf) + g.least[e] + on.get(b, math.inf) <= limit]
    if scope == "ellipse":
        return sorted(set(fits))
    if scope == "enumerated":
        found, stack = set(), [(source, (source,), (), 0)]
        while stack:
            v, path, edges, w = stack.pop()
            if v == target:
                found.update(edges)
                continue
            stack += [(b, (*path, b), (*edges, e), w + g.least[e]) for b, e in g.next.get(v, ()) if b not in path and w + g.least[e] + on.get(b, math.inf) <= limit]
        return sorted(found)
    raise ValueError(f"no scope {scope}")


class Bound:
    """Upper bound of a completion's probability mass given the rest of the weight limit.

    kinds: constant (any rest will do), min (the rest must reach the least certain weight to the target), stochastic
    (the virtual path of the fewest hops and the dominating edge weight), combined (both), tree (both from an index).
    scope: the edges that the dominating weight covers: all, the target's component, those of the query's ellipse, or
    those of its enumerated paths. exclude_visited: ways on do not use the vertices of the prefix, which takes a search
    a prefix.
    """

    def __init__(self, g: LocalGraph, target: int, kind: str, dominance: str = "conditional", index=None, limit: float = math.inf, source: int | None = None, scope: str = "all", exclude_visited: bool = False):
        self.kind, self.target, self.index, self.g, self.apart, self.limit = kind, target, index, g, exclude_visited, limit
        if kind in ("min", "stochastic", "combined"):
            self.far = g.distances(target, cap=limit)  # what is further away never arrives
        if kind in ("stochastic", "combined"):
            self.hops = g.distances(target, lambda e: 1, cap=limit / max(1, min(g.least.values(), default=1)))
            edges = None if source is None else scope_edges(g, source, target, limit, scope)
            self.sky = g.sky(dominance, edges)

    def way(self, v: int, path: tuple = ()) -> float:
        """Least certain weight from v on to the target."""
        if not self.apart or v == self.target:
            return self.far.get(v, math.inf)
        return self._around(v, path)

    def _around(self, v: int, path: tuple) -> float:
        """The same by ways that avoid a path: from v on, the vertex first whose least way with the rest, as far as the
        path allows, is least. What is beyond the limit counts as no way."""
        least, far = self.g.least, self.far
        best, heap, gone = {v: 0}, [(far.get(v, math.inf), 0, v)], frozenset(path) - {v}
        while heap and not math.isinf(heap[0][0]):
            f, d, a = heapq.heappop(heap)
            if a == self.target:
                return d
            if d > best[a]:
                continue
            for b, e in self.g.next.get(a, ()):
                n = d + least[e]
                if b not in gone and n < best.get(b, math.inf) and n + far.get(b, math.inf) <= self.limit:
                    best[b] = n
                    heapq.heappush(heap, (n + far[b], n, b))
        return math.inf

    def mass(self, v: int, w: np.ndarray, p: np.ndarray, limit: float, path: tuple = ()) -> float:
        rest = limit - w
        if self.kind == "constant":
            return float(p[rest >= 0].sum())
        if self.kind == "tree":
            lb, segs = self.index.bound(v, self.target)
            if math.isinf(lb):
                return 0.0
            h = virtual_cdf(segs, rest) if segs else (rest >= 0).astype(float)
            return float((p * np.minimum(h, rest >= lb)).sum())
        if self.kind == "min":
            return float(p[rest >= self.way(v, path)].sum())
        if v not in self.hops or not len(self.sky[0]):
            return float(p[rest >= 0].sum()) if v == self.target else 0.0
        h = virtual_cdf([(int(self.hops[v]), self.sky)], rest)
        if self.kind == "combined":
            h = np.minimum(h, rest >= self.way(v, path))
        return float((p * h).sum())

    def least(self, v: int) -> float:
        if self.kind == "constant":
            return 0
        if self.kind == "tree":
            return self.index.bound(v, self.target)[0]
        return self.far.get(v, math.inf)


# ---- distributions of a prefix: one object a calculator ---------------------------------------------------------------


def _combine(w: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if len(w) and w.dtype.kind == "i":
        lo, span = int(w.min()), int(w.max()) - int(w.min()) + 1
        if span <= 4 * len(w) + 1024:  # dense totals: no sort
            i = w - lo
            at = np.flatnonzero(np.bincount(i, minlength=span))
            return at + lo, np.bincount(i, weights=p, minlength=span)[at]
    if not len(w):
        return w, np.zeros(0)
    by = np.argsort(w, kind="stable")  # runs that are sorted by themselves: merged
    w = w[by]
    new = np.ones(len(w), bool)
    np.not_equal(w[1:], w[:-1], out=new[1:])
    return w[new], np.bincount(np.cumsum(new) - 1, weights=p[by])


def _together(cells) -> tuple[np.ndarray, np.ndarray]:
    """_combine() of cells that each ascend."""
    cells = [c for c in cells if len(c[0])]
    size = sum(len(w) for w, _ in cells)
    if size and all(w.dtype.kind == "i" for w, _ in cells):
        lo = min(int(w[0]) for w, _ in cells)
        span = max(int(w[-1]) for w, _ in cells) - lo + 1
        if span <= 4 * size + 1024:
            mass, there = np.zeros(span), np.zeros(span, bool)
            for w, p in cells:
                at = slice(int(w[0]) - lo, int(w[-1]) - lo + 1)
                if len(w) < at.stop - at.start:  # with gaps
                    at = w - lo
                mass[at] += p
                there[at] = True
            if there.all():
                return np.arange(lo, lo + span), mass
            at = np.flatnonzero(there)
            return at + lo, mass[at]
    return _combine(np.concatenate([np.zeros(0, np.int64), *(c[0] for c in cells)]), np.concatenate([np.zeros(0), *(c[1] for c in cells)]))


def _bucket(w: np.ndarray, p: np.ndarray, t: int, side: str) -> tuple[np.ndarray, np.ndarray]:
    if len(w) <= 2 * t:
        return w, p
    total = np.cumsum(p)
    before = np.empty(len(w))
    before[0], before[1:] = 0.0, total[:-1]
    # the bucket after one that starts here starts where the mass since then exceeds the cap
    after = np.searchsorted(total, before + (float(total[-1]) / t + 1e-12), side="right")
    after = np.maximum(after, np.arange(1, len(w) + 1)).tolist()
    starts, at, n = [], 0, len(w)
    while at < n:
        starts.append(at)
        at = after[at]
    ends = np.append(starts[1:], len(w)) - 1
    return (w[ends] if side == "lo" else w[starts]), np.add.reduceat(p, starts)


class Cells(list):
    """For each sample of the last edge, sorted totals with their masses. Their law, and what all steps onward start
    from, are made once."""

    law = merged = None


class Exact:
    """State: Cells; where no joint table needs the last edge's sample, their law alone."""

    name = "exact"
    split = False  # whether steps onward need the cells in any case

    def __init__(self, g: LocalGraph, max_cells: int = 2_000_000):
        self.g, self.cells, self.cap = g, 0, max_cells

    def start(self, e):
        return Cells((np.array([x]), np.array([p])) for x, p in zip(self.g.x[e], self.g.p[e]))

    def compress(self, state):
        return state

    def extend(self, state, e1, e2, limit):
        g, out = self.g, []
        cond = g.cond.get((e1, e2))
        if cond is None:
            if state.merged is None:
                less = self.compress(state)
                state.merged = self.pmf(state) if less is state else _combine(np.concatenate([s[0] for s in less]), np.concatenate([s[1] for s in less]))
            w, p = state.merged
            xs, ps = g.x[e2], g.p[e2]
            fit = np.searchsorted(w, limit - xs, side="right").tolist()  # totals ascend
            out = Cells((w[:n] + x, p[:n] * q) for n, x, q in zip(fit, xs, ps))
        else:
            state = self.compress(state)
            for j, x in enumerate(g.x[e2]):
                w = np.concatenate([s[0] for s in state])
                p = np.concatenate([s[1] * cond[i, j] for i, s in enumerate(state)])
                w, p = _combine(w[p > 0] + x, p[p > 0])
                out.append((w[w <= limit], p[w <= limit]))
            out = Cells(out)
        size = sum(len(w) for w, _ in out)
        self.cells += size
        if size > self.cap:
            raise OverflowError("exact state exceeds the cell budget; use the bucket or sampling calculator")
        if not self.split and e2 not in g.given:
            less = Cells()
            less.law = _together(out)
            return less
        return out

    def pmf(self, state):
        if state.law is None:
            state.law = _together(state)
        return state.law

    def size(self, state) -> int:
        """Bytes of a waiting state's arrays."""
        return sum(w.nbytes + p.nbytes for w, p in (*state, *([state.law] if state.law else [])))


class _Side(Exact):
    split = True

    def __init__(self, g, t, side):
        super().__init__(g)
        self.t, self.side = t, side

    def compress(self, state):
        return Cells(_bucket(w, p, self.t, self.side) for w, p in state)


class Bucket:
    """Two chains, one below and one above the truth; the mean of their probabilities is the estimate."""

    name = "bucket"

    def __init__(self, g, t: int = 50):
        self.lo, self.hi = _Side(g, t, "lo"), _Side(g, t, "hi")

    @property
    def cells(self):
        return self.lo.cells + self.hi.cells

    def start(self, e):
        return self.lo.start(e), self.hi.start(e)

    def extend(self, state, e1, e2, limit):
        return self.lo.extend(state[0], e1, e2, limit), self.hi.extend(state[1], e1, e2, limit)

    def pmf(self, state):
        a, b = self.lo.pmf(state[0]), self.hi.pmf(state[1])
        return _combine(np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]]) / 2)

    def size(self, state) -> int:
        return self.lo.size(state[0]) + self.hi.size(state[1])


class Sampling:
    """State: for each draw the last edge's sample and the total; and the path's edges, which seed its draws."""

    name = "sample"

    def __init__(self, g, n: int = 500, seed: int = 42):
        self.g, self.n, self.seed, self.cells = g, n, seed, 0

    def _pick(self, mass, u):
        """One sample a draw: mass is one law for all draws, or a row each."""
        below = np.searchsorted(np.cumsum(mass), u, side="right") if mass.ndim == 1 else (np.cumsum(mass, axis=-1) <= u[:, None]).sum(1)
        return np.minimum(below, mass.shape[-1] - 1)

    def start(self, e):
        seeds = np.array([self.seed, e % 2**32], np.uint32)
        i = self._pick(self.g.p[e], np.random.default_rng(seeds).random(self.n))
        return i, self.g.x[e][i], seeds

    def extend(self, state, e1, e2, limit):
        i, w, seeds = state
        seeds = np.append(seeds, np.uint32(e2 % 2**32))
        cond = self.g.cond.get((e1, e2))
        j = self._pick(self.g.p[e2] if cond is None else cond[i], np.random.default_rng(seeds).random(self.n))
        self.cells += self.n
        return j, w + self.g.x[e2][j], seeds

    def pmf(self, state):
        return _combine(state[1], np.full(self.n, 1 / self.n))

    def size(self, state) -> int:
        return state[0].nbytes + state[1].nbytes


def calculator(g: LocalGraph, method: str, t: int = 50, n: int = 500, seed: int = 42):
    kinds = {"exact": lambda: Exact(g), "bucket": lambda: Bucket(g, t), "sample": lambda: Sampling(g, n, seed), "bucket_lo": lambda: _Side(g, t, "lo"), "bucket_hi": lambda: _Side(g, t, "hi")}
    return kinds[method]()


def quantile(w: np.ndarray, p: np.ndarray, tau: float) -> float:
    c = np.cumsum(p)
    i = int(np.searchsorted(c, tau - EPS))
    return float(w[i]) if i < len(w) else math.inf


class Answers:
    """Found paths of one query, and the moving threshold of a top-k query. A limit given with kind 'pt' holds for the
    confident weights."""

    def __init__(self, kind: str, limit: float, tau: float, k: int):
        self.kind, self.limit, self.tau, self.k, self.rows = kind, limit, tau if kind != "wt" else 0.0, k, []

    def offer(self, path, w, p):
        reach = float(p[w <= self.limit].sum()) if not math.isinf(self.limit) else float(p.sum())
        q = quantile(w, p, self.tau) if self.kind == "pt" else None
        if self.kind == "th" and reach >= self.tau - EPS:
            self.rows.append((reach, q, path))
        elif self.kind == "wt" and reach > 0:
            self._keep((-round(reach, 9), len(path), path), (reach, q, path), lambda: self._set_tau())
        elif self.kind == "pt" and not math.isinf(q) and q <= self.limit:
            self._keep((q, len(path), path), (reach, q, path), lambda: self._set_limit())

    def _keep(self, order, row, update):
        self.rows.append((order, row))
        self.rows.sort(key=lambda r: r[0])
        del self.rows[self.k :]
        if len(self.rows) == self.k:
            update()

    def _set_tau(self):
        self.tau = self.rows[-1][1][0]

    def _set_limit(self):
        # the k-th smallest of a full buffer: the largest in it
        self.limit = self.rows[-1][1][1]

    def alive(self, mass: float) -> bool:
        if self.kind == "wt":
            return mass > 0 and mass >= self.tau - EPS
        return mass >= self.tau - EPS

    def result(self):
        return [r[1] for r in self.rows] if self.kind != "th" else sorted(self.rows, key=lambda r: (-round(r[0], 9), len(r[2]), r[2]))


def search(g: LocalGraph, query: dict, method: str = "exact", bound: str = "min", order: str = "best", t: int = 50, n: int = 500, seed: int = 42, dominance: str = "conditional", index=None, max_expansions: int | None = None, scope: str = "all", exclude_visited: bool = False):
    """(answers, counters) of one query. order 'depth': depth first; 'best': the prefix with the highest bound next."""
    u, v = query["u"], query["v"]
    calc, found = calculator(g, method, t, n, seed), Answers(query["kind"], math.inf if query.get("l") is None else query["l"], query.get("tau") or 0.0, query.get("k") or 1)
    h = Bound(g, v, bound, dominance, index, found.limit, u, scope, exclude_visited)
    count = {"visited": 0, "pruned": 0, "max_queue": 0, "max_bytes": 0, "complete": True}
    held = 0
    if u == v or u not in g.next:
        return [], count | {"cells": 0}
    stack: list = []

    def push(path, e, state):
        nonlocal held
        w, p = calc.pmf(state)
        score = h.mass(path[-1], w, p, found.limit, path)
        if math.isinf(h.least(path[-1])) or not found.alive(score):
            count["pruned"] += 1
            return
        if order == "best":
            heapq.heappush(stack, (-score, len(path), path, e, state))
        else:
            stack.append((-score, len(path), path, e, state))
        held += calc.size(state)
        count["max_queue"], count["max_bytes"] = max(count["max_queue"], len(stack)), max(count["max_bytes"], held)

    for b, e in g.next[u]:
        push((u, b), e, calc.start(e))
    while stack:
        score, _, path, e, state = heapq.heappop(stack) if order == "best" else stack.pop()
        held -= calc.size(state)
        if found.kind != "th" and not found.alive(h.mass(path[-1], *calc.pmf(state), found.limit, path)):  # the threshold may have moved
            if order == "best" and found.kind != "pt":
                count["pruned"] += 1 + len(stack)
                break
            count["pruned"] += 1
            continue
        count["visited"] += 1
        if max_expansions is not None and count["visited"] > max_expansions:
            count["complete"] = False
            break
        if path[-1] == v:
            found.offer(path, *calc.pmf(state))
            continue
        nxt = g.next.get(path[-1], ())
        for b, e2 in nxt if order == "best" else reversed(nxt):
            if b not in path:
                push((*path, b), e2, calc.extend(state, e, e2, found.limit - h.least(b) if not math.isinf(found.limit) else math.inf))
    return found.result(), count | {"cells": calc.cells}
