"""Iterative plans, waves, the index by joins and streams, against plain Python versions on small random graphs."""

import random

import pytest

from upaths.operators import heuristics as H
from upaths.operators import kernels as K
from upaths.operators import partition_tree as T
from upaths.operators import search as S
from upaths.operators import simulate
from upaths.plans import lineage
from upaths.plans import queries as Q
from upaths.sources import graphs as G


def grid(spark, side, seed=1, directed=False):
    draw = random.Random(seed)
    pairs = [(a, a + 1) for a in range(side * side) if a % side < side - 1] + [(a, a + side) for a in range(side * (side - 1)) if draw.random() < 0.6]
    edges = [(i, a, b) for i, (a, b) in enumerate(pairs)]
    samples = []
    for i, _, _ in edges:
        xs = sorted(draw.sample(range(5, 40), 3))
        samples += [(i, k, x, p) for k, (x, p) in enumerate(zip(xs, (0.5, 0.3, 0.2)))]
    vertices = spark.range(side * side).withColumnRenamed("id", "vid")
    return G.UncertainGraph(vertices, spark.createDataFrame(edges, "eid long, u long, v long"), spark.createDataFrame(samples, "eid long, sid int, x long, p double"), None, directed)


def dijkstra(graph, target):
    local = S.collect_graph(graph)
    return local.distances(target)


def test_plans_do_not_grow_with_rounds(spark, monkeypatch):
    chain = G.UncertainGraph(
        spark.range(60).withColumnRenamed("id", "vid"),
        spark.createDataFrame([(i, i, i + 1) for i in range(59)], "eid long, u long, v long"),
        spark.createDataFrame([(i, 0, 3 + i % 2, 1.0) for i in range(59)], "eid long, sid int, x long, p double"),
    )
    lengths = []
    keep = H.written
    monkeypatch.setattr(H, "written", lambda df, tag: lengths.append(len(df._jdf.queryExecution().analyzed().toString().splitlines())) or keep(df, tag))
    far = {r.vid: r.dist for r in H.reverse_distances(chain, spark.createDataFrame([(0,)], "target long")).collect()}
    assert far == dijkstra(chain, 0)
    assert len(lengths) > 10 and max(lengths[2:]) == min(lengths[2:])


def test_distances_within_a_cap_are_those_of_the_whole(spark):
    graph = grid(spark, 5)
    far = dijkstra(graph, 12)
    got = {r.vid: r.dist for r in H.reverse_distances(graph, spark.createDataFrame([(12, 40)], "target long, cap long")).collect()}
    assert got == {v: d for v, d in far.items() if d <= 40} and len(got) < len(far)


def test_release_deletes_what_was_written(spark):
    df = lineage.written(spark.range(10), "t")
    assert df.count() == 10 and lineage.written_bytes(df) > 0
    lineage.release(df)
    lineage.release(spark.range(3))
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist"):
        spark.read.parquet(df.written_to).count()


@pytest.mark.parametrize("directed", [False, True])
def test_waves_give_the_local_answers(spark, directed):
    graph = grid(spark, 4, seed=3, directed=directed)
    rows = [(1, "th", 0, 15, 130, 0.05, 3), (2, "th", 0, 10, 100, 0.2, 2), (3, "th", 5, 5, 100, 0.5, 1)]
    q = S.make_queries(spark, rows)
    key = lambda r: (r.qid, r.path, round(r.reach, 9))
    want = {key(r) for r in S.local_search(graph, q, "exact", "constant", "depth").collect()}
    paths = lambda df: {(r.qid, ">".join(map(str, r.path)), round(r.reach, 9)) for r in df.collect()}
    assert paths(S.sweep(graph, q)) == paths(S.wave_best_first(graph, q, 3)) == want
    top = S.make_queries(spark, [(i, "wt", u, v, lim, None, k) for i, _, u, v, lim, _, k in rows])
    best = sorted((r.qid, r["rank"], round(r.reach, 9)) for r in Q.topk_by_probability(graph, top).collect())
    for found in (S.topk_waves(graph, top), S.topk_best_first_waves(graph, top, 3)):
        assert sorted((r.qid, r["rank"], round(r.reach, 9)) for r in found.collect()) == best
    weights = S.make_queries(spark, [(i, "pt", u, v, None, 0.6, k) for i, _, u, v, _, _, k in rows])
    want = sorted((r.qid, r["rank"], r.q_weight) for r in Q.topk_by_weight(graph, weights).collect())
    assert sorted((r.qid, r["rank"], r.q_weight) for r in S.topk_weight_waves(graph, weights).collect()) == want


def test_top_k_beyond_a_broadcast_is_distributed(spark, monkeypatch):
    graph, q = grid(spark, 3), S.make_queries(spark, [(1, "wt", 0, 8, 100, 0.5, 2)])
    want = [(r["rank"], r.path) for r in Q.topk_by_probability(graph, q).orderBy("rank").collect()]
    monkeypatch.setattr(S, "LOCAL_BYTES", 0)
    assert [(r["rank"], r.path) for r in Q.topk_by_probability(graph, q).orderBy("rank").collect()] == want
    with pytest.raises(ValueError):
        Q.topk_by_weight(graph, q, "sample")


def test_components_and_diameter(spark):
    edges = [(0, 0, 1), (1, 1, 2), (2, 5, 9), (3, 9, 7), (4, 3, 8), (5, 8, 4), (6, 4, 6)]
    graph = G.UncertainGraph(spark.range(11).withColumnRenamed("id", "vid"), spark.createDataFrame(edges, "eid long, u long, v long"), spark.createDataFrame([(e, 0, 2, 1.0) for e, _, _ in edges], "eid long, sid int, x long, p double"))
    assert {r.vid: r.component for r in H.components(graph).collect()} == {0: 0, 1: 0, 2: 0, 5: 5, 9: 5, 7: 5, 3: 3, 8: 3, 4: 3, 6: 3, 10: 10}
    assert H.diameter(graph, exact=True)[2] == 6 and H.diameter(graph)[2] == 4


def test_refresh_equals_a_rebuild_with_joint_tables(spark):
    graph = grid(spark, 4, seed=5)
    members = T.build(T.coordinates(graph, 4), 3)
    for correlated in (False, True):
        joints = simulate.smooth_joint(G.adjacent_pairs(graph), graph.samples, 0.7) if correlated else None
        old = G.UncertainGraph(graph.vertices, graph.edges, graph.samples, joints).settled()
        hit = "eid in (2, 9)"
        samples = graph.samples.selectExpr("eid", "sid", f"case when {hit} then x + 1 else x end as x", "p")
        new = G.UncertainGraph(graph.vertices, graph.edges, samples, joints).settled()
        up = T.refresh(new, members, T.block_weights(old, members), graph.edges.where(hit).select("eid"))
        rows = lambda df: sorted((r.level, r.node, r.x, round(r.c, 9)) for r in df.collect())
        assert rows(up) == rows(T.block_weights(new, members))


def test_tree_bounds_hold(spark):
    graph = grid(spark, 4, seed=8)
    members = lineage.written(T.build(T.coordinates(graph, 4), 3), "members")
    local = S.collect_graph(graph)
    index = T.LocalIndex(local, [tuple(r) for r in members.collect()])
    pairs = [(u, v, 60) for u in range(16) for v in range(16) if u != v]
    got = T.stochastic_bound(spark.createDataFrame(pairs, "u long, v long, l long"), members, T.distances(graph, members), T.distances(graph, members, "hops"), T.block_weights(graph, members), T.exits(graph, members)).collect()
    assert len(got) == len(pairs)
    for r in got:
        rows, _ = K.search(local, {"kind": "wt", "u": r.u, "v": r.v, "l": 60, "k": 1})
        assert r.bound >= (rows[0][0] if rows else 0.0) - 1e-9
        lb, _ = index.bound(r.u, r.v)
        assert r.bound <= 1 and (r.bound == 0 or lb <= 60)


@pytest.mark.parametrize("scope", ["component", "ellipse", "enumerated"])
def test_scopes_keep_the_answers(spark, scope):
    local = S.collect_graph(grid(spark, 4, seed=2))
    q = {"kind": "th", "u": 0, "v": 15, "l": 140, "tau": 0.1}
    want, plain = K.search(local, q, "exact", "constant", "depth")
    got, counts = K.search(local, q, "exact", "combined", scope=scope)
    assert got == want and counts["visited"] <= plain["visited"]
    apart, fewer = K.search(local, q, "exact", "min", exclude_visited=True)
    assert apart == want and fewer["visited"] <= K.search(local, q, "exact", "min")[1]["visited"]


def test_certified_answers_are_the_exact_ones(spark):
    graph = grid(spark, 4, seed=6)
    q = S.make_queries(spark, [(1, "th", 0, 15, 120, 0.3, 0), (2, "th", 0, 15, 135, 0.6, 0)])
    want = {(r.qid, r.path) for r in Q.threshold(graph, q).collect()}
    assert want and {(r.qid, r.path) for r in Q.threshold(graph, q, "bucket", certify=True, t=2).collect()} == want


def test_sampling_error_keeps_its_bound(spark):
    """The share of estimates that are off by more than eps is no more than delta."""
    local = S.collect_graph(grid(spark, 3))
    edges = [local.next[0][0][1]]
    edges.append(next(e for _, e in local.next[1] if e != edges[0]))
    exact = K.Exact(local)
    w, p = exact.pmf(exact.extend(exact.start(edges[0]), *edges, float("inf")))
    limit = int(w[len(w) // 2])
    truth, off, eps = float(p[w <= limit].sum()), 0, 0.1
    for seed in range(200):
        calc = K.Sampling(local, 1107, seed)  # the draws for eps 0.1 and delta 0.05
        w2, p2 = calc.pmf(calc.extend(calc.start(edges[0]), *edges, float("inf")))
        off += abs(float(p2[w2 <= limit].sum()) - truth) > eps
    assert off <= 0.05 * 200


def test_an_edge_that_falls_silent_leaves_the_skyline(spark, tmp_path):
    from upaths.streaming import weights as W

    def at(k, minute, kind, value):
        return (k, f"2024-01-01 00:{minute:02d}:00", 1, kind, value, None)

    batches = [[at(1, 0, "old", 0.01), at(2, 1, "new", 0.05)], [at(3, 20, "new", 0.07)], [at(4, 40, "new", 0.07)], [at(5, 50, "new", 0.07)]]
    for rows in batches:
        df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string")
        df.withColumn("ts", df.ts.cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    events = W.read_arrivals(spark, str(tmp_path / "in")).withWatermark("ts", "0 seconds")
    out = W.run(W.law_skyline(W.running_laws(events), 600), "update", spark).collect()
    first, last = min(r.batch for r in out), max(r.batch for r in out)
    assert {(r.x, r.edges) for r in out if r.batch == first} == {(1, 2)}
    assert sorted((r.x, round(r.c, 6)) for r in out if r.batch == last) == [(5, 0.25), (7, 1.0)]


def test_reference_shortest_paths():
    """The local distances against a plain relaxation."""
    draw = random.Random(2)
    edges = [(i, draw.randrange(20), draw.randrange(20, 40)) for i in range(80)]
    g = K.LocalGraph(edges, [(i, 0, draw.randint(1, 9), 1.0) for i, _, _ in edges])
    best = {0: 0}
    for _ in range(60):
        for e, u, v in edges:
            for a, b in ((u, v), (v, u)):
                if b in best and best[b] + g.least[e] < best.get(a, 1e9):
                    best[a] = best[b] + g.least[e]
    assert g.distances(0) == best


@pytest.mark.parametrize("most, batch", [(2_000_000, 500_000), (2_000_000, 20), (40, 20)])
def test_distances_to_borders_take_few_jobs_and_stay_inside_the_block(spark, monkeypatch, most, batch):
    graph = grid(spark, 8)
    members = T.build(T.coordinates(graph, 8), 3).where("level < 3 or node != 9")
    jobs, keep, local = [], H.written, S.collect_graph(graph)
    monkeypatch.setattr(T, "TASK_ARCS", most)
    monkeypatch.setattr(T, "TASK_ROWS", batch)
    monkeypatch.setattr(H, "written", lambda df, tag: jobs.append(tag) or keep(df, tag))
    block = {(r.level, r.vid): r.node for r in members.collect()}
    for weight, cost in (("min", local.least.__getitem__), ("hops", lambda e: 1)):
        want = {(level, n, v): 0 for (level, v), n in block.items() if level and any(block.get((level, u), n) != n for u, _ in local.next[v])}
        at = list(want)
        while at:
            level, n, v = at.pop()
            for u, e in local.next[v]:
                far = want[level, n, v] + cost(e)
                if block.get((level, u)) == n and far < want.get((level, n, u), 10**9):
                    want[level, n, u] = far
                    at.append((level, n, u))
        got = T.distances(graph, members, weight).collect()
        assert {(r.level, r.node, r.vid): r.dist for r in got} == want and len(got) == len(want)
    assert bool(jobs) == (most == 40)  # only blocks too large for a task relax by joins
