"""The partition tree's parts equal plain ones, and no table that is held has a row a level and edge."""

import random

from upaths.operators import partition_tree as T
from upaths.plans import workloads as W
from upaths.sources.graphs import UncertainGraph


def web(spark, n=40, m=160, seed=3):
    r, ends = random.Random(seed), set()
    while len(ends) < m:
        ends.add(tuple(sorted(r.sample(range(n), 2))))
    edges = [(i, a, b) for i, (a, b) in enumerate(sorted(ends))]
    samples = [(e, s, x, 0.5) for e, _, _ in edges for s, x in enumerate(sorted(r.sample(range(1, 30), 2)))]
    frames = spark.range(n).withColumnRenamed("id", "vid"), spark.createDataFrame(edges, "eid long, u long, v long"), spark.createDataFrame(samples, "eid long, sid int, x long, p double")
    return UncertainGraph(*frames), edges, samples


def skyline(points):
    out, top = [], 0.0
    for x, c in sorted(points, key=lambda r: (r[0], -r[1])):
        if c > top:
            out, top = [*out, (x, c)], c
    return out


def test_parts_of_the_tree_equal_plain_ones(spark):
    graph, edges, samples = web(spark)
    blocks = T.build(graph.vertices.selectExpr("vid", "vid % 7 as c0", "vid as c1"), 3)
    groups = T.given(graph, graph.vertices.selectExpr("vid", "vid % 4 as `group`"))  # not cut in two
    for members in (blocks, groups):
        node = {(r.vid, r.level): r.node for r in members.collect()}
        levels = sorted({n for _, n in node})
        cross = {(n, e, u, v, node[u, n], node[v, n]) for n in levels for e, u, v in edges if node[u, n] != node[v, n]}
        held = T.Placed(graph, members).settled()
        for way in (None, held):
            assert sorted(map(tuple, T.crossing(graph, members, way).collect())) == sorted(cross)
            assert sorted(map(tuple, T.borders(graph, members, way).collect())) == sorted({(n, b, w) for n, _, u, v, nu, nv in cross for b, w in ((nu, u), (nv, v))})
            points = {e: [(x, (s + 1) / 2) for e2, s, x, _ in samples if e2 == e] for e, _, _ in edges}
            leaving, inside = {}, {}
            for n, e, _, _, nu, nv in cross:
                for b in (nu, nv):
                    leaving.setdefault((n, b), []).extend(points[e])
            for n in levels:
                for e, u, v in edges:
                    if node[u, n] == node[v, n]:
                        inside.setdefault((n, node[u, n]), []).extend(points[e])
            for got, want in ((T.exits(graph, members, held=way), leaving), (T.block_weights(graph, members, held=way), inside)):
                assert sorted((r.level, r.node, r.x, r.c) for r in got.collect()) == sorted((*k, x, c) for k, p in want.items() for x, c in skyline(p))


def test_an_index_is_built_without_a_row_a_level_and_edge(spark, monkeypatch):
    graph, edges, _ = web(spark)
    sizes, kept = {}, []

    def counted(write):
        def run(df, tag):
            out = write(df, tag)
            kept.append(out)
            sizes[tag] = max(sizes.get(tag, 0), out.count())
            return out

        return run

    for module in (W, T):
        monkeypatch.setattr(module, "written", counted(module.written))
    row = W._index_cost(spark, "web", graph, graph.vertices.selectExpr("vid", "vid % 7 as c0", "vid as c1"))
    assert row[3] > len(edges) and max(n for tag, n in sizes.items() if tag not in ("members", "borders", "distances", "hops", "weights", "exits")) <= len(edges)
    from upaths.plans.lineage import _folder

    assert not any(_folder(spark, t.written_to, lambda fs, p: fs.exists(p)) for t in kept if t.written_to.split("upaths-")[1].split("-")[0] in ("members", "ends", "borders", "distances", "hops", "weights", "exits"))
