"""Upper bounds of what a prefix can still reach: certain distances, dominating weights, virtual paths, validity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from upaths.functions import pmf
from upaths.plans.lineage import release, written
from upaths.sources.graphs import UncertainGraph, conditionals

EPS = 1e-9


#: Arcs that one job of a relaxation may follow in a row.
STRIDE = 4


def relaxed(start: DataFrame, arcs: DataFrame, group: list[str], on: list[str], cap: bool = False, stride: int = STRIDE, max_rounds: int = 100_000) -> DataFrame:
    """Least distances: start(group.., vid, dist) carried over arcs(on.., a, b, x) from b to a until nothing gets better.

    A round follows up to `stride` arcs from the vertices that got better in the last one, in one job, and is written
    to the shared folder; the table before it is deleted, so a plan is never longer than one round. The driver reads
    whether anything got better. cap: start has a column cap, part of the group, and greater distances are dropped.
    """
    group = [*group, "cap"] if cap else group
    arcs = written(arcs.select(*on, "a", "b", "x"), "arcs")
    best = written(start.select(*group, "vid", "dist", F.lit(True).alias("better")), "reached")
    for _ in range(max_rounds):
        front, steps = best.where("better").select(*group, "vid", "dist"), None
        for _ in range(stride):
            hit = front.join(arcs.withColumnRenamed("b", "vid"), [*on, "vid"]).withColumn("dist", F.col("dist") + F.col("x"))
            hit = hit.where(F.col("dist") <= F.col("cap")) if cap else hit
            front = hit.groupBy(*group, F.col("a").alias("vid")).agg(F.min("dist").alias("dist"))
            steps = front if steps is None else steps.unionByName(front)
        new = steps.groupBy(*group, "vid").agg(F.min("dist").alias("new"))
        better = F.col("new").isNotNull() & (F.col("dist").isNull() | (F.col("new") < F.col("dist")))
        after = best.drop("better").join(new, [*group, "vid"], "full").select(*group, "vid", F.least("dist", "new").alias("dist"), better.alias("better"))
        after = written(after, "reached")
        release(best)
        best = after
        if best.where("better").isEmpty():
            break
    else:
        raise RuntimeError(f"distances did not settle in {max_rounds} rounds")
    release(arcs)
    return best.drop("better")


def reverse_distances(graph: UncertainGraph, targets: DataFrame, weight: str = "min", **options) -> DataFrame:
    """(target, vid, dist): least certain weight (or hops) from every vertex to each target, by relaxation joins.

    weight: 'min', 'hops' or 'mean'. targets may have a column cap: vertices further away are left out, so that only
    the surroundings of a target that a limit allows are visited.
    """
    if weight == "hops":
        cost = graph.edges.select("eid", F.lit(1).cast("long").alias("x"))
    elif weight == "mean":
        cost = graph.samples.groupBy("eid").agg(F.sum(F.col("x") * F.col("p")).alias("x"))
    else:
        cost = graph.minima()
    back = graph.arcs().join(cost, "eid").groupBy("a", "b").agg(F.min("x").alias("x"))
    zero = F.lit(0.0) if weight == "mean" else F.lit(0).cast("long")
    cap = "cap" in targets.columns
    start = targets.select("target", *(["cap"] if cap else []), F.col("target").alias("vid"), zero.alias("dist"))
    return relaxed(start, back, ["target"], [], cap, **options).select("target", "vid", "dist")


def rest_within(graph: UncertainGraph, queries: DataFrame) -> DataFrame:
    """(v, b, lb): least weight from b to the end of a query, of the vertices from which some query's limit allows it."""
    ends = queries.groupBy(F.col("v").alias("target")).agg(F.max("l").alias("cap"))
    return reverse_distances(graph, ends).select(F.col("target").alias("v"), F.col("vid").alias("b"), F.col("dist").alias("lb"))


def shortest(graph: UncertainGraph, queries: DataFrame, weight: str = "mean") -> DataFrame:
    """(qid, dist): the single-number answer that ignores uncertainty."""
    far = reverse_distances(graph, queries.select(F.col("v").alias("target")).distinct(), weight)
    return queries.join(far, (F.col("v") == F.col("target")) & (F.col("u") == F.col("vid"))).select("qid", "dist")


def diameter(graph: UncertainGraph, weight: str = "min", exact: bool = False) -> tuple[int, int, float]:
    """(u, v, length) of the longest of all shortest ways: exactly, from every vertex (for small graphs); or a lower bound of
    it by two sweeps, from the smallest vertex to the one furthest from it, and from that one on."""
    if exact:
        far = reverse_distances(graph, graph.vertices.select(F.col("vid").alias("target")), weight)
        top = far.agg(F.max(F.struct("dist", (-F.col("vid")).alias("v"), (-F.col("target")).alias("t"))).alias("m")).select("m.*").first()
        return -top["v"], -top["t"], top["dist"]
    at = graph.vertices.agg(F.min("vid")).first()[0]
    for _ in range(2):
        start, far = at, reverse_distances(graph, graph.vertices.where(F.col("vid") == at).select(F.col("vid").alias("target")), weight)
        top = far.agg(F.max(F.struct("dist", (-F.col("vid")).alias("v"))).alias("m")).select("m.*").first()
        at = -top["v"]
    return start, at, top["dist"]


def ellipse(graph: UncertainGraph, queries: DataFrame) -> DataFrame:
    """(qid, eid): edges that can lie on a path within the limit: way there, the edge's least value, way on."""
    to_v = rest_within(graph, queries).withColumnRenamed("lb", "on")
    mirrored = UncertainGraph(graph.vertices, graph.edges.select("eid", F.col("v").alias("u"), F.col("u").alias("v")), graph.samples, None, graph.directed)
    from_u = rest_within(mirrored, queries.select(F.col("u").alias("v"), "l")).select(F.col("v").alias("u"), F.col("b").alias("a"), F.col("lb").alias("there"))
    arcs = graph.arcs().join(graph.minima(), "eid")
    rows = queries.select("qid", "u", "v", "l").join(from_u, "u").join(arcs, "a").join(to_v, ["v", "b"])
    return rows.where(F.col("there") + F.col("x") + F.col("on") <= F.col("l")).select("qid", "eid").distinct()


def components(graph: UncertainGraph, max_rounds: int = 60) -> DataFrame:
    """(vid, component): the smallest vertex that links reach, whatever the direction; by hanging each vertex on the
    smallest neighbour, and then on that one's, so that rounds grow with the logarithm of the diameter."""
    label = written(graph.vertices.select("vid", F.col("vid").alias("component")), "label")
    ends = written(graph.edges.select("u", "v").unionByName(graph.edges.select(F.col("v").alias("u"), F.col("u").alias("v"))), "ends")
    for _ in range(max_rounds):
        near = ends.join(label.select(F.col("vid").alias("v"), "component"), "v").groupBy(F.col("u").alias("vid")).agg(F.min("component").alias("new"))
        hung = label.join(near, "vid", "left").select("vid", "component", F.least("component", F.coalesce("new", "component")).alias("to"))
        # the smallest label that a member of the component saw is the component's, and its own label's in turn
        moved = hung.groupBy("component").agg(F.min("to").alias("to"))
        jumped = moved.join(moved.select(F.col("component").alias("to"), F.col("to").alias("further")), "to", "left").select("component", F.least("to", F.coalesce("further", "to")).alias("to"))
        after = written(label.join(jumped, "component").select("vid", F.col("to").alias("component"), (F.col("to") < F.col("component")).alias("moved")), "label")
        release(label)
        done = after.where("moved").isEmpty()
        label, after = after, None
        if done:
            break
    else:
        raise RuntimeError("components did not settle")
    release(ends)
    return label.select("vid", "component")


def scope_edges(graph: UncertainGraph, queries: DataFrame, scope: str, max_hops: int = 16) -> DataFrame:
    """(qid, eid): the edges whose weights the dominating one of a query has to cover.

    'all' edges; those of the query's 'component'; those in its 'ellipse'; or those of its 'enumerated' simple paths
    of up to max_hops edges. Each is a subset of the one before, so bounds get tighter and dearer in that order.
    """
    if scope == "all":
        return queries.select("qid").crossJoin(graph.edges.select("eid"))  # a row a query and edge is the result itself
    if scope == "component":
        at = components(graph)
        mine = queries.join(at, F.col("u") == F.col("vid")).select("qid", "component")
        return graph.edges.join(at, F.col("u") == F.col("vid")).select("eid", "component").join(mine, "component").select("qid", "eid")
    if scope == "ellipse":
        return ellipse(graph, queries)
    if scope == "enumerated":
        from upaths.operators.search import enumerate_paths

        paths = enumerate_paths(graph, queries, max_hops, limit=True)
        steps = paths.select("qid", F.explode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path") - 1), lambda a, b: F.struct(a.alias("a"), b.alias("b")))).alias("s"))
        return steps.select("qid", "s.a", "s.b").distinct().join(graph.arcs(), ["a", "b"]).select("qid", "eid").distinct()
    raise ValueError(f"no scope {scope}")


def scope_skyline(graph: UncertainGraph, queries: DataFrame, scope: str = "all", dominance: str = "marginal", max_hops: int = 16) -> DataFrame:
    """(qid, x, c, p): each query's dominating edge weight over the edges of its scope."""
    points = edge_cdf_points(graph, dominance)
    if scope == "all":  # one weight for all queries: no row a query and edge
        top = dominating_pmf(points.withColumn("g", F.lit(0)), ["g"]).drop("g")
        return queries.select("qid").crossJoin(F.broadcast(top))  # as many points as an edge has values
    return dominating_pmf(scope_edges(graph, queries, scope, max_hops).join(points, "eid").select("qid", "x", "c"), ["qid"])


def virtual_path_joint(law: DataFrame, joint: DataFrame, hops: int) -> DataFrame:
    """(w, p): distribution of a path of so many hops whose edges all have one law and, between neighbours, one joint
    table: the virtual path where correlations of the virtual edges are given. law(s, x, p), joint(s1, s2, p)."""
    marg = law.select(F.col("s").alias("s1"), F.col("p").alias("m"))
    cond = joint.join(marg, "s1").select(F.col("s1").alias("s"), F.col("s2"), (F.col("p") / F.col("m")).alias("pc"))
    value = law.select(F.col("s").alias("s2"), F.col("x").alias("x2"))
    state = law.select("s", F.col("x").alias("w"), "p")
    for _ in range(hops - 1):
        state = state.join(cond, "s").join(value, "s2").groupBy(F.col("s2").alias("s"), (F.col("w") + F.col("x2")).alias("w")).agg(F.sum(F.col("p") * F.col("pc")).alias("p"))
    return state.groupBy("w").agg(F.sum("p").alias("p")).where("p > 0")


def edge_cdf_points(graph: UncertainGraph, dominance: str = "marginal") -> DataFrame:
    """(eid, x, c): cdf points of every edge; 'conditional' adds each edge's law given each value of a neighbour,
    which a bound needs where weights are correlated."""
    own = Window.partitionBy("eid").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    points = graph.samples.select("eid", "x", F.sum("p").over(own).alias("c"))
    if dominance == "conditional" and graph.joints is not None:
        cond = conditionals(graph).join(graph.samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), "x"), ["e2", "s2"])
        given = Window.partitionBy("e1", "s1", "e2").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
        points = points.unionByName(cond.select(F.col("e2").alias("eid"), "x", F.sum("pc").over(given).alias("c")))
    return points


def dominating_pmf(points: DataFrame, by: list[str]) -> DataFrame:
    """Points (by, x, c) -> (by, x, c, p): the weight that is smaller in stochastic order than every edge of a group.

    Of equal values the larger cdf stays, and of rising values only new maxima. Mergeable: the result of groups is
    the result of their results.
    """
    top = points.groupBy(*by, "x").agg(F.max("c").alias("c"))
    before = Window.partitionBy(*by).orderBy("x").rowsBetween(Window.unboundedPreceding, -1)
    kept = top.withColumn("prev", F.coalesce(F.max("c").over(before), F.lit(0.0))).where(F.col("c") > F.col("prev") + 1e-12)
    return kept.select(*by, "x", "c", (F.col("c") - F.col("prev")).alias("p"))


def virtual_path_cdf(sky: Column, hops: Column, at: Column) -> Column:
    """Cdf bound at a value of a path of so many hops whose edges all have the dominating weight: the edge's cdf after
    all other hops took the smallest value. sky: array of (x, c)."""
    least = F.array_min(F.transform(sky, lambda s: s["x"]))
    room = at - (hops - 1) * least
    return F.when(hops <= 0, (at >= 0).cast("double")).otherwise(F.coalesce(F.array_max(F.transform(F.filter(sky, lambda s: s["x"] <= room), lambda s: s["c"])), F.lit(0.0)))


def virtual_path_mixed(segments: list[tuple[Column, Column]], at: Column) -> Column:
    """The same for segments (sky, hops) of different weights: the least over the segments."""
    least = [F.coalesce(F.array_min(F.transform(s, lambda r: r["x"])), F.lit(0)) for s, _ in segments]
    total = sum((n * m for (_, n), m in zip(segments, least)), F.lit(0))

    def part(sky, hops, m):  # a default argument of the inner function would be bound to the element's index
        return F.when(hops <= 0, 1.0).otherwise(F.coalesce(F.array_max(F.transform(F.filter(sky, lambda r: r["x"] <= at - total + m), lambda r: r["c"])), F.lit(0.0)))

    parts = [part(s, n, m) for (s, n), m in zip(segments, least)]
    return F.when(at < 0, 0.0).otherwise(F.least(*parts, F.lit(1.0)))


def score_constant(state: DataFrame, limit: Column) -> DataFrame:
    """(path_id, score): mass of the prefix within the limit."""
    return state.groupBy("path_id").agg(F.sum(F.when(F.col("w") <= limit, F.col("p")).otherwise(0.0)).alias("score"))


def score_min(state: DataFrame, limit: Column, rest: Column) -> DataFrame:
    """(path_id, score): mass within the limit less the least weight that is still to come."""
    return state.groupBy("path_id").agg(F.sum(F.when(F.col("w") <= limit - rest, F.col("p")).otherwise(0.0)).alias("score"))


def dominates(a: DataFrame, b: DataFrame) -> DataFrame:
    """(first_dominates): whether a's cdf is nowhere below b's; both are (x, p), of one variable each."""
    pair = a.select("x", F.col("p").alias("pa"), F.lit(0.0).alias("pb")).unionByName(b.select("x", F.lit(0.0).alias("pa"), F.col("p").alias("pb")))
    return dominates_by(pair.withColumn("g", F.lit(0)), ["g"]).select("first_dominates")


def dominates_by(pairs: DataFrame, by: list[str]) -> DataFrame:
    """Rows (by, x, pa, pb) of two laws a group -> (by, first_dominates). One window a group, as long as its values."""
    steps = pairs.groupBy(*by, "x").agg(F.sum("pa").alias("pa"), F.sum("pb").alias("pb"))
    w = Window.partitionBy(*by).orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    run = steps.withColumn("ca", F.sum("pa").over(w)).withColumn("cb", F.sum("pb").over(w))
    return run.groupBy(*by).agg(F.bool_and(F.col("ca") >= F.col("cb") - EPS).alias("first_dominates"))
