"""Distribution of a path's weight: exact, bucketed, sampled; as DataFrame plans over paths.

Paths: (path_id, path ARRAY<BIGINT>) of vertices. State rows: (path_id, e, s, w, p): mass p of total w with the last
edge e at its sample s.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from upaths.functions import draws, pmf
from upaths.plans.lineage import written
from upaths.sources.graphs import UncertainGraph, conditionals

EPS = 1e-9


def path_edges(graph: UncertainGraph, paths: DataFrame) -> DataFrame:
    """(path_id, k, eid): the edges of each path in order."""
    steps = paths.select("path_id", F.posexplode(F.zip_with(F.slice("path", 1, F.size("path") - 1), F.slice("path", 2, F.size("path") - 1), lambda a, b: F.struct(a.alias("a"), b.alias("b")))).alias("k", "s"))
    return steps.select("path_id", "k", "s.a", "s.b").join(graph.arcs(), ["a", "b"]).select("path_id", "k", "eid")


def _longest(steps: DataFrame) -> int:
    return (steps.agg(F.max("k")).first()[0] or 0) + 1


def conditional_step(state: DataFrame, nxt: DataFrame, graph: UncertainGraph) -> DataFrame:
    """One exact step: state joined to the next edge's samples, by conditional where the two edges have a joint table.
    Paths without a next edge keep their rows."""
    rows = state.join(nxt, "path_id", "left")
    ended = F.col("e2").isNull()
    if graph.joints is None:
        mass = F.col("p2")
    else:
        cond = conditionals(graph).select(F.col("e1").alias("e"), F.col("s1").alias("s"), "e2", "s2", "pc")
        linked = cond.select("e", "e2", F.lit(True).alias("linked")).distinct()
        rows = rows.join(linked, ["e", "e2"], "left").join(cond, ["e", "s", "e2", "s2"], "left")
        mass = F.when(F.col("linked"), F.coalesce("pc", F.lit(0.0))).otherwise(F.col("p2"))
    out = rows.select("path_id", F.coalesce("e2", "e").alias("e"), F.when(ended, F.col("s")).otherwise(F.col("s2")).alias("s"), (F.col("w") + F.coalesce("x2", F.lit(0))).alias("w"), (F.col("p") * F.when(ended, 1.0).otherwise(mass)).alias("p"))
    return out.where("p > 0")


def _chain(graph: UncertainGraph, paths: DataFrame):
    """(first states, function of the hop giving (path_id, e2, s2, x2, p2), number of hops)."""
    steps = written(path_edges(graph, paths), "steps")
    smp = graph.samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("x").alias("x2"), F.col("p").alias("p2"))
    at = lambda k: steps.where(F.col("k") == k).select("path_id", F.col("eid").alias("e2")).join(smp, "e2")
    first = at(0).select("path_id", F.col("e2").alias("e"), F.col("s2").alias("s"), F.col("x2").alias("w"), F.col("p2").alias("p"))
    return first, at, _longest(steps)


def exact_states(graph: UncertainGraph, paths: DataFrame, limit: Column | None = None) -> DataFrame:
    """Chain evaluation, one join and one aggregation a hop; equal (sample, total) cells merge.

    limit: cells above it are dropped as they arise, which leaves every probability at or below it unchanged.
    """
    state, at, hops = _chain(graph, paths)
    for k in range(1, hops):
        state = conditional_step(state, at(k), graph)
        if limit is not None:
            state = state.where(F.col("w") <= limit)
        state = state.groupBy("path_id", "e", "s", "w").agg(F.sum("p").alias("p"))
    return state


def exact_pmf(graph: UncertainGraph, paths: DataFrame, correlated: bool = True) -> DataFrame:
    """(path_id, w, p): exact distribution of each path's weight."""
    g = graph if correlated else UncertainGraph(graph.vertices, graph.edges, graph.samples, None, graph.directed)
    return exact_states(g, paths).groupBy("path_id", "w").agg(F.sum("p").alias("p"))


def exact_pmf_product(graph: UncertainGraph, paths: DataFrame) -> DataFrame:
    """The same by enumerating whole sample vectors: product of pair joints over the inner edges' own masses. For tests."""
    steps = path_edges(graph, paths)
    smp = graph.samples
    n = _longest(steps)
    joint = None
    if graph.joints is not None:
        j = graph.joints
        joint = j.unionByName(j.select(F.col("e2").alias("e1"), F.col("e1").alias("e2"), F.col("s2").alias("s1"), F.col("s1").alias("s2"), "p"))
    first = steps.where("k = 0").join(smp, "eid").select("path_id", "eid", "sid", F.col("x").alias("w"), F.col("p").alias("num"), F.lit(1.0).alias("den"), F.col("p").alias("own"))
    out, rows = first.select("path_id", "w", "num", "den", F.lit(0).alias("k")), first
    for k in range(1, n):
        nxt = steps.where(F.col("k") == k).join(smp, "eid").select("path_id", F.col("eid").alias("eid2"), F.col("sid").alias("sid2"), F.col("x").alias("x2"), F.col("p").alias("p2"))
        rows = rows.join(nxt, "path_id")
        if joint is not None:
            has = joint.select(F.col("e1").alias("eid"), F.col("e2").alias("eid2"), F.lit(True).alias("linked")).distinct()
            cell = joint.select(F.col("e1").alias("eid"), F.col("e2").alias("eid2"), F.col("s1").alias("sid"), F.col("s2").alias("sid2"), F.col("p").alias("pj"))
            rows = rows.join(has, ["eid", "eid2"], "left").join(cell, ["eid", "eid2", "sid", "sid2"], "left")
            pair = F.when(F.col("linked"), F.coalesce("pj", F.lit(0.0))).otherwise(F.col("own") * F.col("p2"))
        else:
            pair = F.col("own") * F.col("p2")
        # the first pair replaces the first edge's own mass; later pairs divide by the shared edge's
        num = pair if k == 1 else F.col("num") * pair
        den = F.col("den") if k == 1 else F.col("den") * F.col("own")
        rows = rows.select("path_id", F.col("eid2").alias("eid"), F.col("sid2").alias("sid"), (F.col("w") + F.col("x2")).alias("w"), num.alias("num"), den.alias("den"), F.col("p2").alias("own"))
        out = out.unionByName(rows.select("path_id", "w", "num", "den", F.lit(k).alias("k")))
    last = steps.groupBy("path_id").agg(F.max("k").alias("k"))
    return out.join(last, ["path_id", "k"]).groupBy("path_id", "w").agg(F.sum(F.col("num") / F.col("den")).alias("p")).where("p > 0")


def trim_samples(graph: UncertainGraph, paths: DataFrame, limit: int) -> DataFrame:
    """(path_id, k, eid, sid, x, p) of samples that can be part of a total within the limit: at most what the other
    edges' smallest values leave."""
    rows = path_edges(graph, paths).join(graph.samples, "eid")
    least = rows.groupBy("path_id", "k").agg(F.min("x").alias("lo"))
    left = least.withColumn("rest", F.sum("lo").over(Window.partitionBy("path_id")) - F.col("lo")).select("path_id", "k", "rest")
    return rows.join(left, ["path_id", "k"]).where(F.col("x") <= limit - F.col("rest")).select("path_id", "k", "eid", "sid", "x", "p")


def reach_probability(graph: UncertainGraph, paths: DataFrame, limit: int, method: str = "exact", t: int = 50, draws_n: int = 500, seed: int = 42) -> DataFrame:
    """(path_id, reach): probability that the path's weight is at most the limit."""
    if method == "exact":
        cells = exact_states(graph, paths, F.lit(limit)).where(F.col("w") <= limit).groupBy("path_id").agg(F.sum("p").alias("reach"))
        return paths.select("path_id").join(cells, "path_id", "left").select("path_id", F.coalesce("reach", F.lit(0.0)).alias("reach"))
    if method == "bucket":
        return reach_interval(graph, paths, limit, t).select("path_id", F.col("mid").alias("reach"))
    return estimate_reach(graph, paths, limit, draws_n, seed).select("path_id", "reach")


def confident_weight(dist: DataFrame, tau: float) -> DataFrame:
    """(path_id, q): the smallest value whose cdf reaches tau."""
    w = Window.partitionBy("path_id").orderBy("w").rowsBetween(Window.unboundedPreceding, 0)
    return dist.withColumn("c", F.sum("p").over(w)).where(F.col("c") >= tau - EPS).groupBy("path_id").agg(F.min("w").alias("q"))


def region_array(graph: UncertainGraph, e1: int, mid: int, e2: int, limit: int) -> DataFrame:
    """(y, i, j, ws, pr, inside): for each value y of the middle edge, the array of its neighbours' sample sums and
    conditional masses, and whether a cell lies in the region within the limit."""
    cond = conditionals(graph).where(F.col("e1") == mid).join(graph.samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("x").alias("x2")), ["e2", "s2"])
    a = cond.where(F.col("e2") == e1).select("s1", F.col("s2").alias("i"), F.col("x2").alias("xa"), F.col("pc").alias("pa"))
    b = cond.where(F.col("e2") == e2).select("s1", F.col("s2").alias("j"), F.col("x2").alias("xb"), F.col("pc").alias("pb"))
    y = graph.samples.where(F.col("eid") == mid).select(F.col("sid").alias("s1"), F.col("x").alias("y"))
    ws = F.col("xa") + F.col("xb")
    return a.join(b, "s1").join(y, "s1").select("y", "i", "j", ws.alias("ws"), (F.col("pa") * F.col("pb")).alias("pr"), (ws + F.col("y") <= limit).alias("inside"))


def region_mass(graph: UncertainGraph, e1: int, mid: int, e2: int, limit: int) -> DataFrame:
    """(y, mass): mass of the region for each middle value, 0 where it is empty."""
    cells = region_array(graph, e1, mid, e2, limit).groupBy("y").agg(F.sum(F.when(F.col("inside"), F.col("pr"))).alias("mass"))
    ys = graph.samples.where(F.col("eid") == mid).select(F.col("x").alias("y"))
    return ys.join(cells, "y", "left").select("y", F.coalesce("mass", F.lit(0.0)).alias("mass"))


def superpath_reach(prefix: DataFrame, suffix: DataFrame, limit: int) -> DataFrame:
    """Prefix states (s, w without the shared edge, x of it, p) and suffix (s, w, p given s) -> (reach)."""
    rows = prefix.join(suffix.select("s", F.col("w").alias("w2"), F.col("p").alias("p2")), "s").where(F.col("w") + F.col("x") + F.col("w2") <= limit)
    return rows.agg(F.coalesce(F.sum(F.col("p") * F.col("p2")), F.lit(0.0)).alias("reach"))


# ---- bucket approximation --------------------------------------------------------------------------------------------


def bucketed(state: DataFrame, t: int, side: str, rule: str = "mass", when: Column | None = None) -> DataFrame:
    """Compressed state rows: within each (path, sample of the last edge) masses are taken relative to the group's
    whole, values gathered greedily into buckets, and each bucket replaced by one of its ends."""
    packed = state.groupBy("path_id", "e", "s").agg(F.sum("p").alias("m"), F.array_sort(F.collect_list(F.struct(F.col("w").alias("x"), "p"))).alias("pmf"), F.bool_and(F.lit(True) if when is None else when).alias("on"))
    share = F.transform("pmf", lambda c: F.struct(c["x"].alias("x"), (c["p"] / F.col("m")).alias("p")))
    packed = packed.withColumn("pmf", share)
    cells = F.when(F.col("on"), pmf.pmf_compress(F.col("pmf"), t, side, rule)).otherwise(F.col("pmf"))
    return packed.select("path_id", "e", "s", "m", F.explode(cells).alias("c")).select("path_id", "e", "s", F.col("c.x").alias("w"), (F.col("c.p") * F.col("m")).alias("p"))


def bucket_chain(graph: UncertainGraph, paths: DataFrame, limit: int, t: int, side: str, rule: str = "mass") -> DataFrame:
    """(path_id, reach): one side of the approximation; the last edge is added to compressed states and summed."""
    state, at, hops = _chain(graph, paths)
    last = paths.select("path_id", (F.size("path") - 2).alias("n"))
    for k in range(1, hops):
        # a path that ended before is not compressed once more
        state = conditional_step(bucketed(state.join(last, "path_id"), t, side, rule, F.col("n") >= k), at(k), graph).groupBy("path_id", "e", "s", "w").agg(F.sum("p").alias("p"))
    return state.groupBy("path_id").agg(F.sum(F.when(F.col("w") <= limit, F.col("p")).otherwise(0.0)).alias("reach"))


def reach_interval(graph: UncertainGraph, paths: DataFrame, limit: int, t: int = 50, rule: str = "mass") -> DataFrame:
    """(path_id, lo, hi, mid, bound): certified ends, their mean, and what the mean is off by at most."""
    lo = bucket_chain(graph, paths, limit, t, "lo", rule).withColumnRenamed("reach", "lo")
    hi = bucket_chain(graph, paths, limit, t, "hi", rule).withColumnRenamed("reach", "hi")
    hops = paths.select("path_id", (F.size("path") - 1).alias("hops"))
    return lo.join(hi, "path_id").join(hops, "path_id").select("path_id", "lo", "hi", ((F.col("lo") + F.col("hi")) / 2).alias("mid"), (F.greatest(F.lit(0), F.col("hops") - 1) / (2.0 * t)).alias("bound"))


# ---- sampling --------------------------------------------------------------------------------------------------------


def sample_size(eps: float, delta: float) -> int:
    """Draws after which the estimate is off by more than eps with probability delta at most."""
    return math.ceil(3 * math.log(2 / delta) / eps**2)


def achieved_eps(n: int, delta: float) -> float:
    return math.sqrt(3 * math.log(2 / delta) / n)


def estimate_reach(graph: UncertainGraph, paths: DataFrame, limit: int, n: int = 500, seed: int = 42, fast: bool = False) -> DataFrame:
    """(path_id, reach, stderr): walks along each path, the first edge by its own law, each further one by its
    conditional on the one before; a draw picks a sample by the running mass it falls into."""
    spark = paths.sparkSession
    steps = written(path_edges(graph, paths), "steps")
    text = paths.select("path_id", pmf.path_text(F.col("path")).alias("name"))
    own = Window.partitionBy("e2").orderBy("s2").rowsBetween(Window.unboundedPreceding, 0)
    smp = graph.samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("x").alias("x2"), F.col("p").alias("p2"))
    plain = smp.withColumn("c2", F.sum("p2").over(own)).withColumn("c1", F.col("c2") - F.col("p2"))
    walk = text.crossJoin(spark.range(n).select(F.col("id").alias("draw")))  # n draws a path: the sample itself
    cond = linked = None
    if graph.joints is not None:
        given = Window.partitionBy("e", "s", "e2").orderBy("s2").rowsBetween(Window.unboundedPreceding, 0)
        cond = conditionals(graph).select(F.col("e1").alias("e"), F.col("s1").alias("s"), "e2", "s2", "pc")
        linked = cond.select("e", "e2", F.lit(True).alias("linked")).distinct()
        cond = cond.withColumn("d2", F.sum("pc").over(given)).withColumn("d1", F.col("d2") - F.col("pc"))
    state = walk.select("path_id", "name", "draw", F.lit(None).cast("long").alias("e"), F.lit(None).cast("int").alias("s"), F.lit(0).cast("long").alias("w"))
    for k in range(_longest(steps)):
        edge = steps.where(F.col("k") == k).select("path_id", F.col("eid").alias("e2"))
        if fast:
            u = draws.fast_uniform(F.lit(seed), F.col("name"), F.col("draw"), F.lit(k))
        else:
            u = draws.uniform(F.concat_ws("|", F.lit(str(seed)), F.col("name"), F.col("draw").cast("string"), F.lit(str(k))))
        rows = state.join(edge, "path_id", "left").withColumn("u", u)
        if cond is not None and k:
            rows = rows.join(linked, ["e", "e2"], "left").join(plain, "e2", "left").join(cond, ["e", "s", "e2", "s2"], "left")
            lo, hi = F.when(F.col("linked"), F.col("d1")).otherwise(F.col("c1")), F.when(F.col("linked"), F.col("d2")).otherwise(F.col("c2"))
        else:
            rows = rows.join(plain, "e2", "left")
            lo, hi = F.col("c1"), F.col("c2")
        hit = rows.where(F.col("e2").isNull() | ((lo <= F.col("u") + 1e-12) & (F.col("u") + 1e-12 < hi)))
        state = hit.select("path_id", "name", "draw", F.coalesce("e2", "e").alias("e"), F.coalesce("s2", "s").alias("s"), (F.col("w") + F.coalesce("x2", F.lit(0))).alias("w"))
    done = state
    hit = (F.col("w") <= limit).cast("double")
    out = done.groupBy("path_id").agg((F.sum(hit) / float(n)).alias("reach"))
    return out.withColumn("stderr", F.sqrt(F.col("reach") * (1 - F.col("reach")) / float(n)))
