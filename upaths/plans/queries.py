"""The user's side: threshold and top-k queries, planned and run; comparison, measures, baselines."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from upaths.functions import pmf
from upaths.operators import distributions as D
from upaths.operators import heuristics as H
from upaths.operators import search as S
from upaths.plans.lineage import written
from upaths.sources.graphs import UncertainGraph

EPS = 1e-9


@dataclass
class Plan:
    where: str  # 'local' or 'distributed'
    method: str
    bound: str
    order: str
    reason: str

    def text(self) -> str:
        return f"search {self.where}: {self.order} order, {self.method} distributions, {self.bound} bound ({self.reason})"


def choose(graph: UncertainGraph, method: str = "exact", bound: str = "combined") -> Plan:
    """Local if the graph fits a checked broadcast, else sweeps with the bound that joins can compute. Both give the
    same answers; a method that sweeps do not have is refused, never replaced."""
    n = graph.samples.agg(F.count(F.lit(1))).first()[0]
    if 100 * n <= S.LOCAL_BYTES:
        return Plan("local", method, bound, "best", f"{n} samples fit a broadcast")
    if method != "exact":
        raise ValueError(f"{n} samples are too many to broadcast: no distributed plan with {method} distributions")
    return Plan("distributed", method, "min", "level", f"{n} samples are too many to broadcast")


def _kind(queries: DataFrame, kind: str) -> DataFrame:
    return queries.withColumn("kind", F.lit(kind))


def _columns(found: DataFrame) -> DataFrame:
    """Answers of a distributed plan, with the columns of the local one."""
    weight = F.col("q_weight") if "q_weight" in found.columns else F.lit(None)
    return found.select("qid", F.col("name").alias("path"), "hops", "reach", weight.cast("long").alias("q_weight"), "rank", F.lit(True).alias("complete"))


def threshold(graph: UncertainGraph, queries: DataFrame, method: str = "exact", bound: str = "combined", order: str = "best", certify: bool = False, max_hops: int | None = None, **options) -> DataFrame:
    """(qid, path, hops, reach, ...): all paths that keep the limit with probability tau at least.

    certify: bucket answers whose interval holds tau are computed exactly before they are decided. Graphs too large for
    the local plan have exact distributions only; another method is refused there. No plan stops before it is through,
    unless max_hops or max_expansions ask for it.
    """
    plan = choose(graph, method, bound)
    if plan.where == "distributed":
        rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc(F.round("reach", 9)), "hops", "path"))
        found = S.sweep(graph, queries, max_hops)
        return found.select("qid", pmf.path_text(F.col("path")).alias("path"), "hops", "reach", F.lit(None).cast("long").alias("q_weight"), rank.alias("rank"), F.lit(max_hops is None).alias("complete"))
    if method == "bucket" and certify:
        return certified(graph, queries, bound, order, **options)
    return S.local_search(graph, _kind(queries, "th"), method, bound, order, **options)


def certified(graph: UncertainGraph, queries: DataFrame, bound: str = "combined", order: str = "best", t: int = 50, **options) -> DataFrame:
    """Threshold answers by buckets, exact where it matters.

    The upper side of the buckets keeps every answer; those that the lower side reaches tau with are certain, and only
    paths whose interval holds tau get their exact distribution. reach is the upper side's for certain answers.
    """
    asked = _kind(queries, "th")
    high = written(S.local_search(graph, asked, "bucket_hi", bound, order, t, **options), "high")
    low = S.local_search(graph, asked, "bucket_lo", bound, order, t, **options).select("qid", "path")
    sure = high.join(low, ["qid", "path"], "left_semi")
    open_ = written(high.join(low, ["qid", "path"], "left_anti").withColumn("path_id", F.concat_ws("#", "qid", "path")).join(queries.select("qid", "l", "tau"), "qid"), "open")
    found = sure
    if not open_.isEmpty():
        exact = D.exact_pmf(graph, open_.select("path_id", pmf.parse_path(F.col("path")).alias("path")))
        true = open_.drop("reach").join(exact, "path_id").groupBy("qid", "path", "hops", "q_weight", "rank", "complete", "tau").agg(F.sum(F.when(F.col("w") <= F.col("l"), F.col("p")).otherwise(0.0)).alias("reach"))
        found = sure.unionByName(true.where(F.col("reach") >= F.col("tau") - EPS).select(*sure.columns))
    rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.desc(F.round("reach", 9)), "hops", "path"))
    return found.select("qid", "path", "hops", "reach", "q_weight", rank.alias("rank"), "complete")


def topk_by_probability(graph: UncertainGraph, queries: DataFrame, method: str = "exact", bound: str = "combined", order: str = "best", **options) -> DataFrame:
    """The k paths most likely to keep the limit."""
    if choose(graph, method, bound).where == "distributed":
        return _columns(S.topk_waves(graph, queries))
    return S.local_search(graph, _kind(queries, "wt"), method, bound, order, **options)


def topk_by_weight(graph: UncertainGraph, queries: DataFrame, method: str = "exact", bound: str = "combined", order: str = "best", **options) -> DataFrame:
    """The k paths with the smallest weight kept with probability tau."""
    if choose(graph, method, bound).where == "distributed":
        return _columns(S.topk_weight_waves(graph, queries))
    return S.local_search(graph, _kind(queries, "pt"), method, bound, order, **options)


def compare_paths(observed: DataFrame, limits: list[int]) -> DataFrame:
    """observed(path, x) -> mean, and the share of observations within each limit."""
    return observed.groupBy("path").agg(F.avg("x").alias("mean"), *[F.avg((F.col("x") <= lim).cast("double")).alias(f"within_{lim}") for lim in limits])


# ---- baselines ---------------------------------------------------------------------------------------------------------


def naive(graph: UncertainGraph, queries: DataFrame, max_hops: int) -> DataFrame:
    """(qid, path, reach): every path is enumerated and evaluated, then filtered."""
    paths = S.enumerate_paths(graph, queries, max_hops).withColumn("path_id", F.concat_ws("#", "qid", pmf.path_text(F.col("path"))))
    dist = D.exact_pmf(graph, paths.select("path_id", "path"))
    rows = paths.join(dist, "path_id").join(queries.select("qid", "l", "tau"), "qid")
    out = rows.groupBy("qid", "path_id", "tau").agg(F.sum(F.when(F.col("w") <= F.col("l"), F.col("p")).otherwise(0.0)).alias("reach"))
    return out.where(F.col("reach") >= F.col("tau") - EPS).select("qid", F.substring_index("path_id", "#", -1).alias("path"), "reach")


def mean_shortest(graph: UncertainGraph, queries: DataFrame) -> DataFrame:
    return H.shortest(graph, queries, "mean")


def astar(graph: UncertainGraph, queries: DataFrame) -> DataFrame:
    """(qid, dist, path, expanded): certain shortest path on the least weights, guided by hops times the least edge."""
    import heapq

    import pandas as pd

    from upaths.operators import kernels as K

    held = S.hold(queries.sparkSession, graph)

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        (g, _), out = K.loaded(held), []
        low = min(g.least.values())
        for q in frame.to_dict("records"):
            hops = g.distances(q["v"], lambda e: 1)
            heap, done, n = [(low * hops.get(q["u"], 0), 0, q["u"], (q["u"],))], set(), 0
            while heap:
                _, d, v, path = heapq.heappop(heap)
                if v in done:
                    continue
                done.add(v)
                n += 1
                if v == q["v"]:
                    out.append((q["qid"], d, ">".join(map(str, path)), n))
                    break
                for b, e in g.next.get(v, ()):
                    if b not in done and b in hops:
                        heapq.heappush(heap, (d + g.least[e] + low * hops[b], d + g.least[e], b, (*path, b)))
        return pd.DataFrame(out, columns=["qid", "dist", "path", "expanded"])

    return queries.groupBy("qid").applyInPandas(run, "qid int, dist long, path string, expanded long")


def independence_error(graph: UncertainGraph, paths: DataFrame, limit: int) -> DataFrame:
    """(path_id, reach, alone, error): what ignoring the joint tables changes."""
    plain = UncertainGraph(graph.vertices, graph.edges, graph.samples, None, graph.directed)
    a = D.reach_probability(graph, paths, limit)
    b = D.reach_probability(plain, paths, limit).withColumnRenamed("reach", "alone")
    return a.join(b, "path_id").select("path_id", "reach", "alone", (F.col("alone") - F.col("reach")).alias("error"))


# ---- measures ----------------------------------------------------------------------------------------------------------


def precision_recall(approx: DataFrame, exact: DataFrame) -> DataFrame:
    """(qid, precision, recall) of answer sets (qid, path)."""
    a, e = approx.select("qid", "path").distinct().withColumn("a", F.lit(1)), exact.select("qid", "path").distinct().withColumn("e", F.lit(1))
    both = a.join(e, ["qid", "path"], "full").groupBy("qid").agg(F.sum(F.when(F.col("a").isNotNull() & F.col("e").isNotNull(), 1).otherwise(0)).alias("hit"), F.count("a").alias("na"), F.count("e").alias("ne"))
    return both.select("qid", F.when(F.col("na") == 0, 1.0).otherwise(F.col("hit") / F.col("na")).alias("precision"), F.when(F.col("ne") == 0, 1.0).otherwise(F.col("hit") / F.col("ne")).alias("recall"))


def relative_error(approx: DataFrame, exact: DataFrame) -> DataFrame:
    """(n, mean, worst) of |estimate - truth| / truth over paths with a positive truth."""
    rows = exact.where("reach > 0").join(approx.select("path_id", F.col("reach").alias("est")), "path_id", "left")
    err = F.abs(F.coalesce("est", F.lit(0.0)) - F.col("reach")) / F.col("reach")
    return rows.agg(F.count(F.lit(1)).alias("n"), F.avg(err).alias("mean"), F.max(err).alias("worst"))


def cost_model(graph: UncertainGraph, paths: DataFrame, t: int = 50, n: int = 500) -> DataFrame:
    """(path_id, exact, bucket, sample): model cost of one path: product of sample counts; 4t times their sum; draws
    times edges."""
    m = graph.samples.groupBy("eid").agg(F.count(F.lit(1)).alias("m"))
    rows = D.path_edges(graph, paths).join(m, "eid")
    return rows.groupBy("path_id").agg(F.round(F.exp(F.sum(F.log("m")))).cast("long").alias("exact"), (4 * t * F.sum("m")).alias("bucket"), (n * F.count(F.lit(1))).alias("sample"))


def heuristic_validity(graph: UncertainGraph, query: dict, bounds: list[str], dominance: str = "conditional", index=None, **options) -> list[tuple[str, int, int]]:
    """(bound, checks, violations) over all prefixes of all completions of one query that keep its limit at least by
    their least weights, by brute force on a small graph. A bound may be 'kind/scope' or 'kind/apart' (visited vertices
    excluded)."""
    import math

    from upaths.operators import kernels as K

    g = S.collect_graph(graph) if isinstance(graph, UncertainGraph) else graph
    found: list[tuple[tuple, list]] = []

    on = g.distances(query["v"])

    def walk(path, edges, w):
        if path[-1] == query["v"]:
            found.append((path, edges))
            return
        for b, e in g.next.get(path[-1], ()):
            if b not in path and w + g.least[e] + on.get(b, math.inf) <= query["l"]:
                walk((*path, b), [*edges, e], w + g.least[e])

    walk((query["u"],), [], 0)
    out = []
    for kind in bounds:
        name, _, how = kind.partition("/")
        scope = how if how not in ("", "apart") else "all"
        h, checks, bad = K.Bound(g, query["v"], name, dominance, index, query["l"], query["u"], scope, how == "apart"), 0, 0
        for path, edges in found:
            calc = K.Exact(g)
            states = [calc.start(edges[0])]
            for a, b in zip(edges, edges[1:]):
                states.append(calc.extend(states[-1], a, b, math.inf))
            w, p = calc.pmf(states[-1])
            truth = float(p[w <= query["l"]].sum())
            for i, s in enumerate(states):
                checks += 1
                bad += h.mass(path[i + 1], *calc.pmf(s), query["l"], path[: i + 2]) < truth - 1e-9
        out.append((kind, checks, bad))
    return out


def answers_ranked(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("qid").orderBy(F.desc(F.round("reach", 9)), "hops", "path")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def threshold_sql(u: int, v: int, limit: int, tau: float, max_hops: int = 32, prefix: str = "g") -> str:
    """The threshold query on independent weights as a recursive CTE over registered views."""
    return f"""
    WITH RECURSIVE walk(path, at, hops, w, p) AS (
      SELECT array(CAST({u} AS BIGINT)), CAST({u} AS BIGINT), 0, CAST(0 AS BIGINT), CAST(1.0 AS DOUBLE)
      UNION ALL
      SELECT concat(path, array(a.b)), a.b, hops + 1, w + s.x, walk.p * s.p
      FROM walk JOIN {prefix}_arcs a ON a.a = walk.at JOIN {prefix}_samples s ON s.eid = a.eid
      WHERE walk.at <> {v} AND hops < {max_hops} AND w + s.x <= {limit} AND NOT array_contains(path, a.b))
    SELECT array_join(transform(path, x -> CAST(x AS STRING)), '>') AS path, hops, sum(p) AS reach
    FROM walk WHERE at = {v} GROUP BY path, hops HAVING sum(p) >= {tau} - 1e-9"""
