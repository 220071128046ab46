"""Path search: distributed sweeps and waves over a frontier, and local searches by query."""

from __future__ import annotations

import itertools
import pickle
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from upaths.functions import pmf
from upaths.operators import kernels as K
from upaths.operators.heuristics import rest_within, reverse_distances
from upaths.operators.packed import CODES, PackedGraph, sample_bytes, whole
from upaths.plans.lineage import release, written
from upaths.sources.graphs import UncertainGraph, conditionals

EPS = 1e-9
#: Bytes of a local graph that may be broadcast; a larger one is searched by sweeps.
LOCAL_BYTES = 256 * 2**20
#: Parts in which the waiting prefixes of one query are ranked first.
SALTS = 64
#: Bytes of an edge in a packed graph, with its share of the vertices.
PACKED = 80
#: Queries that one task searches one after the other, at least where there are many.
PER_TASK, TASKS = 4, 256
ANSWERS = "qid int, path string, hops int, reach double, q_weight long, rank int, complete boolean"
COUNTERS = "qid int, method string, bound string, search string, visited long, pruned long, max_queue long, max_bytes long, cells long, answers long, millis double, complete boolean"


def make_queries(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Rows (qid, kind, u, v, l, tau, k)."""
    return spark.createDataFrame(rows, "qid int, kind string, u long, v long, l long, tau double, k int")


def enumerate_paths(graph: UncertainGraph, queries: DataFrame, max_hops: int, limit: bool = False) -> DataFrame:
    """(qid, path): all simple paths of up to max_hops edges; with limit, those whose least weight keeps a query's."""
    if limit:
        arcs = graph.arcs().join(graph.minima(), "eid").select("a", "b", "x")
        front = queries.select("qid", "v", F.col("l").alias("left"), F.array("u").alias("path"))
    else:
        arcs = graph.arcs().select("a", "b", F.lit(0).cast("long").alias("x"))
        front = queries.select("qid", "v", F.lit(0).cast("long").alias("left"), F.array("u").alias("path"))
    arcs = written(arcs, "arcs")
    found, last = [], None
    for _ in range(max_hops):
        step = front.join(arcs, F.element_at("path", -1) == F.col("a")).where(~F.array_contains("path", F.col("b")) & (F.col("left") >= F.col("x")))
        step = written(step.select("qid", "v", (F.col("left") - F.col("x")).alias("left"), F.concat("path", F.array("b")).alias("path")), "walks")
        found.append(step.where(F.element_at("path", -1) == F.col("v")).select("qid", "path"))
        front = step.where(F.element_at("path", -1) != F.col("v"))
        if front.isEmpty():
            break
    return _union(found)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


#: A prefix's cells: mass p of total w, with the last edge e at its sample s.
CELL = ["path", "e", "s", "w", "p"]


class Frontier:
    """What each wave of a distributed search reads, written to the shared folder once: arcs with samples, the least
    weight from each vertex to the end of each query, and the conditionals of adjacent edges."""

    def __init__(self, graph: UncertainGraph, queries: DataFrame, bound: str = "min"):
        smp = graph.samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("x").alias("x2"), F.col("p").alias("p2"))
        self.arcs = written(graph.arcs().join(smp, F.col("eid") == F.col("e2")).select("a", "b", "e2", "s2", "x2", "p2"), "arcs")
        self.far = rest_within(graph, queries) if bound == "min" else None
        self.cond = self.linked = None
        if graph.joints is not None:
            self.cond = written(conditionals(graph).select(F.col("e1").alias("e"), F.col("s1").alias("s"), "e2", "s2", "pc"), "conditionals")
            self.linked = self.cond.select("e", "e2", F.lit(True).alias("linked")).distinct()

    @staticmethod
    def start(queries: DataFrame, keep: list[str]) -> DataFrame:
        """The prefix of each query that holds its first vertex only."""
        return queries.select(*keep, F.array("u").alias("path"), F.lit(None).cast("long").alias("e"), F.lit(None).cast("int").alias("s"), F.lit(0).cast("long").alias("w"), F.lit(1.0).alias("p"))

    def extend(self, front: DataFrame, keep: list[str], limit: str = "l") -> DataFrame:
        """(keep, cells, reach): prefixes one edge longer. Cells that cannot arrive within the limit are dropped before the
        aggregation; reach is the mass of the others. keep has qid and v."""
        rows = front.join(self.arcs, F.element_at("path", -1) == F.col("a")).where(~F.array_contains("path", F.col("b")))
        if self.far is not None:
            rows = rows.join(self.far, ["v", "b"])  # vertices from which no limit reaches the target fall out
        else:
            rows = rows.withColumn("lb", F.lit(0).cast("long"))
        if self.cond is not None:
            rows = rows.join(self.linked, ["e", "e2"], "left").join(self.cond, ["e", "s", "e2", "s2"], "left")
            mass = F.col("p") * F.when(F.col("linked"), F.coalesce("pc", F.lit(0.0))).otherwise(F.col("p2"))
        else:
            mass = F.col("p") * F.col("p2")
        rows = rows.select(*keep, F.concat("path", F.array("b")).alias("path"), F.col("e2").alias("e"), F.col("s2").alias("s"), (F.col("w") + F.col("x2")).alias("w"), mass.alias("p"), "lb")
        cells = rows.where((F.col("w") + F.col("lb") <= F.col(limit)) & (F.col("p") > 0)).groupBy(*keep, *CELL[:-1]).agg(F.sum("p").alias("p"))
        return cells.withColumn("reach", F.sum("p").over(Window.partitionBy("qid", "path")))


def sweep(graph: UncertainGraph, queries: DataFrame, max_hops: int | None = None, bound: str = "min", cells: bool = False) -> DataFrame:
    """Threshold queries: (qid, path, hops, reach) by a level-synchronous sweep; with cells, (qid, path, w, p) instead.

    A prefix lives on if the mass that can still arrive within the limit reaches tau; for a fixed threshold the
    prefixes expanded are the same in any order. Each wave is one job, written to the shared folder, and the wave
    before it is deleted: plans do not grow with the number of waves. The driver reads one bit a wave. Without
    max_hops it ends when no prefix is left.
    """
    keep = ["qid", "v", "l", "tau"]
    step = Frontier(graph, queries, bound)
    alive, found = None, []
    front = step.start(queries, keep)
    for wave in itertools.count() if max_hops is None else range(max_hops):
        after = written(step.extend(front, keep).where(F.col("reach") >= F.col("tau") - EPS), "wave")
        release(alive)
        alive = after
        there = F.element_at("path", -1) == F.col("v")
        hit = alive.where(there)
        if cells:
            hit = hit.groupBy("qid", "path", "w").agg(F.sum("p").alias("p"))
        else:
            hit = hit.groupBy("qid", "path").agg(F.max("reach").alias("reach")).select("qid", "path", F.lit(wave + 1).alias("hops"), "reach")
        found.append(written(hit, "found"))
        front = alive.where(~there).drop("reach")
        if front.isEmpty():
            break
    release(alive)
    return _union(found)


def ranked(found: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, rank, name, hops, reach): the k best of each query, ties by hops and name."""
    named = found.join(queries.select("qid", "k"), "qid").withColumn("name", pmf.path_text(F.col("path")))
    order = Window.partitionBy("qid").orderBy(F.desc(F.round("reach", 9)), "hops", "name")
    return named.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= F.col("k")).select("qid", "rank", "name", "hops", "reach")


def _seed_pmf(graph: UncertainGraph, queries: DataFrame, max_hops: int | None) -> DataFrame:
    """(qid, path_id, w, p): weights of up to k cheap paths a query."""
    from upaths.operators.distributions import exact_pmf

    seeds = seed_paths(graph, queries, max_hops)
    named = written(seeds.withColumn("path_id", F.concat_ws("#", F.col("qid"), pmf.path_text(F.col("path")))), "seeds")
    return exact_pmf(graph, named.select("path_id", "path")).join(named.select("path_id", "qid"), "path_id")


def seeded_taus(graph: UncertainGraph, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(qid, tau): a probability that k paths of the query reach at least, from cheap paths; 1e-9 if there are fewer."""
    reach = _seed_pmf(graph, queries, max_hops).join(queries.select("qid", "l", "k"), "qid")
    reach = reach.groupBy("qid", "path_id", "k").agg(F.sum(F.when(F.col("w") <= F.col("l"), F.col("p")).otherwise(0.0)).alias("reach"))
    low = reach.groupBy("qid", "k").agg(F.count(F.lit(1)).alias("n"), F.min("reach").alias("low"))
    taus = low.select("qid", F.when(F.col("n") < F.col("k"), 1e-9).otherwise(F.greatest(F.lit(1e-9), F.col("low"))).alias("tau"))
    return queries.select("qid").join(taus, "qid", "left").select("qid", F.coalesce("tau", F.lit(1e-9)).alias("tau"))


def topk_waves(graph: UncertainGraph, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """Top-k by probability, distributed: k seeds by least certain weight set each query's threshold, one sweep with
    it finds all that can be as good, a window ranks them."""
    q = queries.drop("tau").join(seeded_taus(graph, queries, max_hops), "qid")
    return ranked(sweep(graph, q, max_hops), queries)


def topk_weight_waves(graph: UncertainGraph, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """Top-k by confident weight, distributed: (qid, rank, name, hops, reach, q_weight).

    The k-th smallest confident weight of k seeds is a limit that k paths keep with probability tau, so one sweep with
    that limit meets every path that is as good. Where there are fewer seeds, no simple path weighs more than the
    greatest values of all edges together. A query's own limit, where it has one, holds for the confident weights.
    """
    dist = _seed_pmf(graph, queries, max_hops).join(queries.select("qid", "k", "tau"), "qid")
    run = Window.partitionBy("path_id").orderBy("w").rowsBetween(Window.unboundedPreceding, 0)
    q = dist.withColumn("c", F.sum("p").over(run)).where(F.col("c") >= F.col("tau") - EPS).groupBy("qid", "path_id", "k").agg(F.min("w").alias("q"))
    most = graph.samples.groupBy("eid").agg(F.max("x").alias("x")).agg(F.sum("x").alias("most"))
    limits = q.groupBy("qid", "k").agg(F.count(F.lit(1)).alias("n"), F.max("q").alias("top")).where(F.col("n") >= F.col("k")).select("qid", "top")
    asked = queries.withColumnRenamed("l", "own").join(limits, "qid", "left").crossJoin(F.broadcast(most))  # one row
    asked = written(asked.withColumn("l", F.least("own", F.coalesce("top", "most"))).drop("own", "top", "most"), "limits")
    cells = sweep(graph, asked, max_hops, cells=True).join(queries.select("qid", "tau", "k"), "qid")
    run = Window.partitionBy("qid", "path").orderBy("w").rowsBetween(Window.unboundedPreceding, 0)
    at = cells.withColumn("c", F.sum("p").over(run)).where(F.col("c") >= F.col("tau") - EPS)
    found = at.groupBy("qid", "path", "k").agg(F.min(F.struct("w", "c")).alias("at")).select("qid", "k", "path", F.col("at.w").alias("q_weight"), F.col("at.c").alias("reach"), (F.size("path") - 1).alias("hops"), pmf.path_text(F.col("path")).alias("name"))
    order = Window.partitionBy("qid").orderBy("q_weight", "hops", "name")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= F.col("k")).select("qid", "rank", "name", "hops", "reach", "q_weight")


def wave_best_first(graph: UncertainGraph, queries: DataFrame, width: int = 64) -> DataFrame:
    """Best-first search in waves: (qid, path, hops, reach, wave) of every answer.

    A wave expands each query's `width` prefixes with the highest upper bounds; the others wait, and any whose bound
    falls below the threshold goes. For kind 'wt' the threshold is the k-th best answer so far, so it rises while prefixes
    wait; for 'th' it is tau. Ends when nothing waits. One job a wave picks and expands, one bit comes to the driver.
    """
    keep = ["qid", "v", "l", "kind", "k", "tau"]
    queries = queries.withColumn("tau", F.when(F.col("kind") == "wt", F.lit(1e-9)).otherwise(F.col("tau"))).withColumn("k", F.coalesce("k", F.lit(0)))
    step = Frontier(graph, queries)
    waiting = written(step.start(queries, keep).withColumn("reach", F.lit(1.0)), "waiting")
    found = None
    for wave in itertools.count(1):
        scored = waiting.select("qid", "path", "reach").distinct()
        # the first `width` of each salt hold the first of all, so no task sorts all that waits for a query
        salted = Window.partitionBy("qid", F.pmod(F.xxhash64("path"), F.lit(SALTS))).orderBy(F.desc("reach"), F.desc(F.size("path")), "path")
        first = scored.withColumn("r", F.row_number().over(salted)).where(F.col("r") <= width)
        best = first.withColumn("r", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("reach"), F.desc(F.size("path")), "path"))).where(F.col("r") <= width)
        picked = written(best.select("qid", "path"), "picked")
        grown = written(step.extend(waiting.join(picked, ["qid", "path"], "left_semi").drop("reach"), keep), "grown")
        there = F.element_at("path", -1) == F.col("v")
        hit = grown.where(there & (F.col("reach") >= F.col("tau") - EPS)).select("qid", "path", (F.size("path") - 1).alias("hops"), "reach", F.lit(wave).alias("wave")).distinct()
        hit = hit.groupBy("qid", "path", "hops", "wave").agg(F.max("reach").alias("reach")).select("qid", "path", "hops", "reach", "wave")
        before, found = found, written(hit if found is None else found.unionByName(hit), "found")
        release(before)
        kth = found.join(queries.where("kind = 'wt'").select("qid", "k"), "qid").withColumn("r", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("reach"))))
        kth = kth.where(F.col("r") == F.col("k")).select("qid", F.col("reach").alias("least"))  # answers, not prefixes
        rest = waiting.join(picked, ["qid", "path"], "left_anti").unionByName(grown.where(~there))
        rest = rest.join(kth, "qid", "left").withColumn("tau", F.greatest("tau", "least")).drop("least").where(F.col("reach") >= F.col("tau") - EPS)
        after = written(rest, "waiting")
        for old in (waiting, picked, grown):
            release(old)
        waiting = after
        if waiting.isEmpty():
            break
    release(waiting)
    return found


def topk_best_first_waves(graph: UncertainGraph, queries: DataFrame, width: int = 64) -> DataFrame:
    """The k answers most likely to keep the limit, from wave_best_first: (qid, rank, name, hops, reach)."""
    return ranked(wave_best_first(graph, queries.withColumn("kind", F.lit("wt")), width), queries)


def seed_paths(graph: UncertainGraph, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(qid, path): up to k cheap paths a query, by a beam of partial paths with the least certain weight plus rest."""
    ends = queries.select(F.col("v").alias("target")).distinct()
    if "l" in queries.columns and not queries.where(F.col("l").isNull()).count():
        far = rest_within(graph, queries)
    else:
        far = reverse_distances(graph, ends).select(F.col("target").alias("v"), F.col("vid").alias("b"), F.col("dist").alias("lb"))
    arcs = written(graph.arcs().join(graph.minima(), "eid").select("a", "b", "x"), "arcs")
    front, found = queries.select("qid", "v", "k", F.array("u").alias("path"), F.lit(0).cast("long").alias("w")), []
    for _ in itertools.count() if max_hops is None else range(max_hops):
        rows = front.join(arcs, F.element_at("path", -1) == F.col("a")).where(~F.array_contains("path", F.col("b"))).join(far, ["v", "b"])
        rows = rows.select("qid", "v", "k", F.concat("path", F.array("b")).alias("path"), (F.col("w") + F.col("x")).alias("w"), "lb")
        best = Window.partitionBy("qid").orderBy(F.col("w") + F.col("lb"), pmf.path_text(F.col("path")))
        beam = written(rows.withColumn("r", F.row_number().over(best)).where(F.col("r") <= 2 * F.col("k")).drop("r"), "beam")
        there = F.element_at("path", -1) == F.col("v")
        found.append(beam.where(there).select("qid", "k", "path", "w"))
        front = beam.where(~there).drop("lb")
        if front.isEmpty():
            break
    top = Window.partitionBy("qid").orderBy("w", pmf.path_text(F.col("path")))
    return _union(found).withColumn("r", F.row_number().over(top)).where(F.col("r") <= F.col("k")).select("qid", "path")


# ---- local searches ----------------------------------------------------------------------------------------------------


def collect_graph(graph: UncertainGraph, flat: bool = False) -> K.LocalGraph:
    """The graph as arrays on the driver, refused above LOCAL_BYTES: edges and samples are counted first. One whose
    dictionaries would be larger than that, but not its flat arrays, is packed; with flat, any that can be."""
    n, lo, hi = graph.samples.agg(F.count(F.lit(1)), F.min("x"), F.max("x")).first()
    joints = graph.joints.agg(F.count(F.lit(1))).first()[0] if graph.joints is not None else 0
    large = 100 * n + 40 * joints > LOCAL_BYTES
    fits = bool(n) and (flat or large) and not (joints or graph.directed)
    if fits:
        values = sorted(r.p for r in graph.samples.select("p").distinct().limit(CODES + 1).collect())
        fits = PACKED * graph.edges.count() + sample_bytes(lo, hi, len(values)) * n <= LOCAL_BYTES
    if flat and fits or large:
        if not fits:
            raise MemoryError("graph too large to broadcast: use sweep() or topk_waves()")
        return _packed(graph, whole(lo, hi).itemsize, values)
    edges = list(zip(*(c.tolist() for c in _arrays(graph.edges, ("eid", "u", "v")))))
    samples = list(zip(*(c.tolist() for c in _arrays(graph.samples, ("eid", "sid", "x", "p")))))
    cells = [tuple(r) for r in graph.joints.select("e1", "e2", "s1", "s2", "p").toLocalIterator()] if joints else []
    return K.LocalGraph(edges, samples, cells, graph.directed)


def _packed(graph: UncertainGraph, width: int, values: list[float]) -> PackedGraph:
    """A row an edge comes to the driver, with its values in `width` bytes and, where few differ, its probabilities in one."""
    import numpy as np

    own = graph.samples.groupBy("eid").agg(F.array_sort(F.collect_list(F.struct("sid", "x", "p"))).alias("s"))  # an edge's own samples
    code = lambda p: (F.array_position(F.array(*map(F.lit, values)), p) - 129).cast("byte") if len(values) <= CODES else p  # noqa: E731  # a byte has a sign
    lists = own.select("eid", F.transform("s", lambda r: r["x"].cast("int" if width == 4 else "long")).alias("x"), F.transform("s", lambda r: code(r["p"])).alias("p")).toArrow()
    n = np.concatenate([np.diff(c.offsets.to_numpy()) for c in lists.column("x").chunks] or [np.zeros(0, np.int64)])
    flat = lambda c: np.concatenate([k.flatten().to_numpy() for k in lists.column(c).chunks] or [np.zeros(0)])
    eid, x, p = lists.column("eid").to_numpy(), flat("x"), flat("p")
    del lists
    p, values = ((p.astype(np.int16) + 128).astype(np.uint8), np.array(values)) if len(values) <= CODES else (p, None)
    return PackedGraph.of_lists(_arrays(graph.edges, ("eid", "u", "v")), eid, n, x, p, values)


def _arrays(df: DataFrame, cols: tuple[str, ...]) -> list:
    """Columns of a table of checked size."""
    found = df.select(*cols).toArrow()
    return [found.column(c).to_numpy() for c in cols]


def hold(spark: SparkSession, graph: UncertainGraph | K.LocalGraph, index=None) -> K.Held:
    """A graph of checked size, and an index of it, sent to the executors once, for any number of local searches."""
    local = graph if isinstance(graph, K.LocalGraph) else collect_graph(graph)
    return K.Held(uuid.uuid4().hex, spark.sparkContext.broadcast(pickle.dumps((local, index))))


def local_search(graph: UncertainGraph | K.LocalGraph | K.Held, queries: DataFrame, method: str = "exact", bound: str = "min", order: str = "best", t: int = 50, n: int = 500, seed: int = 42, dominance: str = "conditional", index=None, counters: bool = False, max_expansions: int | None = None, scope: str = "all", exclude_visited: bool = False) -> DataFrame:
    """Answers of each query (or its counters), searched in parallel: the queries are dealt to tasks over a broadcast graph of
    checked size, which a worker unpickles once. Searches run to their end unless max_expansions is given; `complete`
    tells whether they did."""
    import pandas as pd

    held = graph if isinstance(graph, K.Held) else hold(queries.sparkSession, graph, index)

    def run(frames):
        for frame in frames:
            yield searched(frame)

    def searched(frame: pd.DataFrame) -> pd.DataFrame:
        import time

        g, idx = K.loaded(held)
        out = []
        for q in frame.to_dict("records"):
            began = time.perf_counter()
            q = {k: (None if v is None or v != v else v) for k, v in q.items()}
            rows, c = K.search(g, q, method, bound, order, t, n, seed, dominance, idx, max_expansions, scope, exclude_visited)
            took = (time.perf_counter() - began) * 1000
            if counters:
                out.append((q["qid"], method, bound, order, c["visited"], c["pruned"], c["max_queue"], c["max_bytes"], c["cells"], len(rows), took, c["complete"]))
            else:
                out += [(q["qid"], ">".join(map(str, path)), len(path) - 1, reach, None if w is None else int(w), i + 1, c["complete"]) for i, (reach, w, path) in enumerate(rows)]
        names = [c.split()[0] for c in (COUNTERS if counters else ANSWERS).split(", ")]
        pdf = pd.DataFrame(out, columns=names)
        if not counters:
            pdf["q_weight"] = pdf["q_weight"].astype("Int64")
        return pdf

    # a number of partitions that is asked for stays: few small queries would else be dealt to one task
    n = queries.count()
    return queries.repartitionByRange(max(1, min(n, TASKS, max(20, n // PER_TASK))), "qid").mapInPandas(run, COUNTERS if counters else ANSWERS)
