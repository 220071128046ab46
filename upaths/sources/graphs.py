"""Graphs with uncertain edge weights: the data model, and graphs derived from the given tables."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from upaths.functions import draws
from upaths.plans.lineage import written, written_once


@dataclass
class UncertainGraph:
    """edges(eid, u, v), samples(eid, sid, x, p) with p adding up to 1, joints(e1, e2, s1, s2, p) or None.

    Undirected: u < v and arcs in both directions; directed: arcs as given. A pair of adjacent edges without rows in
    joints is independent; of a pair with rows, absent cells have probability 0.
    """

    vertices: DataFrame
    edges: DataFrame
    samples: DataFrame
    joints: DataFrame | None = None
    directed: bool = False
    drawn_on: DataFrame | None = None  # a written table that samples are drawn on

    def settled(self) -> "UncertainGraph":
        """The same graph with its tables written to the shared folder: every hop of a path reads them again."""
        joints = None if self.joints is None else written(self.joints, "joints")
        return UncertainGraph(self.vertices, written(self.edges, "edges"), written(self.samples, "samples"), joints, self.directed)

    def arcs(self) -> DataFrame:
        """(eid, a, b): steps from a to b."""
        there = self.edges.select("eid", F.col("u").alias("a"), F.col("v").alias("b"))
        return there if self.directed else there.unionByName(self.edges.select("eid", F.col("v").alias("a"), F.col("u").alias("b")))

    def minima(self) -> DataFrame:
        return self.samples.groupBy("eid").agg(F.min("x").alias("x"))

    def pmfs(self) -> DataFrame:
        """(eid, pmf): one array a edge."""
        return self.samples.groupBy("eid").agg(F.array_sort(F.collect_list(F.struct("x", "p"))).alias("pmf"))


def load(spark: SparkSession, sf_dir: str, table: str, cols: list[str] | None = None, where=None) -> DataFrame:
    """A table's columns, filtered: both reach the parquet scan."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{table}.parquet")
    df = df.where(where) if where is not None else df
    return df.select(*cols) if cols else df


def edge_id(u, v):
    return u * F.lit(2**31) + v


def pmf_from_samples(df: DataFrame, by: list[str], value: str, weight: str | None = None) -> DataFrame:
    """(by, sid, x, p): shares of equal values, heaviest work before the shuffle by partial aggregation."""
    counted = df.groupBy(*by, F.col(value).cast("long").alias("x")).agg((F.sum(weight) if weight else F.count(F.lit(1))).alias("w"))
    own = Window.partitionBy(*by)
    return counted.select(*by, (F.row_number().over(own.orderBy("x")) - 1).alias("sid"), "x", (F.col("w") / F.sum("w").over(own)).alias("p"))


def pmf_histogram(df: DataFrame, by: list[str], value: str, bins: int, method: str = "width", lo: float = 0, hi: float = 1, bounds: list | None = None) -> DataFrame:
    """(by, sid, x, p): bins of equal width in [lo, hi), by given bounds, or by quantiles of each group; x is the
    rounded mean of a bin."""
    v = F.col(value)
    if method == "width":
        rows = df.withColumn("_bin", F.least(F.lit(bins - 1), F.greatest(F.lit(0), F.floor((v - lo) * bins / (hi - lo)).cast("int"))))
    elif method == "bounds":
        rows = df.withColumn("_bin", sum((v > b).cast("int") for b in bounds))
    else:
        cuts = df.groupBy(*by).agg(F.percentile_approx(v, [i / bins for i in range(1, bins)], 1000).alias("_cuts"))
        rows = df.join(cuts, by).withColumn("_bin", F.size(F.filter("_cuts", lambda c: v > c)))
    binned = rows.groupBy(*by, "_bin").agg(F.sum(v).alias("s"), F.count(F.lit(1)).alias("n"))
    merged = binned.groupBy(*by, F.floor((2 * F.col("s") + F.col("n")) / (2 * F.col("n"))).cast("long").alias("x")).agg(F.sum("n").alias("n"))
    own = Window.partitionBy(*by)
    return merged.select(*by, (F.row_number().over(own.orderBy("x")) - 1).alias("sid"), "x", (F.col("n") / F.sum("n").over(own)).alias("p"))


# ---- graphs on the given tables ------------------------------------------------------------------------------------

MESH_WIDTH = 5


def mesh_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(eid, u, v, sid, x, p): the mesh as one table, an edge and value a row."""
    line = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"])
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    cust = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    supp = load(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(cust, F.col("o_custkey") == F.col("c_custkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.select(F.least("c_nationkey", "s_nationkey").cast("long").alias("u"), F.greatest("c_nationkey", "s_nationkey").cast("long").alias("v"), F.col("l_quantity").cast("long").alias("q"))
    step = F.col("v") - F.col("u")
    rows = rows.where((step == MESH_WIDTH) | ((step == 1) & (F.col("u") % MESH_WIDTH < MESH_WIDTH - 1)))
    binned = rows.groupBy("u", "v", F.floor((F.col("q") - 1) / 10).alias("bin")).agg(F.sum("q").alias("s"), F.count(F.lit(1)).alias("n"))
    own = Window.partitionBy("u", "v")
    return binned.select(
        edge_id(F.col("u"), F.col("v")).alias("eid"), "u", "v",
        (F.row_number().over(own.orderBy("bin")) - 1).alias("sid"),
        F.floor((2 * F.col("s") + F.col("n")) / (2 * F.col("n"))).cast("long").alias("x"),
        (F.col("n") / F.sum("n").over(own)).alias("p"),
    )


def nation_mesh(spark: SparkSession, sf_dir: str) -> UncertainGraph:
    """Nations on a 5 x 5 grid; an edge's weights are the quantities of lineitems between its two nations, in 5 bins.

    The four-table join behind it runs once a session."""
    inputs = [f"{sf_dir.rstrip('/')}/{t}.parquet" for t in ("lineitem", "orders", "customer", "supplier")]
    rows = written_once(spark, inputs, "mesh", lambda: mesh_rows(spark, sf_dir))
    vertices = load(spark, sf_dir, "nation", ["n_nationkey"]).select(F.col("n_nationkey").cast("long").alias("vid"))
    return UncertainGraph(vertices, rows.select("eid", "u", "v").distinct(), rows.select("eid", "sid", "x", "p"))


def mesh_with_noise(spark: SparkSession, sf_dir: str, noise: float = 0.0, seed: int = 42) -> UncertainGraph:
    """The mesh with one uniform value in the place of the least one of a share of the edges."""
    from upaths.operators import simulate

    graph = nation_mesh(spark, sf_dir)
    if noise:
        means = graph.edges.join(graph.samples.groupBy("eid").agg(F.round(F.sum(F.col("x") * F.col("p"))).cast("long").alias("mu")), "eid")
        graph.samples = simulate.noise(means, graph.samples, noise, seed)
    return graph


#: Tables whose rows can be laid on a grid: key and value columns.
GRIDS = {"customer": ("c_custkey", "c_acctbal"), "supplier": ("s_suppkey", "s_acctbal"), "part": ("p_partkey", "p_retailprice")}


def road_edges(spark: SparkSession, sf_dir: str, table: str = "customer") -> DataFrame:
    """(eid, u, v, mu): a table's keys on a square grid; right neighbours, and down neighbours on a third of the columns."""
    key, value = GRIDS[table]
    rows = load(spark, sf_dir, table, [key, value])
    n, first = rows.agg(F.count(F.lit(1)), F.min(key)).first()
    width = math.isqrt(max(n, 1) - 1) + 1
    c = rows.select((F.col(key).cast("long") - int(first or 0)).alias("k"), F.round(F.abs(value) * 100).cast("long").alias("ct"))
    col, row = F.col("k") % width, F.floor(F.col("k") / width)
    right = c.where(col < width - 1).select("k", "ct", (F.col("k") + 1).alias("to"))
    down = c.where(col % 3 == row % 3).select("k", "ct", (F.col("k") + width).alias("to"))
    both = right.unionByName(down).join(c.select(F.col("k").alias("to"), F.col("ct").alias("ct2")), "to")
    return both.select(edge_id(F.col("k"), F.col("to")).alias("eid"), F.col("k").alias("u"), F.col("to").alias("v"), (2000 + F.floor((F.col("ct") + F.col("ct2")) / 200)).cast("long").alias("mu"))


def grid_roads(spark: SparkSession, sf_dir: str, table: str = "customer", sigma_percent: int = 1, m: int = 5, seed: int = 42, law: str = "normal", noise: float = 0.0, keep: bool = False) -> UncertainGraph:
    """Simulated weights on the grid of a table's keys. keep: the edges are written once, in as many parts as there are
    cores, for the draws of each to be spread over all of them."""
    from upaths.operators import simulate

    edges = road_edges(spark, sf_dir, table)
    if keep:
        edges = written(edges.repartition(2 * spark.sparkContext.defaultParallelism, "eid"), "roads")
    samples = {"normal": simulate.normal, "gamma": simulate.gamma}[law](edges, m=m, percent=sigma_percent, seed=seed)
    if noise:
        samples = simulate.noise(edges, samples, noise, seed)
    key = GRIDS[table][0]
    rows = load(spark, sf_dir, table, [key])
    first = rows.agg(F.min(key)).first()[0] or 0
    vertices = rows.select((F.col(key).cast("long") - int(first)).alias("vid"))
    return UncertainGraph(vertices, edges.select("eid", "u", "v"), samples, drawn_on=edges if keep else None)


def customer_roads(spark: SparkSession, sf_dir: str, **options) -> UncertainGraph:
    return grid_roads(spark, sf_dir, "customer", **options)


FLOW_BOUNDS = [2, 6, 12, 24]


def event_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, k, a, b, gap): steps between event types of a user; gap in hours, 1 at least; self steps dropped."""
    ev = load(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    types = ev.select("event_type").distinct().select("event_type", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("long").alias("t"))  # five types
    ev = ev.join(F.broadcast(types), "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    hours = F.floor((F.unix_timestamp(F.lead("ts").over(w).cast("timestamp")) - F.unix_timestamp(F.col("ts").cast("timestamp"))) / 3600)
    steps = ev.select("user_id", F.row_number().over(w).alias("k"), F.col("t").alias("a"), F.lead("t").over(w).alias("b"), F.greatest(F.lit(1), hours).cast("long").alias("gap"))
    return steps.where(F.col("b").isNotNull())


def event_flow(spark: SparkSession, sf_dir: str, joints: bool = True) -> UncertainGraph:
    """Event types; an edge's weights are the hours between events of the two types; joints from consecutive steps."""
    steps = event_steps(spark, sf_dir)
    moved = steps.where("a != b").select("user_id", "k", F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), "gap")
    moved = moved.withColumn("eid", edge_id(F.col("u"), F.col("v")))
    samples = pmf_histogram(moved, ["eid"], "gap", 5, "bounds", bounds=FLOW_BOUNDS)
    graph = UncertainGraph(moved.select(F.col("u").alias("vid")).union(moved.select("v")).distinct(), moved.select("eid", "u", "v").distinct(), samples)
    if joints:
        graph.joints = joint_from_trips(moved, samples)
    return graph


def joint_from_trips(moved: DataFrame, samples: DataFrame, rounds: int = 20) -> DataFrame:
    """joints of edges met one after the other, fitted to the edges' own distributions by proportional scaling."""
    bin_of = sum((F.col("gap") > b).cast("int") for b in FLOW_BOUNDS)
    rows = moved.withColumn("bin", bin_of)
    w = Window.partitionBy("user_id").orderBy("k")
    pairs = rows.select("eid", "bin", "k", F.lead("eid").over(w).alias("e2"), F.lead("bin").over(w).alias("b2"), F.lead("k").over(w).alias("k2"), "u", "v", F.lead("u").over(w).alias("u2"), F.lead("v").over(w).alias("v2"))
    pairs = pairs.where((F.col("k2") == F.col("k") + 1) & (F.col("eid") != F.col("e2")) & ((F.col("u") == F.col("u2")) | (F.col("u") == F.col("v2")) | (F.col("v") == F.col("u2")) | (F.col("v") == F.col("v2"))))
    swap = F.col("eid") > F.col("e2")
    cells = pairs.select(F.least("eid", "e2").alias("e1"), F.greatest("eid", "e2").alias("e2"), F.when(swap, F.col("b2")).otherwise(F.col("bin")).alias("s1"), F.when(swap, F.col("bin")).otherwise(F.col("b2")).alias("s2"))
    counts = cells.groupBy("e1", "e2", "s1", "s2").agg(F.count(F.lit(1)).cast("double").alias("n"))
    marg = samples.select("eid", "sid", "p")
    both = counts.select("e1", "e2").distinct().join(marg.select(F.col("eid").alias("e1"), F.col("sid").alias("s1"), F.col("p").alias("p1")), "e1").join(marg.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("p").alias("p2")), "e2")
    full = both.join(counts, ["e1", "e2", "s1", "s2"], "left").select("e1", "e2", "s1", "s2", "p1", "p2", (F.coalesce("n", F.lit(0.0)) + 0.5).alias("n"))

    def fit(pdf):
        m = pdf.pivot_table(index="s1", columns="s2", values="n").to_numpy()
        r, c = pdf.groupby("s1")["p1"].first().to_numpy(), pdf.groupby("s2")["p2"].first().to_numpy()
        for _ in range(rounds * 10):
            m = m * (r / m.sum(1))[:, None]
            m = m * (c / m.sum(0))[None, :]
        out = pdf.sort_values(["s1", "s2"])[["e1", "e2", "s1", "s2"]].copy()
        out["p"] = m.ravel()
        return out

    return full.groupBy("e1", "e2").applyInPandas(fit, "e1 long, e2 long, s1 int, s2 int, p double")  # a pair has 25 cells


#: Vectors of a block: two blocks meet in one task, so its memory does not grow with the table.
KNN_BLOCK = 8192


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 3, sigma_percent: int = 1, m: int = 5, seed: int = 42, noise: float = 0.0) -> UncertainGraph:
    """Embeddings; an edge joins each to its k nearest, ties by number.

    Exact: each block of queries meets each block of vectors in a task of its own, which keeps its k best a query; a
    second aggregation keeps the k best of those.
    """
    import numpy as np
    import pandas as pd

    from upaths.operators import simulate

    vec = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    n_blocks = max(1, math.ceil(vec.count() / KNN_BLOCK))
    block, every = F.pmod(F.xxhash64("vec_id"), F.lit(n_blocks)).cast("int"), F.sequence(F.lit(0), F.lit(n_blocks - 1))
    q = vec.select("vec_id", "embedding", block.alias("i"), F.explode(every).alias("j"))
    base = vec.select(F.col("vec_id").alias("base_id"), F.col("embedding").alias("base"), block.alias("j"), F.explode(every).alias("i"))

    def nearest(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"vec_id": [], "other": [], "d": []}).astype({"vec_id": "int64", "other": "int64", "d": "float64"})
        b = b.sort_values("base_id")
        x, y = np.stack(a["embedding"]).astype(float), np.stack(b["base"]).astype(float)
        ids, own = b["base_id"].to_numpy(), a["vec_id"].to_numpy()
        out, size = [], (y * y).sum(1)
        for at in range(0, len(x), 512):
            part, mine = x[at : at + 512], own[at : at + 512]
            rough = size[None, :] - 2 * part @ y.T  # order of the distances, but for rounding
            rough[mine[:, None] == ids[None, :]] = np.inf
            few = np.argpartition(rough, min(4 * k, len(ids) - 1), axis=1)[:, : 4 * k]
            for r, c in enumerate(few):
                c = c[ids[c] != mine[r]]
                d = np.sqrt(((y[c] - part[r]) ** 2).sum(1))
                best = np.lexsort((ids[c], d))[:k]
                out += [(mine[r], ids[c[z]], d[z]) for z in best]
        return pd.DataFrame(out, columns=["vec_id", "other", "d"])

    by = ["i", "j"]
    found = q.groupBy(by).cogroup(base.groupBy(by)).applyInPandas(nearest, "vec_id long, other long, d double")
    best = found.groupBy("vec_id").agg(F.slice(F.array_sort(F.collect_list(F.struct("d", "other"))), 1, k).alias("best"))  # k a block
    ends = best.select("vec_id", F.explode("best").alias("b")).select(F.least("vec_id", "b.other").alias("u"), F.greatest("vec_id", "b.other").alias("v"), F.rint(1000 * F.col("b.d")).cast("long").alias("mu"))
    edges = written(ends.groupBy("u", "v").agg(F.greatest(F.lit(1).cast("long"), F.min("mu")).alias("mu")).select(edge_id(F.col("u"), F.col("v")).alias("eid"), "u", "v", "mu"), "knn")
    samples = simulate.normal(edges, m=m, percent=sigma_percent, seed=seed)
    if noise:
        samples = simulate.noise(edges, samples, noise, seed)
    return UncertainGraph(vec.select(F.col("vec_id").alias("vid")), edges.select("eid", "u", "v"), samples)


SUPPLIER_AT = 2**30


def supply_web(spark: SparkSession, sf_dir: str) -> UncertainGraph:
    """Parts and suppliers (numbers above SUPPLIER_AT); an edge's weights are positive shipping delays in weeks."""
    line = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey", "l_shipdate"])
    orders = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"])
    rows = line.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.col("l_partkey").alias("u"), (F.col("l_suppkey") + SUPPLIER_AT).alias("v"), F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days")
    ).where("days > 0")
    rows = rows.withColumn("eid", edge_id(F.col("u"), F.col("v")))
    samples = pmf_from_samples(rows.select("eid", (F.floor(F.col("days") / 7) + 1).alias("weeks")), ["eid"], "weeks")
    edges = rows.select("eid", "u", "v").distinct()
    return UncertainGraph(edges.select(F.col("u").alias("vid")).union(edges.select("v")).distinct(), edges, samples)


FIG_VERTICES = "ABCDE"
#: The worked example's edges with values and probabilities, and its two joint tables (fixed values).
FIG_EDGES = [
    (1, "A", "B", [(10, 0.3), (15, 0.3), (20, 0.4)]),
    (2, "A", "C", [(5, 0.2), (10, 0.3), (15, 0.5)]),
    (3, "B", "D", [(20, 0.4), (25, 0.4), (30, 0.2)]),
    (4, "B", "E", [(5, 0.2), (25, 0.6), (40, 0.2)]),
    (5, "C", "E", [(10, 0.5), (20, 0.1), (45, 0.4)]),
    (6, "D", "E", [(10, 0.3), (20, 0.6), (50, 0.1)]),
]
FIG_JOINTS = {(1, 3): [[0.15, 0.15, 0], [0.15, 0.15, 0], [0.1, 0.1, 0.2]], (3, 6): [[0.1, 0.2, 0.1], [0.1, 0.3, 0], [0.1, 0.1, 0]]}


def worked_example(spark: SparkSession, correlated: bool = True) -> UncertainGraph:
    """Five vertices, six edges: the small graph of the worked examples; vertices A-E are 0-4."""
    at = FIG_VERTICES.index
    edges = spark.createDataFrame([(e, at(a), at(b)) for e, a, b, _ in FIG_EDGES], "eid long, u long, v long")
    samples = spark.createDataFrame([(e, i, x, p) for e, _, _, s in FIG_EDGES for i, (x, p) in enumerate(s)], "eid long, sid int, x long, p double")
    cells = [(a, b, i, j, float(p)) for (a, b), m in FIG_JOINTS.items() for i, r in enumerate(m) for j, p in enumerate(r) if p > 0]
    joints = spark.createDataFrame(cells, "e1 long, e2 long, s1 int, s2 int, p double") if correlated else None
    return UncertainGraph(spark.range(5).select(F.col("id").alias("vid")), edges, samples, joints)


# ---- correlation and checks ----------------------------------------------------------------------------------------


def adjacent_pairs(graph: UncertainGraph) -> DataFrame:
    """(e1, e2): edges that share a vertex, each pair once."""
    a, b = graph.arcs().select("a", F.col("eid").alias("e1")), graph.arcs().select("a", F.col("eid").alias("e2"))
    return a.join(b, "a").where("e1 < e2").select("e1", "e2").distinct()


def conditionals(graph: UncertainGraph) -> DataFrame:
    """(e1, s1, e2, s2, pc): probability of e2's sample given e1's, in both directions of every joint table."""
    j = graph.joints
    both = j.select("e1", "s1", "e2", "s2", "p").unionByName(j.select(F.col("e2").alias("e1"), F.col("s2").alias("s1"), F.col("e1").alias("e2"), F.col("s1").alias("s2"), "p"))
    marg = graph.samples.select(F.col("eid").alias("e1"), F.col("sid").alias("s1"), F.col("p").alias("m"))
    return both.join(marg, ["e1", "s1"]).select("e1", "s1", "e2", "s2", (F.col("p") / F.col("m")).alias("pc"))


def validate_graph(graph: UncertainGraph, eps: float = 1e-9) -> DataFrame:
    """(rule, n): violations by rule, 0 included: masses, positive values, simple edges, joint marginals."""
    sums = graph.samples.groupBy("eid").agg(F.sum("p").alias("s"), F.min("x").alias("lo"), F.min("p").alias("pmin"))
    count = lambda df, rule: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(rule).alias("rule"), "n")
    rules = [
        count(sums.where(F.abs(F.col("s") - 1) > eps), "mass adds up to 1"),
        count(sums.where("lo <= 0"), "values are positive"),
        count(sums.where("pmin <= 0"), "probabilities are positive"),
        count(graph.edges.where("u = v"), "no self loops"),
        count(graph.edges.groupBy("u", "v").count().where("count > 1"), "no parallel edges"),
        count(graph.edges.join(graph.samples.select("eid").distinct(), "eid", "left_anti"), "every edge has samples"),
    ]
    if graph.joints is not None:
        for e, s in (("e1", "s1"), ("e2", "s2")):
            other = "e2" if e == "e1" else "e1"
            marg = graph.joints.groupBy("e1", "e2", s).agg(F.sum("p").alias("q")).join(graph.samples.select(F.col("eid").alias(e), F.col("sid").alias(s), "p"), [e, s])
            rules.append(count(marg.where(F.abs(F.col("q") - F.col("p")) > 1e-6).select(other), f"joint marginals of {e}"))
    out = rules[0]
    for r in rules[1:]:
        out = out.unionByName(r)
    return out
