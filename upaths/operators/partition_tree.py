"""A hierarchical partition of the vertices that makes the bounds cheap: blocks, borders, distances, dominating weights."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from upaths.operators import kernels as K
from upaths.operators.heuristics import dominating_pmf, edge_cdf_points, relaxed, reverse_distances, virtual_path_mixed
from upaths.plans.lineage import written
from upaths.sources.graphs import UncertainGraph

#: Steps of a block that one task takes at most, and rows that a task solves together.
TASK_ARCS, TASK_ROWS = 2_000_000, 500_000


def coordinates(graph: UncertainGraph, width: int) -> DataFrame:
    """(vid, c0, c1): grid coordinates of row-major numbered vertices."""
    return graph.vertices.select("vid", (F.col("vid") % width).alias("c0"), F.floor(F.col("vid") / width).cast("long").alias("c1"))


def bfs_order(graph: UncertainGraph, source: int) -> DataFrame:
    """(vid, c0, c1): hops from a source, for graphs without coordinates."""
    target = graph.vertices.where(F.col("vid") == source).select(F.col("vid").alias("target"))
    far = reverse_distances(graph, target, "hops").select("vid", F.col("dist").alias("c0"))
    return graph.vertices.join(far, "vid", "left").select("vid", F.coalesce("c0", F.lit(2**40)).cast("long").alias("c0"), F.col("vid").alias("c1"))


def build(coords: DataFrame, levels: int, m: int = 2) -> DataFrame:
    """(vid, level, node): level 0 is the whole; each level cuts every block into m equal parts along one coordinate in
    turn. All blocks of a level are cut by one window over the block."""
    rows = coords.withColumn("node", F.lit(1).cast("long"))
    out = rows.select("vid", F.lit(0).alias("level"), "node")
    for level in range(1, levels + 1):
        axis, other = ("c1", "c0") if level % 2 else ("c0", "c1")
        part = F.ntile(m).over(Window.partitionBy("node").orderBy(axis, other, "vid")) - 1
        rows = rows.withColumn("node", F.col("node") * m + part)
        out = out.unionByName(rows.select("vid", F.lit(level).alias("level"), "node"))
    return out


def refine(graph: UncertainGraph, members: DataFrame, level: int, rounds: int = 1, slack: float = 0.2) -> DataFrame:
    """(vid, node) of a level after moving vertices to the sibling block that holds most of their neighbours, where
    that block keeps within its share."""
    now = members.where(F.col("level") == level).select("vid", "node")
    parents = members.where(F.col("level") == level - 1).select("vid", F.col("node").alias("parent"))
    for i in range(rounds):
        votes = graph.arcs().select(F.col("a").alias("vid"), "b").join(now.select(F.col("vid").alias("b"), F.col("node").alias("to")), "b")
        votes = votes.join(parents, "vid").join(parents.select(F.col("vid").alias("b"), F.col("parent").alias("p2")), "b").where("parent = p2")
        votes = votes.groupBy("vid", "to").agg(F.count(F.lit(1)).alias("n"))
        own = votes.join(now, (votes["vid"] == now["vid"]) & (votes["to"] == now["node"])).select(votes["vid"], F.col("n").alias("mine"))
        gain = votes.join(own, "vid", "left").join(now, "vid").where(F.col("to") != F.col("node")).withColumn("gain", F.col("n") - F.coalesce("mine", F.lit(0))).where("gain > 0")
        room = now.groupBy("node").agg(F.floor(F.count(F.lit(1)) * slack).alias("room")).select(F.col("node").alias("to"), "room")
        pick = gain.withColumn("r", F.row_number().over(Window.partitionBy("vid").orderBy(F.desc("gain"), "to"))).where("r = 1").join(room, "to")
        pick = pick.withColumn("r", F.row_number().over(Window.partitionBy("to").orderBy(F.desc("gain"), "vid"))).where("r <= room and pmod(vid + %d, 2) = 0" % i)
        now = now.join(pick.select("vid", "to"), "vid", "left").select("vid", F.coalesce("to", "node").alias("node"))
    return now


def given(graph: UncertainGraph, groups: DataFrame) -> DataFrame:
    """(vid, level, node) from a ready grouping (vid, group): whole, groups, vertices alone."""
    top = graph.vertices.select("vid", F.lit(0).alias("level"), F.lit(1).cast("long").alias("node"))
    return top.unionByName(groups.select("vid", F.lit(1).alias("level"), (F.col("group") + 2).cast("long").alias("node")))


class Placed:
    """A row an edge with the blocks of its ends, for all levels: blocks of a vertex, from the whole down, are a branch, and
    there are as many branches as smallest blocks. A row a level and edge is made when it is read.

    places(vid, b); branches(b, path): a node a level; edges(eid, u, v, bu, bv, out, ins): the branches of u and v, and
    a bit a level, whether the edge leaves its blocks there and whether it lies in one.
    """

    def __init__(self, graph: UncertainGraph, members: DataFrame):
        self.graph, self.levels = graph, sorted(r.level for r in members.select("level").distinct().collect())  # the depth of the tree
        if self.levels and self.levels[-1] > 62:
            raise ValueError("a level needs a bit")
        path = members.groupBy("vid").agg(F.array(*[F.max(F.when(F.col("level") == n, F.col("node"))) for n in self.levels]).cast("array<long>").alias("path"))
        at = path.withColumn("b", F.min("vid").over(Window.partitionBy("path")))  # a smallest block; one of all only where no level cuts
        self.places, self.branches = at.select("vid", "b"), at.where("vid = b").select("b", "path")
        self.edges = self._edges()
        self.files: list[DataFrame] = []

    def settled(self) -> "Placed":
        """The same with its tables in the shared folder."""
        self.branches, self.places = written(self.branches, "branches"), written(self.places, "places")
        self.edges = written(self._edges(), "ends")
        self.files = [self.branches, self.places, self.edges]
        return self

    def _edges(self) -> DataFrame:
        ends = self.graph.edges.select("eid", "u", "v")
        for x in ("u", "v"):
            ends = ends.join(self.places.select(F.col("vid").alias(x), F.col("b").alias(f"b{x}")), x)
        both = self._with(self._with(ends, "bu", "pu"), "bv", "pv")
        bits = lambda where: F.array(*[F.when(where(F.col("pu")[i], F.col("pv")[i]), 1 << n).otherwise(0).cast("long") for i, n in enumerate(self.levels)])
        mask = lambda where: F.aggregate(bits(where), F.lit(0).cast("long"), lambda a, c: a.bitwiseOR(c))
        return both.select("eid", "u", "v", "bu", "bv", mask(lambda a, c: a != c).alias("out"), mask(lambda a, c: a == c).alias("ins"))

    def _with(self, rows: DataFrame, b: str, path: str) -> DataFrame:
        return rows.join(self.branches.select(F.col("b").alias(b), F.col("path").alias(path)), b)

    def each(self, mask: str, paths: dict[str, str], least: int = 0):
        """Exploded levels of a mask's bits from a level on, with the nodes that the paths have there."""
        rows = [F.when(F.col(mask).bitwiseAND(F.lit(1 << n)) != 0, F.struct(F.lit(n).alias("level"), *[F.col(p)[i].alias(node) for node, p in paths.items()])) for i, n in enumerate(self.levels) if n >= least]
        return F.explode(F.array_compact(F.array(*rows))).alias("r")

    def unfolded(self, rows: DataFrame, mask: str, keep: list[str], least: int = 0) -> DataFrame:
        """rows(b, mask, keep..) -> (level, node, keep..): a row a bit."""
        return self._with(rows, "b", "path").select(*keep, self.each(mask, {"node": "path"}, least)).select("r.level", "r.node", *keep)

    def leaving(self) -> DataFrame:
        """(eid, vid, b, out): both ends of the edges that leave a block."""
        rows = self.edges.where("out != 0")
        return rows.select("eid", F.col("u").alias("vid"), F.col("bu").alias("b"), "out").unionByName(rows.select("eid", F.col("v").alias("vid"), F.col("bv").alias("b"), "out"))


def crossing(graph: UncertainGraph, members: DataFrame, held: Placed | None = None) -> DataFrame:
    """(level, eid, u, v, nu, nv): edges whose ends lie in different blocks of a level. held: the placed edges, where
    they are held."""
    held = held or Placed(graph, members)
    both = held._with(held._with(held.edges.where("out != 0"), "bu", "pu"), "bv", "pv")
    return both.select("eid", "u", "v", held.each("out", {"nu": "pu", "nv": "pv"})).select("r.level", "eid", "u", "v", "r.nu", "r.nv")


def borders(graph: UncertainGraph, members: DataFrame, held: Placed | None = None) -> DataFrame:
    """(level, node, vid): vertices with an edge out of their block. held: as in crossing()."""
    held = held or Placed(graph, members)
    return held.unfolded(held.leaving().groupBy("vid", "b").agg(F.bit_or("out").alias("out")), "out", ["vid"])


def distances(graph: UncertainGraph, members: DataFrame, weight: str = "min", border: DataFrame | None = None, held: Placed | None = None) -> DataFrame:
    """(level, node, vid, dist): least weight (or hops) from a vertex to its block's nearest border, inside the block.
    border: borders(), where they are held; held: as in crossing().

    An edge inside a block never leaves it, so each block is a problem of its own: a task takes whole blocks. Blocks of
    more than TASK_ARCS steps relax together by joins, keyed by (level, block). Vertices of blocks without a way to a
    border are absent.
    """
    held = held or Placed(graph, members)
    by, inside = ["level", "node"], held.edges.where("ins != 0")
    if weight == "min":
        inside = inside.join(graph.minima(), "eid")
    else:
        inside = inside.withColumn("x", F.lit(1).cast("long"))
    arc = lambda a, b: F.struct(F.col(a).alias("a"), F.col(b).alias("b"))
    arcs = F.explode(F.array(arc("u", "v")) if graph.directed else F.array(arc("u", "v"), arc("v", "u"))).alias("arc")
    inner = held.unfolded(inside.select(F.col("bu").alias("b"), "ins", "u", "v", "x"), "ins", ["u", "v", "x"], 1).select(*by, arcs, "x").select(*by, "arc.a", "arc.b", "x")
    start = (borders(graph, members, held) if border is None else border).where("level > 0").select(*by, "vid", F.lit(0).cast("long").alias("dist"))
    each = held.edges.where("ins != 0").groupBy(F.col("bu").alias("b"), "ins").agg((F.count(F.lit(1)) * (1 if graph.directed else 2)).alias("n"))
    sized = written(held.unfolded(each, "ins", ["n"], 1).groupBy(*by).agg(F.sum("n").alias("n")), "sized")
    large = sized.where(F.col("n") > TASK_ARCS).select(*by)
    n = sized.agg(F.sum("n")).first()[0] or 0
    seeds = start.select(*by, F.col("vid").alias("a"), F.lit(None).cast("long").alias("b"), F.lit(None).cast(inner.schema["x"].dataType).alias("x"))
    rows, any_large = inner.unionByName(seeds), not large.isEmpty()
    if any_large:
        rows = rows.join(F.broadcast(large), by, "left_anti")  # no more than all steps / TASK_ARCS
    parts = max(2 * graph.edges.sparkSession.sparkContext.defaultParallelism, math.ceil(n / TASK_ROWS))
    dealt = rows.repartition(parts, *by).sortWithinPartitions(*by)
    kind = inner.schema["x"].dataType.simpleString()
    out = dealt.mapInArrow(_to_borders(TASK_ROWS), f"level int, node long, vid long, dist {kind}")
    if any_large:
        out = out.unionByName(relaxed(start.join(F.broadcast(large), by, "left_semi"), inner.join(F.broadcast(large), by, "left_semi"), by, by))
    return out


def _to_borders(least_rows: int):
    """Rows (level, node, a, b, x) sorted by block, those of its border without b -> (level, node, vid, dist): whole
    blocks are taken together from `least_rows` rows on; all vertices that got better in a round are followed at once."""

    def solved(table):
        import numpy as np
        import pyarrow as pa

        level, node, a = (table.column(c).to_numpy() for c in ("level", "node", "a"))
        seed = table.column("b").is_null().to_numpy(zero_copy_only=False)
        b = table.column("b").fill_null(0).to_numpy()[~seed]
        x = table.column("x").drop_null().to_numpy()
        block = np.concatenate([[0], np.cumsum((level[1:] != level[:-1]) | (node[1:] != node[:-1]))])
        vids, place = np.unique(np.concatenate([a, b]), return_inverse=True)
        held, at = np.unique(np.concatenate([block, block[~seed]]) * len(vids) + place, return_inverse=True)
        to, since = at[: len(a)][~seed], at[len(a) :]
        order = np.argsort(since, kind="stable")
        to, x, first = to[order], x[order], np.searchsorted(since[order], np.arange(len(held) + 1))
        none = np.inf if x.dtype.kind == "f" else np.iinfo(np.int64).max
        best = np.full(len(held), none, x.dtype)
        front = at[: len(a)][seed]
        best[front] = 0
        while len(front):
            n = first[front + 1] - first[front]
            arc = np.repeat(first[front + 1] - np.cumsum(n), n) + np.arange(n.sum())
            there, far = to[arc], np.repeat(best[front], n) + x[arc]
            good = far < best[there]
            there, far = there[good], far[good]
            np.minimum.at(best, there, far)
            front = np.unique(there)
        got = np.flatnonzero(best != none)
        one = np.searchsorted(block, held[got] // len(vids))  # a row of the block
        return pa.RecordBatch.from_arrays([pa.array(level[one]), pa.array(node[one]), pa.array(vids[held[got] % len(vids)]), pa.array(best[got])], names=["level", "node", "vid", "dist"])

    def run(batches):
        import numpy as np
        import pyarrow as pa

        waiting, n = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            if n >= least_rows:  # cut where the last block of the waiting rows ends
                tail = waiting[-1].slice(waiting[-1].num_rows - 1)
                others = np.flatnonzero((batch.column("level").to_numpy() != tail.column("level")[0].as_py()) | (batch.column("node").to_numpy() != tail.column("node")[0].as_py()))
                if len(others):
                    cut = int(others[0])
                    yield solved(pa.Table.from_batches([*waiting, batch.slice(0, cut)]).combine_chunks())
                    waiting, n, batch = [], 0, batch.slice(cut)
            waiting.append(batch)
            n += batch.num_rows
        if waiting:
            yield solved(pa.Table.from_batches(waiting).combine_chunks())

    return run


def block_weights(graph: UncertainGraph, members: DataFrame, dominance: str = "conditional", held: Placed | None = None) -> DataFrame:
    """(level, node, x, c, p): dominating weight of the edges inside each block.

    Bottom up: a block's is that of its children's and of the edges between them, so only skylines move upward.
    """
    held = held or Placed(graph, members)
    points, inside = edge_cdf_points(graph, dominance), held.edges.where("ins != 0")
    # the deepest block that holds an edge hands its points to all above
    own = held._with(inside.select("eid", F.col("bu").alias("b"), "ins"), "b", "path")
    deepest = F.coalesce(*[F.when(F.col("ins").bitwiseAND(F.lit(1 << n)) != 0, F.struct(F.lit(n).alias("level"), F.col("path")[i].alias("node"))) for i, n in reversed(list(enumerate(held.levels)))])
    own = own.select("eid", deepest.alias("at")).select("eid", "at.level", "at.node")
    sky = dominating_pmf(own.join(points, "eid").select("level", "node", "x", "c"), ["level", "node"])
    up = held.unfolded(inside.select(F.col("bu").alias("b"), "ins").distinct(), "ins", []).distinct()
    down = members.sparkSession.createDataFrame([(n, i) for i, n in enumerate(held.levels)], "l2 int, i int")
    chain = held.branches.crossJoin(F.broadcast(down)).select("path", "l2", F.col("path")[F.col("i")].alias("n2"))  # a row a branch and level
    above = [F.when(F.col("l2") >= n, F.struct(F.lit(n).alias("level"), F.col("path")[i].alias("node"))) for i, n in enumerate(held.levels)]
    chain = chain.select("l2", "n2", F.explode(F.array_compact(F.array(*above))).alias("r")).select("l2", "n2", "r.level", "r.node").distinct()
    lifted = sky.select(F.col("level").alias("l2"), F.col("node").alias("n2"), "x", "c").join(chain, ["l2", "n2"]).select("level", "node", "x", "c")
    return dominating_pmf(lifted.join(up, ["level", "node"], "left_semi"), ["level", "node"])


def exits(graph: UncertainGraph, members: DataFrame, dominance: str = "conditional", held: Placed | None = None) -> DataFrame:
    """(level, node, x, c, p): dominating weight of the edges that leave each block; their least value is the least
    crossing weight. held: as in crossing().

    Edges of a branch that leave the same blocks are taken together before their points go to the levels."""
    held = held or Placed(graph, members)
    own = held.leaving().join(edge_cdf_points(graph, dominance), "eid").groupBy("b", "out", "x").agg(F.max("c").alias("c"))
    return dominating_pmf(held.unfolded(own, "out", ["x", "c"]), ["level", "node"])


def min_bound(pairs: DataFrame, members: DataFrame, dist: DataFrame, out: DataFrame | None = None) -> DataFrame:
    """pairs(u, v) -> (u, v, lb): lower bound of any path's weight, from the blocks just below the lowest common one.

    The path leaves u's child block and enters v's, so it holds both ways to a border, and one crossing edge at least.
    0 where both share the deepest block.
    """
    a = members.select(F.col("vid").alias("u"), "level", F.col("node").alias("nu"))
    b = members.select(F.col("vid").alias("v"), "level", F.col("node").alias("nv"))
    both = pairs.join(a, "u").join(b, ["v", "level"])
    common = both.where("nu = nv").groupBy("u", "v").agg((F.max("level") + 1).alias("level"))
    child = both.join(common, ["u", "v", "level"])
    du = dist.select("level", F.col("node").alias("nu"), F.col("vid").alias("u"), F.col("dist").alias("du"))
    dv = dist.select("level", F.col("node").alias("nv"), F.col("vid").alias("v"), F.col("dist").alias("dv"))
    rows = child.join(du, ["level", "nu", "u"], "left").join(dv, ["level", "nv", "v"], "left")
    lb = F.col("du") + F.col("dv")
    if out is not None:
        least = out.groupBy("level", "node").agg(F.min("x").alias("gap"))
        rows = rows.join(least.select("level", F.col("node").alias("nu"), F.col("gap").alias("gu")), ["level", "nu"], "left").join(least.select("level", F.col("node").alias("nv"), F.col("gap").alias("gv")), ["level", "nv"], "left")
        lb = lb + F.greatest("gu", "gv")
    found = rows.select("u", "v", lb.alias("lb"))
    return pairs.join(found, ["u", "v"], "left").select("u", "v", F.coalesce("lb", F.lit(0)).alias("lb"))


def stochastic_bound(pairs: DataFrame, members: DataFrame, dist: DataFrame, hops: DataFrame, inside: DataFrame, out: DataFrame) -> DataFrame:
    """pairs(u, v, l) -> (u, v, l, bound): upper bound of the chance that a path from u to v keeps the limit l.

    From the blocks just below the lowest common one: a path leaves u's block and enters v's. It has at least the
    border hops of both ends, with the dominating weight of each block's edges, and one edge between blocks; 0 where the
    least weights do not fit. dist and hops are distances() by weight and by hops; inside is block_weights(), out exits().
    Pairs that share the deepest block get the bound of any weight: 1, or 0 for negative limits.
    """
    a = members.select(F.col("vid").alias("u"), "level", F.col("node").alias("nu"))
    b = members.select(F.col("vid").alias("v"), "level", F.col("node").alias("nv"))
    ends = pairs.select("u", "v").distinct()
    both = ends.join(a, "u").join(b, ["v", "level"])
    common = both.where("nu = nv").groupBy("u", "v").agg((F.max("level") + 1).alias("level"))
    rows = both.join(common, ["u", "v", "level"])
    packed = lambda df: df.groupBy("level", "node").agg(F.array_sort(F.collect_list(F.struct("x", "c"))).alias("sky"))  # noqa: E731  # as many points as an edge has values
    within, leaving = packed(inside), packed(out)
    for end in ("u", "v"):
        at = [F.col("node").alias(f"n{end}"), F.col("vid").alias(end)]
        rows = rows.join(dist.select("level", *at, F.col("dist").alias(f"d{end}")), ["level", f"n{end}", end], "left")
        rows = rows.join(hops.select("level", *at, F.col("dist").alias(f"h{end}")), ["level", f"n{end}", end], "left")
        rows = rows.join(within.select("level", F.col("node").alias(f"n{end}"), F.col("sky").alias(f"in_{end}")), ["level", f"n{end}"], "left")
        rows = rows.join(leaving.select("level", F.col("node").alias(f"n{end}"), F.col("sky").alias(f"out_{end}")), ["level", f"n{end}"], "left")
    least = lambda sky: F.array_min(F.transform(sky, lambda r: r["x"]))
    none = F.array().cast("array<struct<x:bigint,c:double>>")
    crossing_sky = F.when(least(F.col("out_u")) >= least(F.col("out_v")), F.col("out_u")).otherwise(F.col("out_v"))
    rows = pairs.join(rows.withColumn("cross", crossing_sky), ["u", "v"], "left")
    segments = [(F.coalesce(f"in_{e}", none), F.when(F.col(f"in_{e}").isNull(), F.lit(0)).otherwise(F.col(f"h{e}"))) for e in ("u", "v")]
    bound = virtual_path_mixed([(F.col("cross"), F.lit(1)), *segments], F.col("l"))
    fits = F.col("du") + F.col("dv") + least(F.col("cross")) <= F.col("l")
    alone = F.col("level").isNull()
    return rows.select("u", "v", "l", F.when(alone, (F.col("l") >= 0).cast("double")).when(F.col("du").isNull() | F.col("dv").isNull() | ~fits, 0.0).otherwise(bound).alias("bound"))


def refresh(graph: UncertainGraph, members: DataFrame, weights: DataFrame, changed: DataFrame, dominance: str = "conditional") -> DataFrame:
    """Dominating weights after the weights of some edges (eid) changed: only blocks that hold such an edge are made
    anew; graph has the new weights, `weights` the old result.

    A touched block's weight comes from the edges that no smaller block holds, and from its children: the old weights
    of those untouched, and what the touched ones pass up. Edges of untouched blocks are not read again. With joint
    tables a changed edge also changes the laws of its neighbours, which count as changed.
    """
    ids = changed.select("eid").distinct()
    if dominance == "conditional" and graph.joints is not None:
        linked = graph.joints.select("e1", "e2").distinct()
        near = linked.join(ids, F.col("e1") == F.col("eid")).select(F.col("e2").alias("eid")).unionByName(linked.join(ids, F.col("e2") == F.col("eid")).select(F.col("e1").alias("eid")))
        ids = ids.unionByName(near).distinct()
    left = members.select(F.col("vid").alias("u"), "level", F.col("node"))
    right = members.select(F.col("vid").alias("v"), "level", F.col("node"))
    touched = written(graph.edges.join(ids, "eid").join(left, "u").join(right, ["v", "level", "node"]).select("level", "node").distinct(), "touched")
    # the vertices of touched blocks, and the edges whose deepest block is a touched one
    here = written(members.join(touched, ["level", "node"], "left_semi"), "here")
    up = here.select("vid", F.col("level").alias("l2"), F.col("node").alias("n2")).join(here, "vid").where("level <= l2").select("l2", "n2", "level", "node").distinct()
    near = graph.edges.join(here.select(F.col("vid").alias("u"), "level", "node"), "u").join(here.select(F.col("vid").alias("v"), "level", "node"), ["v", "level", "node"])
    last = near.groupBy("eid", "u", "v").agg(F.max(F.struct("level", "node")).alias("at"))
    # not those that a smaller, untouched block holds: its old weight has them
    below = members.select("vid", F.col("level").alias("l3"), F.col("node").alias("n3"))
    deeper = last.join(below.select(F.col("vid").alias("u"), "l3", "n3"), "u").join(below.select(F.col("vid").alias("v"), "l3", "n3"), ["v", "l3", "n3"]).where(F.col("l3") > F.col("at.level")).select("eid").distinct()
    own = written(last.join(deeper, "eid", "left_anti").select("eid", "at.level", "at.node"), "own")
    few = own.select("eid").distinct()
    part = UncertainGraph(graph.vertices, graph.edges, graph.samples.join(few, "eid", "left_semi"), None, graph.directed)
    points = edge_cdf_points(part, "marginal")
    if dominance == "conditional" and graph.joints is not None:
        whole = UncertainGraph(graph.vertices, graph.edges, graph.samples, graph.joints, graph.directed)
        points = edge_cdf_points(whole, dominance).join(few, "eid", "left_semi")
    pieces = own.join(points, "eid").select("level", "node", "x", "c")
    # untouched children of touched blocks
    parent = members.select("vid", (F.col("level") - 1).alias("level"), F.col("node").alias("child")).join(here, ["vid", "level"]).select("level", "node", "child").distinct()
    kept = parent.join(touched.select((F.col("level") - 1).alias("level"), F.col("node").alias("child")), ["level", "child"], "left_anti")
    old = weights.select((F.col("level") - 1).alias("level"), F.col("node").alias("child"), "x", "c").join(kept, ["level", "child"]).select("level", "node", "x", "c")
    lifted = pieces.unionByName(old).select(F.col("level").alias("l2"), F.col("node").alias("n2"), "x", "c").join(up, ["l2", "n2"]).select("level", "node", "x", "c")
    return weights.join(touched, ["level", "node"], "left_anti").unionByName(dominating_pmf(lifted, ["level", "node"]))


class LocalIndex:
    """The tree as dictionaries, for local searches: blocks, distances and hops to borders, dominating weights."""

    def __init__(self, g: K.LocalGraph, members, dominance: str = "conditional"):
        """members: rows (vid, level, node). Built block by block, in memory."""
        self.members, self.blocks = list(members), {}
        for vid, level, node in self.members:
            self.blocks.setdefault(vid, {})[level] = node
        self.depth = max((max(b) for b in self.blocks.values()), default=0)
        self.dist, self.hops, self.inside, self.leaving = {}, {}, {}, {}
        ends = g.ends
        points = g.points(dominance)
        for level in range(1, self.depth + 1):
            ins, outs, border = {}, {}, set()
            for e, (a, b) in ends.items():
                na, nb = self.blocks[a][level], self.blocks[b][level]
                if na == nb:
                    ins.setdefault(na, []).extend(points[e])
                else:
                    border |= {a, b}
                    outs.setdefault(na, []).extend(points[e])
                    outs.setdefault(nb, []).extend(points[e])
            self.inside |= {(level, n): K.skyline(p) for n, p in ins.items()}
            self.leaving |= {(level, n): K.skyline(p) for n, p in outs.items()}
            for store, cost in ((self.dist, g.least.__getitem__), (self.hops, lambda e: 1)):
                store[level] = self._to_border(g, level, border, cost)

    def _to_border(self, g, level, border, cost):
        import heapq

        best = dict.fromkeys(border, 0)
        heap = [(0, v) for v in border]
        heapq.heapify(heap)
        while heap:
            d, v = heapq.heappop(heap)
            if d > best[v]:
                continue
            for u, e in g.prev.get(v, ()):
                if self.blocks[u][level] == self.blocks[v][level] and d + cost(e) < best.get(u, math.inf):
                    best[u] = d + cost(e)
                    heapq.heappush(heap, (d + cost(e), u))
        return best

    def bound(self, u: int, v: int):
        """(lower bound of the weight, [(hops, dominating weight)]) from u to v: ways to the borders of the blocks
        below the lowest common one, and one edge between."""
        if u == v:
            return 0, []
        a, b = self.blocks[u], self.blocks[v]
        level = next((k for k in range(1, self.depth + 1) if a[k] != b[k]), None)
        if level is None:
            return 0, []
        du, dv = self.dist[level].get(u, math.inf), self.dist[level].get(v, math.inf)
        if math.isinf(du) or math.isinf(dv):
            return math.inf, []
        out = max((self.leaving[level, n] for n in (a[level], b[level])), key=lambda s: int(s[0][0]))
        segs = [(1, out)]
        for n, w in ((a[level], u), (b[level], v)):
            if self.hops[level][w] and (level, n) in self.inside:
                segs.append((int(self.hops[level][w]), self.inside[level, n]))
        return du + dv + int(out[0][0]), segs
