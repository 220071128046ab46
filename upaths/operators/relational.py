"""Relational operators around the path methods: joins, aggregation, windows, sets, sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Size below which a hinted broadcast is kept; the planner's estimate is asked first.
BROADCAST_BYTES = 64 * 2**20


def project(df: DataFrame, exprs: dict[str, Column]) -> DataFrame:
    return df.select(*[c.alias(n) for n, c in exprs.items()])


def where(df: DataFrame, pred: Column) -> DataFrame:
    return df.where(pred)


def path_filter(df: DataFrame, avoid: list | None = None, via: list | None = None, max_hops: int | None = None, sub: list | None = None, path: str = "path") -> DataFrame:
    """Rows whose path avoids all of `avoid`, passes all of `via`, has at most max_hops edges, holds `sub` in one piece."""
    from upaths.functions.pmf import is_subpath

    keep = F.lit(True)
    long = lambda vs: F.array(*[F.lit(v).cast("long") for v in vs])
    if avoid:
        keep &= ~F.arrays_overlap(F.col(path), long(avoid))
    if via:
        keep &= F.size(F.array_intersect(F.col(path), long(via))) == len(set(via))
    if max_hops is not None:
        keep &= F.size(path) - 1 <= max_hops
    if sub:
        keep &= is_subpath(long(sub), F.col(path))
    return df.where(keep)


def plan_bytes(df: DataFrame) -> int:
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", hint: str | None = None) -> DataFrame:
    """Equi or theta join; hint broadcast, merge, shuffle_hash or shuffle_replicate_nl. A broadcast hint is dropped
    where the planner's estimate of the right side is above BROADCAST_BYTES."""
    if hint == "broadcast" and plan_bytes(right) > BROADCAST_BYTES:
        hint = None
    return left.join(right.hint(hint) if hint else right, on, how)


def theta_join(left: DataFrame, right: DataFrame, cond: Column) -> DataFrame:
    """For small sides only (a prefix's and a suffix's values): every pair is looked at."""
    return left.join(right, cond)


def range_join(points: DataFrame, ranges: DataFrame, on: str, at: str, lo: str, hi: str) -> DataFrame:
    """Points with the ranges [lo, hi) of the same key that they fall into."""
    return points.join(ranges, on).where((F.col(lo) <= F.col(at)) & (F.col(at) < F.col(hi)))


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """Each left row with the right side's last value at or before its time: one shuffle of the union, no pairs."""
    both = left.withColumn("_v", F.lit(None).cast(dict(right.dtypes)[value])).withColumn("_right", F.lit(0)).unionByName(
        right.select(by, at, F.col(value).alias("_v")).withColumn("_right", F.lit(-1)), allowMissingColumns=True
    )
    w = Window.partitionBy(by).orderBy(at, "_right").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("_v", ignorenulls=True).over(w)).where("_right = 0").drop("_v", "_right")


def interval_join(left: DataFrame, right: DataFrame, by: str, at: str, lo: str, hi: str, bucket: int | None = None) -> DataFrame:
    """Left rows whose value lies in a right row's [lo, hi]; with a bucket width both sides are cut into buckets first,
    so that a long key's rows meet only those near them."""
    if not bucket:
        return left.join(right, by).where((F.col(lo) <= F.col(at)) & (F.col(at) <= F.col(hi)))
    a = left.withColumn("_b", F.floor(F.col(at) / bucket))
    b = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / bucket), F.floor(F.col(hi) / bucket))))
    return a.join(b, [by, "_b"]).where((F.col(lo) <= F.col(at)) & (F.col(at) <= F.col(hi))).drop("_b")


def semi(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def lateral_topk(queries: DataFrame, arcs: DataFrame, on: tuple[str, str], k: int, by: str, *ties: str) -> DataFrame:
    """Each query with its k least arcs."""
    r = F.row_number().over(Window.partitionBy(*queries.columns).orderBy(by, *ties))
    return queries.join(arcs, queries[on[0]] == arcs[on[1]]).withColumn("_r", r).where(F.col("_r") <= k).drop("_r")


def salted_join(left: DataFrame, right: DataFrame, on: str, salt: int, spread: list[str]) -> DataFrame:
    """Equi join for a key that many left rows share: they are spread over `salt` parts, the right side repeated."""
    a = left.withColumn("_s", F.pmod(F.xxhash64(*spread), F.lit(salt)).cast("int"))
    b = right.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return a.join(b, [on, "_s"]).drop("_s")


def agg(df: DataFrame, keys: list, aggs: dict[str, Column]) -> DataFrame:
    return df.groupBy(*keys).agg(*[c.alias(n) for n, c in aggs.items()])


def ndv(df: DataFrame, keys: list[str], col: str, approx: bool = False, rsd: float = 0.02) -> DataFrame:
    return df.groupBy(*keys).agg((F.approx_count_distinct(col, rsd) if approx else F.count_distinct(col)).alias("ndv"))


def weight_stats(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.count(value).alias("n"), F.avg(value).alias("mean"), F.var_samp(value).alias("var"), F.stddev_samp(value).alias("sd"), F.skewness(value).alias("skew"))


def weight_quantile(df: DataFrame, keys: list[str], value: str, q: list[float], approx: bool = False) -> DataFrame:
    f = F.percentile_approx(value, q, 10_000) if approx else F.percentile(value, F.array(*[F.lit(x) for x in q]))
    return df.groupBy(*keys).agg(f.alias("qs"))


def rollup(df: DataFrame, keys: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.rollup(*keys).agg(*[c.alias(n) for n, c in aggs.items()])


def cube(df: DataFrame, keys: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.cube(*keys).agg(*[c.alias(n) for n, c in aggs.items()])


def grouping_sets(df: DataFrame, sets: list[list[str]], keys: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *keys).agg(*[c.alias(n) for n, c in aggs.items()])


def joint_matrix(joints: DataFrame, size: int) -> DataFrame:
    """(e1, e2, s1, c0, c1, ...): the long joint table as a matrix."""
    wide = joints.groupBy("e1", "e2", "s1").pivot("s2", list(range(size))).agg(F.sum("p"))
    return wide.select("e1", "e2", "s1", *[F.coalesce(F.col(f"`{i}`"), F.lit(0.0)).alias(f"c{i}") for i in range(size)])


def joint_long(matrix: DataFrame, size: int) -> DataFrame:
    long = matrix.unpivot(["e1", "e2", "s1"], [f"c{i}" for i in range(size)], "col", "p")
    return long.where("p > 0").select("e1", "e2", "s1", F.substring("col", 2, 9).cast("int").alias("s2"), "p")


RANKS = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}


def rank_by(df: DataFrame, keys: list[str], order: list, kinds: list[str], tiles: int = 4) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumns({k: (F.ntile(tiles) if k == "ntile" else RANKS[k]()).over(w) for k in kinds})


def steps_by(df: DataFrame, keys: list[str], order: list, value: str, nth: int = 2) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy(*order)
    full = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.withColumns({"before": F.lag(value).over(w), "after": F.lead(value).over(w), "first": F.first(value).over(full), "last": F.last(value).over(full), "nth": F.nth_value(value, nth).over(full)})


def frame_agg(df: DataFrame, keys: list[str], order: str, value: str, kind: str, back: int = 2) -> DataFrame:
    w = Window.partitionBy(*keys)
    frame = {
        "running": w.orderBy(order).rowsBetween(Window.unboundedPreceding, 0), "back": w.orderBy(order).rowsBetween(-back, 0),
        "range": w.orderBy(order).rangeBetween(-back, 0), "full": w,
    }[kind]
    return df.withColumn("agg", F.sum(value).over(frame))


def order(df: DataFrame, by: list, limit: int | None = None, offset: int = 0) -> DataFrame:
    out = df.orderBy(*by)
    out = out.offset(offset) if offset else out
    return out.limit(limit) if limit is not None else out


def topk(df: DataFrame, k: int, by: list, per: list[str] | None = None, ties: bool = False) -> DataFrame:
    """k first rows, of all or of each group; with ties all rows as good as the k-th."""
    if per is None and not ties:
        return df.orderBy(*by).limit(k)
    w = Window.partitionBy(*(per or [])).orderBy(*by)
    return df.withColumn("_r", (F.rank() if ties else F.row_number()).over(w)).where(F.col("_r") <= k).drop("_r")


def set_op(a: DataFrame, b: DataFrame, kind: str) -> DataFrame:
    if kind == "symmetric":
        return a.subtract(b).unionByName(b.subtract(a))
    return {"union": lambda: a.unionByName(b).distinct(), "union_all": lambda: a.unionByName(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[kind]()


def sample_rows(df: DataFrame, fraction: float, key: str | None = None, seed: int = 42) -> DataFrame:
    """Bernoulli, or by a hash of a key: the same rows each time and in each engine's order."""
    if key is None:
        return df.sample(fraction, seed)
    from upaths.functions.draws import uniform

    return df.where(uniform(F.concat_ws("|", F.lit(str(seed)), F.col(key).cast("string"))) < fraction)


def register(spark: SparkSession, graph, prefix: str = "g") -> None:
    """Views of a graph and the functions of the SQL surface."""
    from upaths.functions import udfs

    graph.edges.createOrReplaceTempView(f"{prefix}_edges")
    graph.samples.createOrReplaceTempView(f"{prefix}_samples")
    graph.arcs().createOrReplaceTempView(f"{prefix}_arcs")
    udfs.register(spark)
