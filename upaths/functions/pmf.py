"""Column functions over distributions held as ARRAY<STRUCT<x BIGINT, p DOUBLE>>, sorted by x."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TYPE = "array<struct<x:bigint,p:double>>"
EPS = 1e-9


def pmf_cdf(pmf: Column, x: Column) -> Column:
    """Mass at or below x."""
    return F.aggregate(F.filter(pmf, lambda s: s["x"] <= x), F.lit(0.0), lambda a, s: a + s["p"])


def pmf_quantile(pmf: Column, tau: Column) -> Column:
    """The smallest value whose cdf reaches tau: the confident weight; null if the mass falls short."""
    start = F.struct(F.lit(0.0).alias("mass"), F.lit(None).cast("long").alias("x"))
    step = lambda a, s: F.struct(
        (a["mass"] + s["p"]).alias("mass"), F.when(a["x"].isNull() & (a["mass"] + s["p"] >= tau - EPS), s["x"]).otherwise(a["x"]).alias("x")
    )
    return F.aggregate(pmf, start, step, lambda a: a["x"])


def pmf_mean(pmf: Column) -> Column:
    return F.aggregate(pmf, F.lit(0.0), lambda a, s: a + s["x"] * s["p"])


def pmf_variance(pmf: Column) -> Column:
    mean = pmf_mean(pmf)
    return F.aggregate(pmf, F.lit(0.0), lambda a, s: a + (s["x"] - mean) * (s["x"] - mean) * s["p"])


def pmf_min(pmf: Column) -> Column:
    return F.array_min(F.transform(pmf, lambda s: s["x"]))


def pmf_shift(pmf: Column, by: Column) -> Column:
    return F.transform(pmf, lambda s: F.struct((s["x"] + by).alias("x"), s["p"].alias("p")))


def pmf_scale(pmf: Column, by: Column) -> Column:
    return F.transform(pmf, lambda s: F.struct((s["x"] * by).alias("x"), s["p"].alias("p")))


def pmf_trim(pmf: Column, top: Column) -> Column:
    """Only values that can still matter: at most top."""
    return F.filter(pmf, lambda s: s["x"] <= top)


def pmf_merge(cells: Column) -> Column:
    """Sorted, with equal values added up."""
    xs = F.array_sort(F.array_distinct(F.transform(cells, lambda s: s["x"])))
    mass = lambda x: F.aggregate(F.filter(cells, lambda s: s["x"] == x), F.lit(0.0), lambda a, s: a + s["p"])
    return F.transform(xs, lambda x: F.struct(x.alias("x"), mass(x).alias("p")))


def pmf_convolve(a: Column, b: Column) -> Column:
    """Distribution of the sum of two independent variables."""
    cells = F.flatten(F.transform(a, lambda s: F.transform(b, lambda r: F.struct((s["x"] + r["x"]).alias("x"), (s["p"] * r["p"]).alias("p")))))
    return pmf_merge(cells)


def pmf_dominates(a: Column, b: Column) -> Column:
    """Whether a is smaller than b in stochastic order: its cdf is nowhere below b's."""
    xs = F.array_distinct(F.transform(F.concat(a, b), lambda s: s["x"]))
    return F.forall(xs, lambda x: pmf_cdf(a, x) >= pmf_cdf(b, x) - EPS)


def pmf_map(pmf: Column) -> Column:
    return F.map_from_entries(pmf)


def bucket_assign(pmf: Column, t: int, rule: str = "mass") -> Column:
    """(x, p, bucket): greedy buckets in one scan; at most 2t values are left alone, each its own bucket.

    rule 'mass': a bucket's mass is at most 1/t. rule 'gap': the cdf between a bucket's first and last value grows by
    at most 1/t, which bounds no mass. A value heavier than that is a bucket by itself.
    """
    cap = 1.0 / t + 1e-12
    start = F.struct(F.lit(0.0).alias("mass"), F.lit(-1).alias("b"), F.array().cast("array<struct<x:bigint,p:double,bucket:int>>").alias("out"))

    def step(a: Column, s: Column) -> Column:
        grown = a["mass"] + s["p"]
        opens = (a["b"] < 0) | (grown > cap)
        b = F.when(opens, a["b"] + 1).otherwise(a["b"])
        mass = F.when(opens, s["p"] if rule == "mass" else F.lit(0.0)).otherwise(grown)
        return F.struct(mass.alias("mass"), b.alias("b"), F.array_append(a["out"], F.struct(s["x"].alias("x"), s["p"].alias("p"), b.alias("bucket"))).alias("out"))

    alone = F.transform(pmf, lambda s, i: F.struct(s["x"].alias("x"), s["p"].alias("p"), i.cast("int").alias("bucket")))
    return F.when(F.size(pmf) <= 2 * t, alone).otherwise(F.aggregate(pmf, start, step, lambda a: a["out"]))


def pmf_compress(pmf: Column, t: int, side: str, rule: str = "mass") -> Column:
    """One value a bucket with the bucket's mass: side 'lo' keeps the largest value (cdf never above the true one),
    'hi' the smallest (never below). One fold; the open bucket is the last of the result."""
    cap = 1.0 / t + 1e-12
    start = F.struct(F.lit(0.0).alias("mass"), F.array().cast(TYPE).alias("out"))

    def step(a: Column, s: Column) -> Column:
        grown = a["mass"] + s["p"]
        opens = (F.size(a["out"]) == 0) | (grown > cap)
        last = F.element_at(a["out"], -1)
        wider = F.struct((s["x"] if side == "lo" else last["x"]).alias("x"), (last["p"] + s["p"]).alias("p"))
        out = F.when(opens, F.array_append(a["out"], F.struct(s["x"].alias("x"), s["p"].alias("p")))).otherwise(F.array_append(F.slice(a["out"], F.lit(1), F.greatest(F.lit(0), F.size(a["out"]) - 1)), wider))
        mass = F.when(opens, s["p"] if rule == "mass" else F.lit(0.0)).otherwise(grown)
        return F.struct(mass.alias("mass"), out.alias("out"))

    return F.when(F.size(pmf) <= 2 * t, pmf).otherwise(F.aggregate(pmf, start, step, lambda a: a["out"]))


def path_text(path: Column) -> Column:
    return F.array_join(F.transform(path, lambda v: v.cast("string")), ">")


def parse_path(text: Column) -> Column:
    return F.transform(F.split(text, ">"), lambda v: v.cast("long"))


def is_subpath(sub: Column, path: Column) -> Column:
    """Whether sub's vertices occur in path one after the other."""
    n = F.size(sub)
    return F.exists(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(path) - n + 1)), lambda i: F.slice(path, i, n) == sub)


def segments(path: Column, hops: int) -> Column:
    """The path cut into pieces of so many edges; neighbours share the vertex between them."""
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(path) - 1), F.lit(hops))
    return F.transform(starts, lambda i: F.slice(path, i, F.lit(hops + 1)))


def l2(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y) * (x.cast("double") - y)), F.lit(0.0), lambda s, v: s + v))
