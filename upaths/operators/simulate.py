"""Simulated weights and correlations, repeatable in any engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from upaths.functions import draws

ONE = draws.ONE
GAMMA_THETA = 0.16


def _key(seed: int, *cols) -> F.Column:
    return F.concat_ws("|", F.lit(str(seed)), *[c.cast("string") for c in cols])


def _merge(drawn: DataFrame, m: int) -> DataFrame:
    merged = drawn.groupBy("eid", "x").agg((F.count(F.lit(1)) / float(m)).alias("p"))
    return merged.select("eid", (F.row_number().over(Window.partitionBy("eid").orderBy("x")) - 1).alias("sid"), "x", "p")


def _drawn(edges: DataFrame, m: int) -> DataFrame:
    return edges.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))


def with_range(edges: DataFrame) -> DataFrame:
    """Adds the smallest and largest mean weight: one row, joined by broadcast."""
    ends = edges.agg(F.min("mu").alias("lo"), F.max("mu").alias("hi"))
    return edges.crossJoin(F.broadcast(ends))


def deviations(edges: DataFrame, percent: int, seed: int) -> DataFrame:
    """Adds sigma: around percent of the weights' range, itself drawn for each edge with a quarter of that deviation."""
    r = with_range(edges).withColumn("mr", F.floor(F.col("hi") - F.col("lo")) * percent)
    r = r.withColumn("mr", F.floor(F.col("mr") / 100))
    z = draws.normal(_key(seed, F.col("u"), F.col("v"), F.lit("sigma")))
    sigma = F.floor((F.col("mr") * ONE + z * F.col("mr") / 4.0 + ONE // 2) / float(ONE)).cast("long")
    return r.withColumn("sigma", F.greatest(F.lit(1).cast("long"), sigma))


def normal(edges: DataFrame, m: int = 5, percent: int = 1, seed: int = 42) -> DataFrame:
    """(eid, sid, x, p): m equally likely draws around each edge's mean."""
    d = _drawn(deviations(edges, percent, seed), m)
    z = draws.normal(_key(seed, F.col("u"), F.col("v"), F.col("j")))
    x = F.greatest(F.lit(1).cast("long"), F.col("mu") + F.floor((F.col("sigma") * z + ONE // 2) / float(ONE)).cast("long"))
    return _merge(d.select("eid", x.alias("x")), m)


def gamma(edges: DataFrame, m: int = 5, percent: int = 1, seed: int = 42, theta: float = GAMMA_THETA) -> DataFrame:
    """Gamma draws of shape mean / theta by the cube of a shifted normal; percent is not used, the law fixes the spread."""
    k = F.col("mu") / theta
    z = draws.normal(_key(seed, F.col("u"), F.col("v"), F.col("j"))) / float(ONE)
    cube = F.pow(1 - 1 / (9 * k) + z / (3 * F.sqrt(k)), F.lit(3.0))
    x = F.greatest(F.lit(1).cast("long"), F.round(F.col("mu") * cube).cast("long"))
    return _merge(_drawn(edges, m).select("eid", x.alias("x")), m)


def noise(edges: DataFrame, samples: DataFrame, frac: float = 0.1, seed: int = 42) -> DataFrame:
    """A share of the edges gets its first sample replaced by a uniform value in the weights' range."""
    picked = with_range(edges).where(draws.uniform(_key(seed, F.col("u"), F.col("v"), F.lit("noise"))) < frac)
    value = F.col("lo") + F.floor(draws.uniform(_key(seed, F.col("u"), F.col("v"), F.lit("value"))) * (F.col("hi") - F.col("lo") + 1)).cast("long")
    rows = samples.join(picked.select("eid", value.alias("nx")), "eid", "left")
    rows = rows.select("eid", F.when(F.col("nx").isNotNull() & (F.col("sid") == 0), F.col("nx")).otherwise(F.col("x")).alias("x"), "p")
    merged = rows.groupBy("eid", "x").agg(F.sum("p").alias("p"))
    return merged.select("eid", (F.row_number().over(Window.partitionBy("eid").orderBy("x")) - 1).alias("sid"), "x", "p")


def smooth_joint(pairs: DataFrame, samples: DataFrame, rho: float | None = None, seed: int = 42) -> DataFrame:
    """joints p1 p2 (1 + rho s1 s2) with s = 1 - 2 (cdf - p / 2): exact marginals; rho by the pair's draw if not given."""
    own = Window.partitionBy("eid").orderBy("x").rowsBetween(Window.unboundedPreceding, 0)
    s = samples.select("eid", "sid", "p", (1 - 2 * (F.sum("p").over(own) - F.col("p") / 2)).alias("s"))
    a = s.select(F.col("eid").alias("e1"), F.col("sid").alias("s1"), F.col("p").alias("p1"), F.col("s").alias("z1"))
    b = s.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("p").alias("p2"), F.col("s").alias("z2"))
    r = F.lit(rho) if rho is not None else 2 * draws.uniform(_key(seed, F.col("e1"), F.col("e2"), F.lit("rho"))) - 1
    p = F.col("p1") * F.col("p2") * (1 + r * F.col("z1") * F.col("z2"))
    return pairs.join(a, "e1").join(b, "e2").select("e1", "e2", "s1", "s2", p.alias("p"))


def random_joint(pairs: DataFrame, samples: DataFrame, seed: int = 42) -> DataFrame:
    """Random cells below what both marginals leave, then what is left carried over: exact marginals."""
    a = samples.select(F.col("eid").alias("e1"), F.col("sid").alias("s1"), F.col("p").alias("p1"))
    b = samples.select(F.col("eid").alias("e2"), F.col("sid").alias("s2"), F.col("p").alias("p2"))
    cells = pairs.join(a, "e1").join(b, "e2")

    def fill(key, pdf):
        import numpy as np

        pdf = pdf.sort_values(["s1", "s2"])
        r, c = pdf.groupby("s1")["p1"].first().to_numpy(), pdf.groupby("s2")["p2"].first().to_numpy()
        rng = np.random.default_rng([seed, int(key[0]) % 2**32, int(key[1]) % 2**32])
        m, left, top = np.zeros((len(r), len(c))), r.copy(), c.copy()
        for i in range(len(r)):
            for j in range(len(c)):
                m[i, j] = rng.random() * max(0.0, min(left[i], top[j]))
                left[i], top[j] = left[i] - m[i, j], top[j] - m[i, j]
        i = j = 0
        while i < len(r) and j < len(c):
            move = max(0.0, min(left[i], top[j]))
            m[i, j] += move
            left[i], top[j] = left[i] - move, top[j] - move
            if left[i] <= top[j]:
                i += 1
            else:
                j += 1
        out = pdf[["e1", "e2", "s1", "s2"]].copy()
        out["p"] = m.ravel()
        return out[out["p"] > 0]

    return cells.groupBy("e1", "e2").applyInPandas(fill, "e1 long, e2 long, s1 int, s2 int, p double")
