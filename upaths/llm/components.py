"""Connected components of a link table, by alternating star contraction on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upaths.llm.common import materialize, release

MAX_ROUNDS = 60


def components(links: DataFrame) -> DataFrame:
    """links(a, b) of long ids -> (id, root): root is the smallest id that links reach; ids without links are absent.

    A round hangs every larger neighbour of a node on the node's smallest neighbour, then every smaller one, so the
    trees become stars in logarithmically many rounds. Minima are aggregated before their shuffle; a hub's links are
    joined to one row of minima, which AQE can split; no neighbour list is ever built. Each round is written to the
    shared folder, and the driver sees only two sums of it. Null ids, self links and repeated links change nothing.
    """
    lo, hi = F.least("a", "b"), F.greatest("a", "b")
    edges = materialize(links.where(F.col("a").isNotNull() & F.col("b").isNotNull() & (F.col("a") != F.col("b"))).select(hi.alias("u"), lo.alias("v")).distinct(), "links")
    before = None
    for _ in range(MAX_ROUNDS):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        smallest = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where(F.col("v") > F.col("u")).join(smallest, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u")
        after = small.select("u", F.col("m").alias("v")).unionByName(small.where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct()
        after = materialize(after, "links")
        now = after.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        release(edges)
        edges = after
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    roots = edges.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("root"))
    return edges.select(F.col("u").alias("id"), F.col("v").alias("root")).unionByName(roots)
