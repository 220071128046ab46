"""Embedding near-dedup: hierarchical navigable small-world graphs per shard, verified cosine links, components."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import hnsw_kernels as K
from upaths.llm import simhash_kernels
from upaths.llm.common import materialize, ship, table
from upaths.llm.components import components

ship(K)
ship(simhash_kernels)

COSINE = 0.95
#: Shards at least, vectors a shard about at most, queries of one search task about at most.
SHARDS, SHARD, BLOCK = 6, 200_000, 65_536


def _hashes(x) -> list:
    """128 bits of a vector: what rows and classes are joined on."""
    return [F.xxhash64(x).alias("h1"), F.xxhash64(F.lit(7), x).alias("h2")]


def classes_of(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """Distinct usable vectors: (h1, h2, node: smallest id, size: number of ids, dim, embedding)."""
    x = F.col("embedding")
    usable = (F.size(x) > 0) & ~F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf"))) & F.exists(x, lambda v: v != 0)
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("embedding"))
    rows = rows.where(F.col("vec_id").isNotNull() & x.isNotNull()).where(usable).distinct()
    return rows.groupBy("embedding").agg(F.min("vec_id").alias("node"), F.count(F.lit(1)).alias("size")).select(
        *_hashes(F.col("embedding")), "node", "size", F.size("embedding").alias("dim"), "embedding"
    )


def near_duplicates(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding", shards: int = SHARDS) -> DataFrame:
    """(vec_id, n_links, component_id, kept) a row.

    Equal vectors are one class: its members link with each other and alike with others, without being paired. Each
    shard of the classes gets a graph index; each block of classes is searched in every shard, and its beam is doubled
    until the links found for audited queries match an exact scan; a beam that is full of links, and a block whose
    audit fails at the widest beam, is replaced by an exact scan of that shard. Cosines are verified in double precision. Tasks return counts and stars, never pairs.

    Vectors that are null, empty, zero, or hold null or non-finite components link with nothing, nor do null ids.
    Vectors of different lengths never link. Rows repeated with the same id count once. Empty tables give no rows.
    """
    found = materialize(classes_of(vectors, id_col, vector_col), "vectors")
    n = found.count()
    n_shards, n_blocks = max(shards, math.ceil(n / SHARD)), max(1, math.ceil(n / BLOCK))
    dealt = found.withColumn("shard", F.pmod(F.xxhash64(F.lit(1), "node"), F.lit(n_shards)).cast("int"))
    index = materialize(dealt.select("dim", "shard", "h1", "node", "size", "embedding").groupBy("dim", "shard").applyInPandas(K.build, "dim int, shard int, index binary"), "hnsw")
    # a copy of each query for each shard; a copy of each index for each block of queries, of which there is one up to BLOCK
    index = index.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))))
    queries = found.select("dim", "node", "embedding", F.pmod(F.xxhash64(F.lit(2), "node"), F.lit(n_blocks)).cast("int").alias("block"), F.explode(F.sequence(F.lit(0), F.lit(n_shards - 1))).alias("shard"))
    by = ["dim", "shard", "block"]
    linked = materialize(queries.groupBy(by).cogroup(index.groupBy(by)).applyInPandas(K.link(cosine), "node long, links long, a long, b long"), "vector-links")
    counts = linked.where(F.col("node").isNotNull()).groupBy("node").agg(F.sum("links").alias("links"))
    # a class whose members are several ids is a component even without links to others
    roots = components(linked.where(F.col("a").isNotNull()).select("a", "b"))
    named = found.select("h1", "h2", "node", "size").join(counts, "node", "left").join(roots, F.col("node") == F.col("id"), "left")
    named = named.select("h1", "h2", (F.col("size") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("root", "node").alias("component_id"))
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), *_hashes(F.col(vector_col).cast("array<double>")))
    out = rows.join(named, ["h1", "h2"], "left")
    linked_here = F.col("vec_id").isNotNull()
    component = F.when(linked_here, F.coalesce("component_id", "vec_id"))
    return out.select("vec_id", F.when(linked_here, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def op10_hnsw(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


OP10_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, embedding, sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))) AS norm
  FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
u AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e, norm FROM v WHERE norm > 0),
link AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_dot_product(a.e, b.e) / (a.norm * b.norm) >= 0.95),
reach(id, other) AS (SELECT a, b FROM link UNION SELECT r.id, l.b FROM reach r JOIN link l ON r.other = l.a),
comp AS (SELECT id, min(other) AS lowest FROM reach GROUP BY id),
n AS (SELECT a, count(*) AS n FROM link GROUP BY a)
SELECT e.vec_id, coalesce(n.n, 0) AS n_links, least(e.vec_id, coalesce(c.lowest, e.vec_id)) AS component_id,
       e.vec_id = least(e.vec_id, coalesce(c.lowest, e.vec_id)) AS kept
FROM embeddings e LEFT JOIN comp c ON c.id = e.vec_id LEFT JOIN n ON n.a = e.vec_id
"""
