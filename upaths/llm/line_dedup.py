"""Line dedup: drop lines that many documents share, keeping one copy of each."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm.common import SPACES, ascii_lower, table

MIN_CHARS, MIN_DOCS = 40, 5
#: Rows without an id count as one document that sorts below all others.
NO_ID = -(2**63)
#: Parts that the rows of a shared line are spread over.
SALT = 32


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(SPACES)))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def plan_drops(rows: DataFrame, min_chars: int, min_docs: int) -> DataFrame:
    """rows(did, th, text) -> (did, th, drop): the line positions that go, for texts that lose any.

    Keys leave the scan as 128-bit hashes, once a document; documents are counted in two steps (distinct, then
    count), so a line that a third of the corpus holds is already a few partial counts before its shuffle.
    """
    keyed = F.transform(_lines(F.col("text")), lambda line, i: F.struct(i.cast("int").alias("pos"), line_key(line).alias("key")))
    long = F.filter(keyed, lambda x: F.char_length(x["key"]) >= min_chars)
    lines = rows.select("did", "th", F.explode(long).alias("x")).select(
        "did", "th", F.col("x.pos").alias("pos"), F.xxhash64("x.key").alias("h1"), F.xxhash64(F.lit(7), F.col("x.key")).alias("h2")
    )
    shared = (
        lines.select("h1", "h2", "did").distinct()
        .groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n_docs"), F.max("did").alias("keeper"))
        .where(F.col("n_docs") >= min_docs).drop("n_docs")
    )
    # a line that very many documents hold is salted: its one row in shared is repeated, its rows in lines spread
    salted = lines.withColumn("salt", F.pmod(F.xxhash64("did", "th"), F.lit(SALT)).cast("int"))
    shared = shared.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
    lost = salted.join(shared, ["h1", "h2", "salt"]).where(F.col("did") != F.col("keeper"))
    return lost.groupBy("did", "th").agg(F.collect_set("pos").alias("drop"))


def drop_shared_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """docs plus (kept_text, n_lines, n_dropped), named with a leading ``line_`` if docs has such columns.

    A line's key is the line stripped of white space at both ends, with A-Z lower-cased. A key of at least min_chars
    characters that at least min_docs documents hold loses all its lines but those in the largest id holding it.
    Null or empty text: one empty line, kept. Repeated rows of one id count as one document and all keep or lose
    their lines alike; null ids count as one document below all others. Empty tables give empty results.
    """
    prefix = "line_" if {"kept_text", "n_lines", "n_dropped"} & set(docs.columns) else ""
    held = docs.select(F.struct(*docs.columns).alias("row"), F.col(id_col).alias("_id"), F.col(text_col).alias("text"))
    rows = held.select("row", "text", F.coalesce(F.col("_id").cast("long"), F.lit(NO_ID)).alias("did"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("th"))
    drops = plan_drops(rows.select("did", "th", "text"), min_chars, min_docs)
    joined = rows.join(drops, ["did", "th"], "left").withColumn("lines", _lines(F.col("text")))
    gone = F.coalesce(F.size("drop"), F.lit(0))
    gone = F.when(F.col("drop").isNull(), F.lit(0)).otherwise(gone)
    # array_except works on a hash set, so that a text of very many lines takes linear time
    left = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("drop"))
    text = F.when(F.col("drop").isNull(), F.coalesce("text", F.lit(""))).otherwise(F.array_join(F.transform(left, lambda i: F.get(F.col("lines"), i)), "\n"))
    return joined.select("row.*", text.alias(f"{prefix}kept_text"), F.size("lines").cast("long").alias(f"{prefix}n_lines"), gone.cast("long").alias(f"{prefix}n_dropped"))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = drop_shared_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


OP7_SQL = r"""
WITH lines AS (
  SELECT doc_id, pos, parts[pos] AS line,
         translate(trim(parts[pos], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents),
       unnest(range(1, len(parts) + 1)) AS u(pos)),
shared AS (
  SELECT key, max(doc_id) AS keeper FROM lines WHERE length(key) >= 40
  GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
marked AS (
  SELECT l.*, (s.key IS NOT NULL AND l.doc_id <> s.keeper) AS gone
  FROM lines l LEFT JOIN shared s ON l.key = s.key)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
