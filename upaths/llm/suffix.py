"""Suffix-array dedup: repeated byte strings found by radix passes over sampled suffixes, and removed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import suffix_kernels as K
from upaths.llm.common import drop_shuffles, materialize, ship, table

ship(K)

#: Open suffixes of a bucket up to which one task settles it; larger buckets are dealt by their last digit.
CROWDED = 4096
SALT = 32


def covered(docs: DataFrame, crowded: int = CROWDED) -> DataFrame:
    """docs(doc_id, did, text) -> (did, tag, lo, hi): byte ranges covered by strings that also start earlier.

    A radix sort, most significant digit first, of suffixes cut off at WINDOW bytes. Only the suffixes that stand for
    all others go in: every string holds the sampled suffix with the smallest first digit in it. Pass 1 deals them by
    that digit; pass 2 by the whole stretch around it, where all but the first of equal stretches are covered
    (equality by 128 bits); buckets that still hold different stretches are refined byte by byte, eight a pass, as far as
    WINDOW, and only their groups that are still equal go on. Groups that are left are exactly the repeated strings.
    Crowded buckets are dealt by a longer digit first, with no more bytes a suffix than before; those that are crowded
    even then are dealt string by string, by 128 bits, and salted.
    """
    digits = docs.select("did", "text").mapInArrow(K.sample, "h long, g long, did long, pk long, cover binary")
    dealt = digits.repartition("h").sortWithinPartitions("h", "g", "did", (F.shiftright("pk", 16) % 65536), "pk")
    sorted_out = materialize(dealt.mapInArrow(K.sort_out, "h long, did long, tag long, lo long, hi long, pk long"), "suffixes")
    drop_shuffles(docs.sparkSession)
    ranges = sorted_out.where("pk < 0").select("did", "tag", "lo", "hi")
    still = sorted_out.where("pk >= 0").select("h", "did", "tag", "pk")
    by_doc = still.groupBy("did", "tag").agg(F.collect_list(F.struct("h", "pk")).alias("open"))  # no more than a text has bytes
    texts = docs.mapInArrow(K.packed, "doc_id long, did long, tag long, z binary").select("did", "tag", "z")
    held = materialize(by_doc.join(texts, ["did", "tag"]).mapInArrow(K.contexts, "h long, did long, pk long, bytes binary").distinct(), "stretches")
    drop_shuffles(docs.sparkSession)
    many = _crowded(held, crowded)
    usual = held.join(many, "h", "left_anti")
    dense = None
    if not many.isEmpty():
        again = held.join(many, "h", "left_semi").mapInArrow(K.deal_again, held.schema)
        still_many = _crowded(again, crowded)
        usual = usual.unionByName(again.join(still_many, "h", "left_anti"))
        dense = None if still_many.isEmpty() else again.join(still_many, "h", "left_semi")
    settled = usual.repartition("h").sortWithinPartitions("h").mapInArrow(K.settle, "did long, tag long, lo long, hi long")
    found = ranges.unionByName(settled)
    if dense is not None:
        one_by_one = dense.mapInArrow(K.spread, "h long, key long, did long, tag long, lo long")
        one_by_one = one_by_one.withColumn("salt", F.pmod(F.xxhash64("did", "lo"), F.lit(SALT)).cast("int"))
        first = one_by_one.groupBy("h", "key").agg(F.min(F.struct("did", "tag", "lo")).alias("first"))
        first = first.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))
        later = one_by_one.join(first, ["h", "key", "salt"]).where(F.struct("did", "tag", "lo") != F.col("first"))
        found = found.unionByName(later.select("did", "tag", "lo", (F.col("lo") + K.WINDOW).alias("hi")))
    return found


def _crowded(rows: DataFrame, most: int) -> DataFrame:
    return materialize(rows.groupBy("h").count().where(F.col("count") > most).select("h"), "crowded")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", crowded: int = CROWDED) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept) a row: each text without its repeated bytes.

    Earlier means a smaller id, or an earlier start in the same text; strings are judged on the input. Null text:
    empty. Rows alike in id and text are one document and get the same result; rows of one id with different texts
    are ordered by a hash of the text; null ids come before all others. Matches never cross documents. An empty table
    gives no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(id_col).cast("long"), F.lit(K.NO_ID)).alias("did"), F.col(text_col).alias("text"))
    found = covered(rows, crowded)
    covers = found.groupBy("did", "tag").agg(F.collect_list(F.struct("lo", "hi")).alias("covers"))
    texts = rows.mapInArrow(K.packed, "doc_id long, did long, tag long, z binary")
    out = texts.join(covers, ["did", "tag"], "left").select("doc_id", "z", "covers")
    return out.mapInArrow(K.cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text")).drop("kept")

