"""Helpers shared by the training-data operators."""

from __future__ import annotations

import gc

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.plans.lineage import release, shared_dir  # noqa: F401
from upaths.plans.lineage import written as materialize  # noqa: F401

#: Separators of words and of line ends, as the operators' contracts state them (fixed values).
SPACES = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ship(module) -> None:
    """Send a kernel module with the functions that use it: executors need not have this package."""
    cloudpickle.register_pickle_by_value(module)


def drop_shuffles(spark: SparkSession) -> None:
    """Shuffle files of jobs that are done go now: Spark keeps them until the driver happens to collect its garbage, which
    no amount of data brings about."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def ascii_lower(col: Column) -> Column:
    """A-Z only: lower() would change other letters too."""
    return F.translate(col, UPPER, LOWER)


def words(col: Column) -> Column:
    """The words of a text, in order; no words for null."""
    return F.regexp_extract_all(F.coalesce(col, F.lit("")), F.lit(f"({WORD})"), 1)


def word_count(col: Column) -> Column:
    """Number of words without building them: word starts are counted by what remains of each word's first character."""
    text = F.coalesce(col, F.lit(""))
    return F.regexp_count(text, F.lit(WORD)).cast("long")
