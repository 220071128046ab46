"""Tables in the folder that all executors share: they cut the lineage of iterative plans and survive lost executors."""

from __future__ import annotations

import gc
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

#: Only where the session names no shared folder and has one machine: tests and local mode.
FALLBACK = "/tmp/upaths-checkpoints"


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, as the session names it. On a cluster there is no other."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return (named or FALLBACK).rstrip("/")


def written(df: DataFrame, tag: str) -> DataFrame:
    """The frame, written to the shared folder and read back: its plan is one scan. The files go with release(), or at
    the end of the session's JVM."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/upaths-{tag}-{uuid.uuid4().hex}"
    _folder(spark, path, lambda fs, p: fs.deleteOnExit(p))
    df.write.mode("overwrite").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_to = path
    return out


def written_bytes(df: DataFrame) -> int:
    """Size of the files behind a frame from written()."""
    return _folder(df.sparkSession, df.written_to, lambda fs, p: fs.getContentSummary(p).getLength())


def release(df: DataFrame | None) -> None:
    """Delete the files behind a frame from written(); any other frame is left alone."""
    if df is not None and getattr(df, "written_to", None):
        _folder(df.sparkSession, df.written_to, lambda fs, p: fs.delete(p, True))


def drop_shuffles(spark: SparkSession) -> None:
    """Let the shuffle files of plans that are no longer used go now: they stay until the driver collects its garbage."""
    gc.collect()
    spark._jvm.System.gc()


def _folder(spark: SparkSession, path: str, act: Callable):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return act(at.getFileSystem(spark._jsc.hadoopConfiguration()), at)


_once: dict[tuple, DataFrame] = {}


def written_once(spark: SparkSession, inputs: list[str], tag: str, make: Callable[[], DataFrame]) -> DataFrame:
    """written(make()), made once a session for the same state of the input files: a view that many queries read."""
    state = tuple(_folder(spark, p, lambda fs, at: (p, fs.getFileStatus(at).getModificationTime(), fs.getContentSummary(at).getLength())) for p in inputs)
    key = (spark.sparkContext.applicationId, tag, state)
    if key not in _once:
        _once[key] = written(make(), tag)
    return _once[key]
