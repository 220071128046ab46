"""Streams of weights: windows, lateness, deduplication, a maintained dominating weight."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructField, StructType

from upaths.plans.lineage import shared_dir

#: Columns of the events table as the parquet files have them.
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str, pattern: str = "events*.parquet") -> DataFrame:
    """The events as a stream; times are cast, as watermarks take no zoneless ones."""
    df = spark.readStream.schema(EVENTS).parquet(f"{sf_dir.rstrip('/')}", pathGlobFilter=pattern)
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def window_weights(events: DataFrame, kind: str, size: str, slide: str | None = None, late: str = "0 seconds", by: tuple = ("event_type",)) -> DataFrame:
    """(start, by, n, s, lo): count, sum and least value of each window: tumbling, sliding, or sessions by user."""
    w = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide or size)
    cents = F.round(F.col("value") * 100).cast("long")
    out = events.withWatermark("ts", late).groupBy(w.alias("w"), *by).agg(F.count(F.lit(1)).alias("n"), F.sum(cents).alias("s"), F.min(cents).alias("lo"))
    return out.select(F.unix_timestamp("w.start").alias("start"), *by, "n", "s", "lo")


def dedup(events: DataFrame, keys: list[str], late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def enrich(events: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """Stream-static join: rows of a stream with what is known of their key."""
    return events.join(static, on)


def pair_steps(a: DataFrame, b: DataFrame, within: str, late: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: b of the same user up to `within` after a."""
    left = a.withWatermark("ts", late).select(F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("event_id").alias("ida"))
    right = b.withWatermark("ts", late).select(F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("event_id").alias("idb"))
    return left.join(right, F.expr(f"ua = ub AND tb > ta AND tb <= ta + interval {within}"))


def run(df: DataFrame, mode: str, spark: SparkSession, foreach=None) -> DataFrame | None:
    """Drains an available-now stream: into files of the shared folder in append mode, by batches for `foreach`, and in the
    modes that replace rows into the table of the last batch. The driver holds none of the rows."""
    name = "s" + uuid.uuid4().hex
    where, out = f"{shared_dir(spark)}/stream-{name}", f"{shared_dir(spark)}/stream-{name}-out"
    w = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", where)
    if foreach:
        w = w.foreachBatch(foreach)
    elif mode == "append":
        w = w.format("parquet").option("path", out)
    else:
        w = w.foreachBatch(lambda batch, k: batch.write.mode("overwrite").parquet(f"{out}/batch={k:09d}"))
    w.start().awaitTermination()
    if foreach:
        return None
    found = spark.read.schema(df.schema if mode == "append" else StructType([*df.schema.fields, StructField("batch", IntegerType())])).parquet(out)
    if mode == "append":
        return found
    last = found.agg(F.max("batch")).first()[0]
    if mode == "complete":
        return found.where(F.col("batch") == last).drop("batch")
    return found


def arrival_order(spark: SparkSession, sf_dir: str, folder: str, late: str, files: int = 2) -> str:
    """Writes the events as files in order of arrival, one batch each: by time, but events that satisfy `late` come with
    the last file. Returns the folder."""
    ev = spark.read.schema(EVENTS).parquet(f"{sf_dir.rstrip('/')}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    lo, hi = ev.agg(F.min(F.unix_timestamp("ts")), F.max(F.unix_timestamp("ts"))).first()
    slot = F.least(F.lit(files - 1), F.floor((F.unix_timestamp("ts") - lo) * files / (hi - lo + 1)).cast("int"))
    ev = ev.withColumn("file", F.when(F.expr(late), F.lit(files - 1)).otherwise(slot))
    for k in range(files):  # a batch is a file
        ev.where(F.col("file") == k).drop("file").coalesce(1).write.mode("append").parquet(folder)
    return folder


def read_arrivals(spark: SparkSession, folder: str) -> DataFrame:
    """A file a batch, in the order they were written."""
    schema = EVENTS.replace("timestamp_ntz", "timestamp")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)


def running_laws(events: DataFrame, by: list[str] = ["event_type"]) -> DataFrame:  # noqa: B006
    """(node, eid, ts, x, n): what each event adds to the law of its edge, for law_skyline."""
    return events.select(F.lit("all").alias("node"), F.concat_ws("|", *by).alias("eid"), "ts", F.round(F.col("value") * 100).cast("long").alias("x"), F.lit(1).cast("long").alias("n"))


LAW_STATE = "laws string, seen string"  # JSON: counts by edge and value, latest event by edge


def law_skyline(updates: DataFrame, keep_seconds: int) -> DataFrame:
    """Updates (node, eid, ts, x, n) -> (node, x, c, edges): each edge's law is built from the stream
    itself, value by value, and the node's dominating weight follows it.

    State holds the counts of each edge's values. An edge not heard of for keep_seconds of event time leaves, also
    when nothing of its node arrives: a timer at the edge's age wakes the node. Needs a watermark on ts.
    """
    import json

    import pandas as pd

    def step(key, frames, state):
        laws, seen = map(json.loads, state.get) if state.exists else ({}, {})
        laws = {e: {int(x): n for x, n in own.items()} for e, own in laws.items()}
        now = state.getCurrentWatermarkMs() // 1000
        for f in frames:
            for r in f.itertuples(index=False):
                own = laws.setdefault(r.eid, {})
                own[int(r.x)] = own.get(int(r.x), 0) + int(r.n)
                seen[r.eid] = max(seen.get(r.eid, 0), int(r.ts.timestamp()))
        gone = [e for e, at in seen.items() if at + keep_seconds < now]
        for e in gone:
            del laws[e], seen[e]
        points = []
        for own in laws.values():
            total, mass = sum(own.values()), 0
            for x in sorted(own):
                mass += own[x]
                points.append((x, mass / total))
        out, top = [], 0.0
        for x, c in sorted(points, key=lambda p: (p[0], -p[1])):
            if c > top + 1e-12:
                out.append((key[0], x, c, len(laws)))
                top = c
        if seen:
            state.update((json.dumps(laws), json.dumps(seen)))
            state.setTimeoutTimestamp(max(now + 1, min(seen.values()) + keep_seconds + 1) * 1000)
        else:
            state.remove()
        yield pd.DataFrame(out, columns=["node", "x", "c", "edges"])

    return updates.groupBy("node").applyInPandasWithState(step, "node string, x long, c double, edges int", LAW_STATE, "update", "EventTimeTimeout")


SKYLINE_OUT = "node string, x long, c double"
SKYLINE_STATE = "rows array<struct<eid:string,at:bigint,pts:array<struct<x:bigint,c:double>>>>"


def skyline_query(updates: DataFrame, keep_seconds: int) -> DataFrame:
    """Updates (node, eid, ts, pts) -> (node, x, c): dominating weight of a node's edges over a sliding window.

    State holds each edge's latest law, as an expiring edge may bring back points that it hid; an edge not heard of
    for keep_seconds of event time leaves. One skyline is emitted a node and batch.
    """
    import pandas as pd

    def step(key, frames, state):
        rows = {r["eid"]: (r["at"], [(p["x"], p["c"]) for p in r["pts"]]) for r in ((x if isinstance(x, dict) else x.asDict(True)) for x in (state.get[0] if state.exists else []))}
        for f in frames:
            for r in f.itertuples(index=False):
                at = int(r.ts.timestamp())
                if r.eid not in rows or rows[r.eid][0] <= at:
                    rows[r.eid] = (at, [(int(p["x"]), float(p["c"])) for p in r.pts])
        now = max((v[0] for v in rows.values()), default=0)
        rows = {e: v for e, v in rows.items() if v[0] > now - keep_seconds}
        state.update(([{"eid": e, "at": a, "pts": [{"x": x, "c": c} for x, c in ps]} for e, (a, ps) in rows.items()],))
        out, top = [], 0.0
        for x, c in sorted((p for _, ps in rows.values() for p in ps), key=lambda p: (p[0], -p[1])):
            if c > top + 1e-12:
                out.append((key[0], x, c))
                top = c
        yield pd.DataFrame(out, columns=["node", "x", "c"])

    return updates.groupBy("node").applyInPandasWithState(step, SKYLINE_OUT, SKYLINE_STATE, "update", "NoTimeout")
