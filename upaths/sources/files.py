"""Edge lists from files, and graphs saved and loaded."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from upaths.sources.graphs import UncertainGraph, edge_id

EDGE_SCHEMA = "u long, v long, mu long"


def read_edges(spark: SparkSession, fmt: str, path: str, schema: str | None = EDGE_SCHEMA, **options) -> DataFrame:
    """(eid, u, v, mu) with u < v from csv, json, orc, parquet or edge text; without a schema columns are inferred,
    then cast."""
    reader = spark.read.format(fmt).options(**options)
    df = (reader.schema(schema) if schema and fmt in ("csv", "json") else reader).load(path)
    u, v = F.col("u").cast("long"), F.col("v").cast("long")
    rows = df.select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v"), F.col("mu").cast("long").alias("mu")).where("u != v")
    return rows.groupBy("u", "v").agg(F.min("mu").alias("mu")).select(edge_id(F.col("u"), F.col("v")).alias("eid"), "u", "v", "mu")


def save_graph(graph: UncertainGraph, path: str, version: int, buckets: int = 16) -> None:
    """Tables of a graph under path, each partitioned by version; samples are clustered by edge."""
    for name, df in {"vertices": graph.vertices, "edges": graph.edges, "samples": graph.samples.repartition(buckets, "eid").sortWithinPartitions("eid", "sid"), "joints": graph.joints}.items():
        if df is not None:
            df.write.mode("overwrite").parquet(f"{path}/{name}/version={version}")


def load_graph(spark: SparkSession, path: str, version: int, joints: bool = False, directed: bool = False) -> UncertainGraph:
    part = lambda n: spark.read.parquet(f"{path}/{n}/version={version}")
    return UncertainGraph(part("vertices"), part("edges"), part("samples"), part("joints") if joints else None, directed)


class EdgeTextSource(DataSource):
    """Lines 'number from to length', the usual text form of road networks, split by byte ranges."""

    @classmethod
    def name(cls):
        return "edge_text"

    def schema(self):
        return "u long, v long, mu double"

    def reader(self, schema):
        return _EdgeTextReader(self.options)


class _Part(InputPartition):
    def __init__(self, lo, hi):
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class _EdgeTextReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.size = options["path"], int(options.get("splitBytes", 64 * 2**20))

    def partitions(self):
        import os

        n = os.path.getsize(self.path)
        return [_Part(a, min(n, a + self.size)) for a in range(0, max(n, 1), self.size)]

    def read(self, part):
        with open(self.path, "rb") as f:
            if part.lo:
                f.seek(part.lo - 1)
                f.readline()  # the line that a split begins in belongs to the one before
            while f.tell() < part.hi:
                line = f.readline()
                if not line:
                    break
                cells = line.split()
                if len(cells) >= 4:
                    yield int(cells[1]), int(cells[2]), float(cells[3])
