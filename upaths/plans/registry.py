"""Every query of the path engine by name, with its DuckDB equivalent where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.plans import driver_methods, driver_operators

QUERIES: dict = driver_methods.QUERIES | driver_operators.QUERIES
ORACLES: dict[str, str] = driver_methods.ORACLES | driver_operators.ORACLES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Threshold queries on the customer road grid: between the first customer and two others, at a few tenths of the
    grid's width, with probability one half."""
    from upaths.operators.search import make_queries
    from upaths.plans.queries import threshold
    from upaths.sources.graphs import customer_roads

    q = make_queries(spark, [(1, "th", 0, 16, 45_000, 0.5, 0), (2, "th", 0, 42, 52_000, 0.5, 0)])
    return threshold(customer_roads(spark, sf_dir), q).select("qid", "path", "hops", F.round("reach", 6).alias("reach"))
