"""User-defined functions for SQL users; the library's own plans use built-in expressions instead."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

PMF = T.ArrayType(T.StructType([T.StructField("x", T.LongType()), T.StructField("p", T.DoubleType())]))


def _convolve(a: pd.Series, b: pd.Series) -> pd.Series:
    """Distribution of the sum of two independent variables, by an outer sum and a merge of equal totals."""
    import numpy as np

    def one(p, q):
        x = np.add.outer([r["x"] for r in p], [r["x"] for r in q]).ravel()
        m = np.multiply.outer([r["p"] for r in p], [r["p"] for r in q]).ravel()
        u, inv = np.unique(x, return_inverse=True)
        return [{"x": int(v), "p": float(w)} for v, w in zip(u, np.bincount(inv, weights=m))]

    return pd.Series([one(p, q) for p, q in zip(a, b)])


def _reach(pmf: pd.Series, limit: pd.Series) -> pd.Series:
    return pd.Series([sum(r["p"] for r in p if r["x"] <= t) for p, t in zip(pmf, limit)])


def _mixed_mean(x: pd.Series, p: pd.Series) -> float:
    """Mean of a weighted mixture."""
    return float((x * p).sum() / p.sum())


class ExplodePmf:
    def eval(self, pmf):
        for r in pmf or []:
            yield r["x"], r["p"]


def convolve(*cols):
    return F.pandas_udf(_convolve, PMF)(*cols)


def reach(*cols):
    return F.pandas_udf(_reach, T.DoubleType())(*cols)


def mixed_mean(*cols):
    return F.pandas_udf(_mixed_mean, T.DoubleType())(*cols)


def register(spark: SparkSession) -> None:
    """Functions pmf_convolve, pmf_reach, pmf_mixed_mean, and the table function explode_pmf."""
    spark.udf.register("pmf_convolve", F.pandas_udf(_convolve, PMF))
    spark.udf.register("pmf_reach", F.pandas_udf(_reach, T.DoubleType()))
    spark.udf.register("pmf_mixed_mean", F.pandas_udf(_mixed_mean, T.DoubleType()))
    spark.udtf.register("explode_pmf", F.udtf(ExplodePmf, returnType="x bigint, p double"))
