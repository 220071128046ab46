"""Toxicity: maximum-scoring segments over token log-odds, calibrated by extreme-value statistics."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import toxicity_kernels as K
from upaths.llm.common import materialize, ship, table

ship(K)

#: Labelled rows that the classifier is fitted on at most, and tokens that its table holds at most (bounds on what is broadcast).
MAX_LABELS, MAX_TOKENS = 100_000, 50_000
#: Weight of the prior in units, z-score that makes a token speak, bound of a token's score, evidence of a significant passage.
PRIOR, MIN_Z, CLIP, SIGNIFICANT = 5_000.0, 2.8, 6.0, 3.0
#: Score of a word of which no unit speaks, and the least downward drift of clean text.
DEFAULT, DRIFT = -0.5, 0.3
THRESHOLD = 0.7


def training_fold(doc_id: Column) -> Column:
    """True for the rows that labels may be learnt from."""
    return F.crc32(doc_id.cast("string")) % 3 != 1


def bounded_labels(labels: DataFrame, limit: int = MAX_LABELS) -> DataFrame:
    """(doc_id, toxic) of training rows: all of them, or a hash sample of about `limit` where there are more."""
    rows = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & training_fold(F.col("doc_id")))
    rows = rows.groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    n = rows.count()
    if n > limit:
        rows = rows.where(F.pmod(F.xxhash64(F.lit(11), F.col("doc_id")), F.lit(1 << 30)) < int(limit / n * (1 << 30)))
    return rows


def fit(docs: DataFrame, labels: DataFrame, limit: int = MAX_LABELS) -> dict:
    """The model: token scores, lambda and K of the background, and the logistic on the evidence.

    docs(doc_id, text), labels(doc_id, toxic). Counts cover every word of every document in the bounded label sample;
    they are summed in Spark, and only tokens whose z-score speaks reach the driver, MAX_TOKENS at most.
    """
    few = F.broadcast(bounded_labels(labels, limit))  # at most MAX_LABELS rows of 12 bytes
    train = docs.select("doc_id", "text").join(few, "doc_id")
    counts = materialize(
        train.select("text", "toxic").mapInArrow(K.count_tokens, "token string, n0 long, n1 long").groupBy("token").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")),
        "tokens",
    )
    t0, t1 = counts.agg(F.sum("n0").cast("double"), F.sum("n1").cast("double")).first()
    model = {"scores": {}, "default": DEFAULT, "shift": 0.0, "lambda": 1.0, "K": 0.1, "floor": 30.0, "significant": SIGNIFICANT, "beta": [-4.0, 0.0, 0.0], "knots": ([0.0], [0.0])}
    if not t0 or not t1:  # one class only, or no labels: nothing to tell apart
        return model
    a = F.lit(PRIOR) * (F.col("n0") + F.col("n1")) / (t0 + t1)
    odds = F.log((F.col("n1") + a) / (t1 + PRIOR - F.col("n1") - a)) - F.log((F.col("n0") + a) / (t0 + PRIOR - F.col("n0") - a))
    z = odds / F.sqrt(1 / (F.col("n1") + a) + 1 / (F.col("n0") + a))
    speaking = counts.select("token", "n0", "n1", odds.alias("delta"), z.alias("z")).where(F.abs("z") >= MIN_Z)
    top = speaking.orderBy(F.abs("z").desc(), "token").limit(MAX_TOKENS).toPandas()
    model["scores"] = dict(zip(top["token"], np.clip(top["delta"].to_numpy(), -CLIP, CLIP).tolist()))
    clean = train.where(F.col("toxic") == 0).select("text").mapInArrow(K.score_histogram(model), "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).toPandas()
    values, weights = clean["bin"].to_numpy() / 10.0, clean["n"].to_numpy().astype(float)
    # clean text must drift down for passages to be local
    model["shift"] = max(0.0, float((values * weights).sum() / weights.sum()) + DRIFT)
    values = np.append(values - model["shift"], CLIP)  # a positive score at least, however rare
    weights = np.append(weights, 0.5)
    model["lambda"] = K.decay(values, weights)
    maxima = train.where(F.col("toxic") == 0).select("text").mapInArrow(K.best_segments(model), "best double, n long").toPandas()  # MAX_LABELS rows at most
    model["K"] = K.fit_extremes(maxima["best"].to_numpy(), maxima["n"].to_numpy(), model["lambda"])
    seen = score_features(train.select("doc_id", "text"), model).join(few, "doc_id").select("evidence", "passages", "toxic").toPandas()  # MAX_LABELS rows at most
    x, y = K.design(seen["evidence"].to_numpy(), seen["passages"].to_numpy()), seen["toxic"].to_numpy(float)
    model["beta"] = K.fit_logistic(x, y).tolist()
    model["knots"] = K.fit_isotonic(x @ np.array(model["beta"]), y)
    return model


def score_features(docs: DataFrame, model: dict) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.mapInArrow(K.scored(model), "doc_id long, evidence double, passages int, best double, start int, end int, score double")


def score(docs: DataFrame, model: dict, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score, predicted, passages, best, start, end) a row, from the whole text.

    score is the calibrated chance of label 1; passages counts the significant segments, and best, start, end are the
    score and token span of the highest. Null and empty texts have no segment and the score of no evidence. Repeated
    rows repeat their result; null ids are scored like any other. An empty table gives no rows.
    """
    found = score_features(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")), model)
    return found.select("doc_id", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "passages", "best", "start", "end")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    return score(docs, model).select("doc_id", (~training_fold(F.col("doc_id"))).alias("held_out"), "score", "predicted", "passages", "best", "start", "end")


def drop_toxic(docs: DataFrame, model: dict, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, all columns, whose text scores below the threshold."""
    return docs.mapInArrow(K.clean(model, threshold), docs.schema)
