"""Corpus pipeline over documents: toxicity, line dedup, SimHash near-dedup, mixing, SentencePiece encoding.

Each stage reads what its predecessor wrote and returns the columns of documents, the last one the encoded texts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import line_dedup, mixing, sentencepiece, simhash, toxicity
from upaths.llm.common import materialize, table


def filter_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches the threshold go; labels of the training fold only are learnt from."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    return toxicity.drop_toxic(docs, model)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that many documents share go, but for one document's; the character count follows. Documents may have
    any further columns, also of the operator's names."""
    others = [c for c in docs.columns if c not in ("doc_id", "text", "n_chars")]
    row = (F.struct(*[F.col(f"`{c}`") for c in others]) if others else F.lit(True)).alias("row")
    out = line_dedup.drop_shared_lines(docs.select("doc_id", "text", row))
    new = {"doc_id": F.col("doc_id"), "text": F.col("kept_text"), "n_chars": F.char_length("kept_text").cast("long")}
    return out.select(*[new.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def dedup_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return simhash.drop_near_duplicates(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: rows repeated, or none."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    held = docs.select("doc_id", "source", mixing.word_count(F.col("text")).alias("size"), row).alias("d")
    taken = mixing.mix_sources(docs).where(F.col("copies") > 0).alias("t")
    same = F.col("d.doc_id").eqNullSafe(F.col("t.id")) & F.col("d.source").eqNullSafe(F.col("t.source")) & (F.col("d.size") == F.col("t.size"))
    out = held.join(taken, same).select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias("copy"))
    return out.select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of each text, and the losses of its next best segmentations."""
    found = sentencepiece.encode(docs, sentencepiece.read_model())
    return found.select("doc_id", "ids", F.size("ids").cast("long").alias("n_pieces"), F.transform("others", lambda o: o["loss"]).alias("losses"))


STAGES = [
    ("toxicity", filter_toxic),
    ("line_dedup", dedup_lines),
    ("simhash_near_dedup", dedup_documents),
    ("mixing", mix),
    ("sentencepiece", encode),
]
#: Scores, fingerprints and segmentations have no SQL; tests hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = materialize(docs, f"stage-{name}")
    return docs
