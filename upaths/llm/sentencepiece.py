"""SentencePiece encoding and decoding: n-best segmentations over a public piece vocabulary."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import sentencepiece_kernels as K
from upaths.llm.common import ship, table

ship(K)

MODEL, N_BEST = "/opt/tokenizers/piece_bpe_32k.model", 3


def read_model(path: str = MODEL) -> bytes:
    """The vocabulary file, read once by the driver and sent with the tasks (half a MB)."""
    with open(path, "rb") as f:
        return f.read()


def encode(docs: DataFrame, model: bytes, n_best: int = N_BEST, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids, others, n_chunks) a row: the best segmentation of the whole text and the next n_best - 1.

    Forward Viterbi scores over the piece lattice give the best way and the second-best loss of each chunk (a word
    with the spaces before it: no piece crosses its bounds); backward A* on those scores lists the ways of the chunks
    that can matter. others: the loss against the best (micro-nats) and the chunks' changed ids. Scores of a merge
    vocabulary are -ln(2 + rank). Characters without a piece, and a literal U+2581, are spelt in byte pieces, so
    decoding returns every text exactly. Null and empty text: no ids, no others. Repeated rows repeat their result.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(K.encoded(model, n_best), "doc_id long, ids array<int>, others array<struct<loss:long,changes:array<struct<chunk:int,ids:array<int>>>>>, n_chunks int")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = read_model()
    found = encode(table(spark, sf_dir, "documents"), model)
    return found.mapInArrow(K.digests(model), "doc_id long, n_pieces long, ids_sha256 string, decoded_sha256 string, n_ways int, losses string")
