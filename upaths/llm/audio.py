"""Media columns: telephony audio stored in WAV containers, expanded to resampled PCM."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import audio_kernels as K
from upaths.llm.common import ship, table

ship(K)


def store_payloads(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, media): each text's bytes, padded with spaces to whole blocks, as mu-law, A-law or ADPCM samples.

    The codec goes by the payload's checksum. ADPCM puts a lawful header (silence, least step) before each block of
    payload, so that any reader of WAV can play the media.

    Null and empty texts give one block of padding; equal texts give equal media, whatever the id; null ids pass
    through; an empty table gives no rows.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(K.store, "doc_id long, n_bytes long, media binary")


def expand_to_pcm(media: DataFrame, rate: int = K.TO_RATE) -> DataFrame:
    """Adds pcm: the media column decoded by table lookup or block-parallel ADPCM, resampled, as a 16-bit PCM WAV.

    Blocks of many rows are decoded together. Null media give null; an empty table gives no rows; other columns stay.
    """
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in media.schema) + ", pcm binary"
    return media.mapInArrow(K.expand(rate), schema)


def op8_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of the stored media and of their PCM; both kernels run in one Python pass, slice by slice, so that a
    batch of PCM (some seven times its text) never forms."""
    stored = store_payloads(table(spark, sf_dir, "documents"))
    expand = K.expand(K.TO_RATE)
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, pcm_bytes long, pcm_sha256 string"
    return stored.mapInArrow(lambda batches: K.digest(expand(batches)), schema)
