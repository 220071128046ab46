"""The queries of the training-data operators, by name, and their SQL where it can express them."""

from __future__ import annotations

from upaths.llm import audio, chat_format, hnsw, html_extract, line_dedup, mixing, sentencepiece, simhash, suffix, toxicity

QUERIES = {
    "op1_toxicity": toxicity.op1_toxicity,
    "op2_suffix_dedup": suffix.op2_suffix_dedup,
    "op3_chat_format": chat_format.op3_chat_format,
    "op4_sentencepiece": sentencepiece.op4_sentencepiece,
    "op5_mix_sources": mixing.op5_mix_sources,
    "op6_html_extract": html_extract.op6_html_extract,
    "op7_line_dedup": line_dedup.op7_line_dedup,
    "op8_media": audio.op8_media,
    "op9_simhash": simhash.op9_simhash,
    "op10_hnsw": hnsw.op10_hnsw,
}
ORACLES = {
    "op10_hnsw": hnsw.OP10_SQL,
    "op3_chat_format": chat_format.OP3_SQL,
    "op7_line_dedup": line_dedup.OP7_SQL,
}
