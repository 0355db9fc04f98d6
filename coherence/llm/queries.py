"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from . import bpe, chat_format, decontam, line_dedup, lm_score, media, minhash, toxicity, url_filter, warc

QUERIES = {
    "op1_line_dedup": line_dedup.query,
    "op2_decontam": decontam.query,
    "op3_chat_format": chat_format.query,
    "op4_minhash": minhash.query,
    "op5_media": media.query,
    "op6_lm_score": lm_score.query,
    "op7_toxicity": toxicity.query,
    "op8_url_filter": url_filter.query,
    "op9_warc": warc.query,
    "op10_bpe": bpe.query,
}

#: The others (similarity search, language models, audio, archives, tokens) are beyond SQL and tested against brute force.
ORACLE_SQL = {
    "op1_line_dedup": line_dedup.SQL,
    "op3_chat_format": chat_format.SQL,
}
