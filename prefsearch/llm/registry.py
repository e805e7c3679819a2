"""Queries and oracle SQL of the training-data operators."""

from __future__ import annotations

import corpus_pipeline
from prefsearch.llm import chat, fingerprint, langid, neardup, packing, pieces, pii, quality, topk, warc

QUERIES = {
    "op1_warc_revisits": warc.op1_warc_revisits,
    "op2_sentencepiece": pieces.op2_sentencepiece,
    "op3_minhash_neardup": neardup.op3_minhash_neardup,
    "op4_packing": packing.op4_packing,
    "op5_quality": quality.op5_quality,
    "op6_pii": pii.op6_pii,
    "op7_chat_formatting": chat.op7_chat_formatting,
    "op8_fingerprint": fingerprint.op8_fingerprint,
    "op9_language_id": langid.op9_language_id,
    "op10_topk": topk.op10_topk,
    "pipeline": corpus_pipeline.run,
}
ORACLES: dict[str, str] = {"op1_warc_revisits": warc.OP1_SQL}


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(ORACLES)
