"""The driver queries of this subpackage and their SQL, by name."""

from __future__ import annotations

from . import anisotropic, chat, covertree, hilbert, licenses, mixing, quality, simhash, tokencount, wordbpe

QUERIES = {
    "op1_mix_sources": mixing.op1,
    "op2_embedding_near_dedup": covertree.op2,
    "op3_license_scan": licenses.op3,
    "op4_quality_classifier": quality.op4,
    "op5_token_counts": tokencount.op5,
    "op6_simhash_near_dedup": simhash.op6,
    "op7_bpe": wordbpe.op7,
    "op8_hilbert_shards": hilbert.op8,
    "op9_chat_format": chat.op9,
    "op10_nearest_neighbours": anisotropic.op10,
}

#: Operators that SQL expresses; tests/llm compares the others with brute force.
ORACLES = {
    "op1_mix_sources": mixing.ORACLE_SQL,
    "op2_embedding_near_dedup": covertree.ORACLE_SQL,
    "op3_license_scan": licenses.ORACLE_SQL,
    "op9_chat_format": chat.ORACLE_SQL,
}
