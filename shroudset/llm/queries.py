"""Registered queries of this subpackage and their SQL."""

from __future__ import annotations

from shroudset.llm.bpe import op4_bpe
from shroudset.llm.chat import OP3_SQL, op3_chat
from shroudset.llm.fingerprint import op2_fingerprints
from shroudset.llm.langid import op8_langid
from shroudset.llm.lm_scoring import op1_lm
from shroudset.llm.minhash import op9_minhash
from shroudset.llm.packing import op6_packing
from shroudset.llm.quality import op7_quality
from shroudset.llm.suffix_dedup import op10_suffix
from shroudset.llm.token_counts import op5_token_counts

QUERIES = {
    "op1_lm_scoring": op1_lm,
    "op2_document_fingerprints": op2_fingerprints,
    "op3_chat_formatting": op3_chat,
    "op4_bpe_round_trip": op4_bpe,
    "op5_token_counts": op5_token_counts,
    "op6_packing": op6_packing,
    "op7_quality_rules": op7_quality,
    "op8_language_id": op8_langid,
    "op9_minhash_near_duplicates": op9_minhash,
    "op10_suffix_dedup": op10_suffix,
}

ORACLE_SQL = {"op3_chat_formatting": OP3_SQL}
