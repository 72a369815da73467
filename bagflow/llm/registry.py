"""The queries of this subpackage, and their SQL where SQL can state the answer over whole tables."""

from __future__ import annotations

from . import byte_bpe, chat_format, embedding_dedup, language_id, lm_scoring, pii_surrogates, simhash_dedup, source_mixing, topk_search, url_rules


def queries() -> dict:
    return {
        "op1_pii_surrogates": pii_surrogates.op1_pii_surrogates,
        "op2_language_id": language_id.op2_language_id,
        "op3_url_rules": url_rules.op3_url_rules,
        "op4_chat_format": chat_format.op4_chat_format,
        "op5_embedding_dedup": embedding_dedup.op5_embedding_dedup,
        "op6_source_mixing": source_mixing.several_epochs,
        "op7_topk_search": topk_search.op7_topk_search,
        "op8_lm_scoring": lm_scoring.op8_lm_scoring,
        "op9_byte_bpe": byte_bpe.op9_byte_bpe,
        "op10_simhash_dedup": simhash_dedup.op10_simhash_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_url_rules": url_rules.OP3_SQL, "op4_chat_format": chat_format.OP4_SQL, "op7_topk_search": topk_search.OP7_SQL}
