"""The training-data queries and their DuckDB statements."""

from __future__ import annotations

import corpus_pipeline
from twigstat.llm import chat, decontamination, language, near_duplicates, page_text, quality, secrets, sharding, tokens, urls

_MODULES = {
    "op1_hyperdimensional_language": language,
    "op2_table_sharding": sharding,
    "op3_spaced_seed_decontamination": decontamination,
    "op4_minhash_near_dedup": near_duplicates,
    "op5_divergence_quality": quality,
    "op6_dom_main_text": page_text,
    "op7_chat_format": chat,
    "op8_bpe_round_trip": tokens,
    "op9_url_filter": urls,
    "op10_secret_scan": secrets,
}


def queries() -> dict:
    found = {name: module.query for name, module in _MODULES.items()}
    return found | {"pipeline": corpus_pipeline.run}


def oracles() -> dict[str, str]:
    found = {name: module.ORACLE for name, module in _MODULES.items() if getattr(module, "ORACLE", None)}
    return found | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
