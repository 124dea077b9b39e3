"""Queries of this subpackage and their SQL."""

from __future__ import annotations

from importlib import import_module

QUERIES = {
    "op1_token_output": "tokens",
    "op2_decontaminate": "decontaminate",
    "op3_chat_format": "chat",
    "op4_line_dedup": "linededup",
    "op5_license_scan": "licences",
    "op6_mix_sources": "mixing",
    "op7_url_filter": "urls",
    "op8_quality": "quality",
    "op9_ngram_join": "ngramjoin",
    "op10_nearest": "ann",
}


def queries() -> dict:
    found = {name: getattr(import_module(f"semkeys.llm.{module}"), name) for name, module in QUERIES.items()}
    import corpus_pipeline

    return found | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    found = {name: import_module(f"semkeys.llm.{module}") for name, module in QUERIES.items()}
    return {name: module.ORACLE_SQL for name, module in found.items() if hasattr(module, "ORACLE_SQL")}
