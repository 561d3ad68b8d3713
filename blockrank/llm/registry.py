"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from importlib import import_module

MODULES = ["lm_score", "language_id", "ngram_join", "decontaminate", "mixing", "token_store", "token_count", "pii", "quality", "line_dedup"]


def _merged(attribute: str) -> dict:
    found: dict = {}
    for name in MODULES:
        found |= getattr(import_module(f"{__package__}.{name}"), attribute, {})
    return found


def queries() -> dict:
    import corpus_pipeline

    return _merged("QUERIES") | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict:
    return _merged("ORACLES")
