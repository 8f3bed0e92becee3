"""Every query of this package, and the SQL for those that SQL can express."""

from __future__ import annotations

from importlib import import_module

MODULES = ("suffix_dedup", "pii", "quality", "packing", "decontamination", "ngram_join", "toxicity", "chat", "ppm", "ann")


def _gathered(what: str) -> dict:
    return {k: v for m in MODULES for k, v in getattr(import_module(f"bandspark.llm.{m}"), what).items()}


def queries() -> dict:
    return _gathered("QUERIES")


def oracle_sql() -> dict:
    return _gathered("ORACLE")
