"""Training-data operators. Nothing outside this package imports it; each module lists its queries and oracle SQL."""

from __future__ import annotations

from importlib import import_module

#: In operator order.
MODULES = ("hmm", "quality", "jaccard_join", "bpe", "decontaminate", "sharding", "suffix_dedup", "licenses", "pii", "html_layout")


def queries() -> dict:
    return {k: v for m in MODULES for k, v in import_module(f"{__name__}.{m}").QUERIES.items()}


def oracle_sql() -> dict:
    return {k: v for m in MODULES for k, v in import_module(f"{__name__}.{m}").ORACLE_SQL.items()}
