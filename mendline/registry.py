"""All queries of the repair engine and their oracle SQL."""

from __future__ import annotations


def queries() -> dict:
    from mendline.plans import catalog, workloads

    return catalog.QUERIES | workloads.QUERIES


def oracle_sql() -> dict[str, str]:
    from mendline.plans import catalog, workloads

    return catalog.ORACLES | workloads.ORACLES
