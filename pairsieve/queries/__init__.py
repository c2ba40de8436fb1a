"""Every method, operator and workload as a query over a folder of tables."""

from __future__ import annotations


def load_all() -> tuple[dict, dict[str, str]]:
    from . import core, surface  # noqa: F401
    from .registry import QUERIES, SQL

    return QUERIES, SQL
