"""All queries by name with their DuckDB counterparts, one module a group."""

from __future__ import annotations

import importlib

GROUPS = ("fd", "dc", "dups", "terms", "blocks", "transforms", "unify", "calculus", "relational", "streams", "measures")


def _groups():
    return [importlib.import_module(f"{__name__}.{g}") for g in GROUPS]


def queries() -> dict:
    return {k: v for g in _groups() for k, v in g.QUERIES.items()}


def oracles() -> dict[str, str]:
    return {k: v for g in _groups() for k, v in g.ORACLES.items()}
