"""Queries over the given tables, one for each method; filled from the modules that hold the methods."""

from __future__ import annotations

from .queries import bounds, comparisons, errors, relational, samples, studies

_MODULES = (relational, samples, errors, bounds, comparisons, studies)


def queries() -> dict:
    return {k: f for m in _MODULES for k, f in m.QUERIES.items()}


def oracle_sql() -> dict:
    return {k: q for m in _MODULES for k, q in m.ORACLE.items()}
