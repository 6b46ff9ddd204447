"""Queries over the given tables, one module for each group, with the SQL that gives the same rows."""

from __future__ import annotations

from .common import ORACLES, QUERIES


def all_queries() -> dict:
    from . import methods, primitives, relational, streams  # noqa: F401

    return QUERIES


def all_oracles() -> dict:
    all_queries()
    return ORACLES
