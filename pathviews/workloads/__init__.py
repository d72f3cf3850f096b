"""Registered queries of the path-query engine and their SQL."""

from __future__ import annotations

from importlib import import_module

PARTS = ("paths", "words", "relational", "streams")


def queries() -> dict:
    return {k: f for part in PARTS for k, f in import_module(f"{__name__}.{part}").QUERIES.items()}


def oracles() -> dict[str, str]:
    return {k: q for part in PARTS for k, q in import_module(f"{__name__}.{part}").ORACLES.items()}
