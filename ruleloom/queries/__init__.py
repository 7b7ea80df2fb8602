"""Queries of the rule engine and its analyses as the driver runs them, with their SQL."""

from __future__ import annotations

from importlib import import_module

MODULES = ("facts", "pointers", "clients", "diagrams", "patterns", "measures", "streams", "extras")


def _all(attribute: str) -> dict:
    out: dict = {}
    for name in MODULES:
        out |= getattr(import_module(f"{__name__}.{name}"), attribute)
    return out


def queries() -> dict:
    return _all("QUERIES")


def oracle_sql() -> dict[str, str]:
    return _all("SQL")
