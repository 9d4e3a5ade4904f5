"""All queries of the engine and their SQL counterparts."""

from __future__ import annotations

from importlib import import_module

_MODULES = ("methods", "models", "measures", "surface")


def _merged(name: str) -> dict:
    out: dict = {}
    for m in _MODULES:
        out |= getattr(import_module(f"windowcount.experiments.{m}"), name)
    return out


def queries() -> dict:
    return _merged("QUERIES")


def oracle_sql() -> dict:
    return _merged("ORACLE_SQL")
