"""Training-data operators.  Nothing outside this subpackage imports it."""

from __future__ import annotations

from importlib import import_module

_MODULES = ("sentencepiece_codec", "line_dedup", "media_jpeg", "quality_rules", "language_id", "simhash_dedup", "best_fit_packing", "license_scan", "sharding", "secret_scan")


def queries() -> dict:
    """Every query of the ten operators."""
    out: dict = {}
    for name in _MODULES:
        out |= import_module(f"{__name__}.{name}").QUERIES
    return out


def oracle_sql() -> dict:
    out: dict = {}
    for name in _MODULES:
        out |= getattr(import_module(f"{__name__}.{name}"), "ORACLE_SQL", {})
    return out
