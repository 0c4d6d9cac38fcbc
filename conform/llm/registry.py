"""Queries of this folder and the SQL of those that SQL can express."""

from importlib import import_module

MODULES = ("near_dedup", "pieces", "substring_dedup", "lm", "packing", "line_dedup", "quality", "html_text", "media", "fingerprint")


def _merged(what: str) -> dict:
    out: dict = {}
    for name in MODULES:
        out |= getattr(import_module(f"{__package__}.{name}"), what, {})
    return out


def queries() -> dict:
    return _merged("QUERIES")


def oracle_sql() -> dict:
    return _merged("ORACLE")
