"""All queries of the engine itself, by name."""

from __future__ import annotations

from importlib import import_module

MODULES = ("series", "masks", "measures", "networks", "models", "experiments", "streams")


def _modules():
    from viewgap.operators import catalogue

    return [import_module(f"viewgap.plans.{m}") for m in MODULES] + [catalogue]


def queries() -> dict:
    out: dict = {}
    for module in _modules():
        out |= module.QUERIES
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for module in _modules():
        out |= module.ORACLE_SQL
    return out
