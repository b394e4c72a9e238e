"""Named queries over the given tables, each with DuckDB SQL for the same rows where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from importlib import import_module

#: Modules that define QUERIES (name -> callable) and ORACLES (name -> SQL).
MODULES: tuple[str, ...] = ("capture_store", "analysis", "sets", "prefixes", "comparisons", "wide")


def _gather(attribute: str) -> dict:
    out: dict = {}
    for name in MODULES:
        out |= getattr(import_module(f"{__name__}.{name}"), attribute)
    return out


def queries() -> dict[str, Callable]:
    return _gather("QUERIES")


def oracle_sql() -> dict[str, str]:
    return _gather("ORACLES")
