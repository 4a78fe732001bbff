"""All queries of the engine's own methods and their DuckDB twins."""

from __future__ import annotations

from importlib import import_module

MODULES: tuple[str, ...] = ("workload.golden", "workload.cases", "workload.records", "workload.engine")


def queries() -> dict:
    return {name: f for m in MODULES for name, f in import_module(f"goldenrec.{m}").QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for m in MODULES for name, sql in import_module(f"goldenrec.{m}").ORACLES.items()}
