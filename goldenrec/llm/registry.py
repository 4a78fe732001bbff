"""The operators' queries and SQL, gathered for the entry module."""

from __future__ import annotations

from importlib import import_module

from goldenrec.llm.common import shipped

MODULES = ("quality", "fingerprints", "sentencepiece_fst", "toxicity", "warc", "chat", "ann", "simhash", "mixing", "url_filters")


def queries() -> dict:
    return {name: shipped(f) for m in MODULES for name, f in import_module(f"goldenrec.llm.{m}").QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for m in MODULES for name, sql in import_module(f"goldenrec.llm.{m}").ORACLES.items()}
