"""Every query with a DuckDB twin gives the twin's rows on the smallest tables."""

from __future__ import annotations

import datetime as dt
import subprocess
import sys
from collections import Counter
from decimal import Decimal
from pathlib import Path

import duckdb
import pytest

from goldenrec import workloads

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(x):
    if isinstance(x, float | Decimal):
        return f"{float(x):.6f}"
    return x.isoformat() if isinstance(x, dt.date | dt.datetime) else str(x)


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(n for n in workloads.oracle_sql() if n not in ("offer_in_python", "match_learned")))
def test_query_equals_its_twin(spark, duck, name):
    df = workloads.queries()[name](spark, SF)
    columns = sorted(df.columns)
    got = Counter(tuple(plain(r[c]) for c in columns) for r in df.collect())
    cursor = duck.execute(workloads.oracle_sql()[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == columns
    want = Counter(tuple(plain(row[names.index(c)]) for c in columns) for row in cursor.fetchall())
    assert got == want


def test_the_rest_works_without_the_training_data_operators(tmp_path):
    repo = Path(__file__).resolve().parent.parent
    (tmp_path / "goldenrec").mkdir()
    for p in (repo / "goldenrec").iterdir():
        if p.name != "llm":
            (tmp_path / "goldenrec" / p.name).symlink_to(p)
    (tmp_path / "__spark_entry__.py").symlink_to(repo / "__spark_entry__.py")
    said = subprocess.run([sys.executable, "-c", "import sys; sys.path.insert(0, '.'); import __spark_entry__ as e; print(len(e.queries()), any(n.startswith('op') and n[2].isdigit() for n in e.queries()))"], cwd=tmp_path, capture_output=True, text=True, check=True)
    n, has = said.stdout.split()
    assert int(n) == len(workloads.queries()) and has == "False"
