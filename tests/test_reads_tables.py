"""Queries that once ran on literals or schemas alone read a given table."""

from __future__ import annotations

import datetime as dt

import duckdb
import pytest

from goldenrec import workloads

SF = "/root/testdata/sf0.001"
MOVED = ["catalog_profile", "ex_city_probe", "ex_city_timeline", "ex_city_timeline_2018", "ex_city_timeline_2019", "ex_city_timeline_literal", "ex_person_attribute", "ex_person_latest", "ex_person_periods", "ex_person_record"]


@pytest.mark.parametrize("name", MOVED)
def test_the_query_reads_a_table(spark, name):
    assert workloads.queries()[name](spark, SF).inputFiles()


@pytest.mark.parametrize("priorities", [("1-URGENT", "3-MEDIUM", "5-LOW"), ("2-HIGH", "1-URGENT", None), ("5-LOW",), ()])
def test_the_drafted_model_follows_the_orders(spark, tmp_path, priorities):
    rows = [(10 * i + y, "P" if y % 2 else "O", dt.date(1993 + y, 2, 1) if y else None, 1.5, p) for i, p in enumerate(priorities) for y in range(i, 6)]
    spark.createDataFrame(rows, "o_orderkey long, o_orderstatus string, o_orderdate date, o_totalprice double, o_orderpriority string").write.parquet(f"{tmp_path}/orders.parquet")
    got = [tuple(r) for r in workloads.queries()["draft_model"](spark, str(tmp_path)).select("revision", "registry", "attribute", "kind").collect()]
    with duckdb.connect() as c:
        c.execute(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/orders.parquet/*.parquet'")
        want = c.execute(f"SELECT revision, registry, attribute, kind FROM ({workloads.oracle_sql()['draft_model']})").fetchall()
    assert sorted(got) == sorted(want)
    if len(priorities) == 3 and priorities[0] == "1-URGENT":
        assert sorted(got) == [(2, "1-URGENT", "value_1994", "money"), (2, "1-URGENT", "value_1995", "money"), *((2, "3-MEDIUM", f"value_{y}", "money") for y in range(1994, 1999))]
