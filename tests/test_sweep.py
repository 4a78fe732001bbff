"""Golden records with very many overlapping versions are swept, not sliced."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from goldenrec import workloads
from goldenrec.operators import resolve as rs
from goldenrec.sources import registries as reg

SF = "/root/testdata/sf0.001"


def test_the_sweep_of_a_record_with_many_versions_is_not_quadratic(spark):
    n, day = 12_000, F.date_add(F.lit("1900-01-01").cast("date"), F.col("id").cast("int"))
    v = spark.range(n).select(F.lit(1).alias("golden_id"), F.col("id").cast("string").alias("source_record_id"), F.lit("S0").alias("source_system"), F.lit(1).alias("revision"), day.alias("valid_from"), F.lit("9999-12-31").cast("date").alias("valid_to"), day.alias("create_date"), F.lit("ACTIVE").alias("status"), F.when(F.col("id") % 3 != 0, F.col("id")).alias("x"))
    began = time.time()
    rows = rs.resolve_in_python(v, {}).orderBy("valid_from").collect()
    assert time.time() - began < 45
    assert [r["x"] for r in rows] == [i if i % 3 else None for i in range(n)] and str(rows[-1]["valid_to"]) == "9999-12-31"


def test_the_sweep_equals_record_mode_on_merged_and_dense_records(spark):
    for v in (reg.offers(spark, SF, dense=True), reg.offers(spark, SF).withColumn("golden_id", F.pmod("golden_id", F.lit(7))), reg.activity(reg.table(spark, SF, "events"))):
        swept, sliced = rs.resolve_in_python(v, reg.OFFER_WEIGHTS), rs.resolve_by_record(v, reg.OFFER_WEIGHTS)
        assert swept.count() == sliced.count() and swept.exceptAll(sliced).isEmpty()


def test_merged_records_are_resolved_without_a_row_for_each_version_and_period(spark):
    plan = workloads.queries()["lc_merge_golden"](spark, SF)._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "period_from" not in plan
