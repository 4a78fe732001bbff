from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from goldenrec.operators import measures as ms
from goldenrec.plans import rewrites as rw
from goldenrec.sources import adapters as ad


@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv", "xml"])
def test_files_round_trip(spark, tmp_path, kind):
    df = spark.createDataFrame([(1, "a", 2.5), (2, None, -1.0), (3, "ü b", 0.0)], "id long, name string, x double")
    store = ad.FileAdapter(str(tmp_path), kind)
    ad.deliver(df.withColumn("own", F.lit(1)), store, "rows", ["id", "name", "x"])
    assert sorted(map(tuple, store.read(spark, "rows", df.schema).collect()), key=str) == sorted(map(tuple, df.collect()), key=str)
    other = ad.FileAdapter(str(tmp_path / "copy"), "parquet", partition_by=("id",))
    ad.move(spark, store, other, ["rows"], {"rows": df.schema})
    assert other.read(spark, "rows").where("id = 3").first()["name"] == "ü b"


def test_small_frames_are_broadcast_and_large_ones_not(spark):
    small, large = spark.range(10), spark.range(100)
    hinted = lambda df: "hint" in df._jdf.queryExecution().logical().toString().lower()
    assert hinted(rw.checked_broadcast(small, 50)) and not hinted(rw.checked_broadcast(large, 50))
    assert ms.measured(large)["rows"] == 100
