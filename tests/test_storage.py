"""Staging leaves nothing behind but its own files."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from goldenrec.plans import storage


def shuffle_files(spark) -> set[str]:
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return {name for i in range(files.size()) if (name := files.apply(i).getName()).startswith("shuffle_")}


def test_a_staged_result_keeps_no_shuffle_files(spark):
    before = shuffle_files(spark)
    counts = spark.range(50_000).groupBy((F.col("id") % 1000).alias("k")).agg(F.collect_list("id").alias("ids"))
    staged = storage.materialise(counts, "tidy")
    until = time.time() + 10  # Spark deletes them in the background
    while (left := shuffle_files(spark) - before) and time.time() < until:
        time.sleep(0.2)
    assert not left and staged.count() == 1000
    assert spark.conf.get(storage.TIDY) == "false"
