"""Plan builders for what the optimizer cannot see: point queries, predicates on golden values, and hot records.

* A predicate on a golden attribute can only hold for records that have a version with such a value: those ids are found
  first. Not for predicates that null or other values can meet.
* A golden record with very many versions makes quadratically many slices: its time axis is cut into buckets, each resolved
  by itself, and only the artificial cuts are stitched again. Exact, as resolution looks at one instant at a time.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from goldenrec.operators import timeline as tl


def golden_where(v: DataFrame, selects: Column, resolve: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """R2: golden periods that meet a predicate on attributes; only records with a version that meets it are resolved.

    Sound since resolution selects values and never makes them; by attribute, for predicates on one attribute.
    """
    ids = v.where(F.coalesce(selects, F.lit(False))).select("golden_id").distinct()
    return resolve(v.join(ids, "golden_id", "left_semi")).where(selects)


def in_time_buckets(v: DataFrame, resolve: Callable[[DataFrame], DataFrame], years: int = 1, threshold: int = 10_000, first: str = "1900-01-01", last: str = "2100-01-01") -> DataFrame:
    """R3: resolve records of more than ``threshold`` versions per time bucket; others go the ordinary way.

    Versions are clipped to the buckets they meet, each (record, bucket) is a record of its own for the resolver, and equal
    neighbours are joined only at bucket bounds that are no version's end.
    """
    hot = v.groupBy("golden_id").agg(F.count(F.lit(1)).alias("n_")).where(F.col("n_") > threshold).select("golden_id")
    heavy, light = v.join(hot, "golden_id", "left_semi"), v.join(hot, "golden_id", "left_anti")
    step = F.expr(f"interval {years} year")
    low, high = F.lit(first).cast("date"), F.lit(last).cast("date")
    inner = F.sequence(low, high, step)
    begin = F.filter(F.concat(F.array(F.lit("0001-01-01").cast("date")), inner), lambda b: b < F.col("valid_to"))
    own = F.filter(begin, lambda b: F.coalesce(F.get(F.filter(inner, lambda c: c > b), F.lit(0)), F.lit("9999-12-31").cast("date")) > F.col("valid_from"))
    cut = heavy.withColumn("bucket_", F.explode(own))
    stop = F.coalesce(F.get(F.filter(inner, lambda c: c > F.col("bucket_")), F.lit(0)), F.lit("9999-12-31").cast("date"))
    clipped = cut.withColumns({"valid_from": F.greatest("valid_from", "bucket_"), "valid_to": F.least("valid_to", stop), "golden_id": F.struct("golden_id", "bucket_")}).drop("bucket_")
    solved = resolve(clipped).withColumn("golden_id", F.col("golden_id.golden_id"))
    ends = heavy.where("status <> 'MERGED'").select("golden_id", F.explode(F.array("valid_from", "valid_to")).alias("valid_from")).distinct().withColumn("real_", F.lit(True))
    marked = solved.join(ends, ["golden_id", "valid_from"], "left")
    w = Window.partitionBy("golden_id").orderBy("valid_from")
    values = [c for c in solved.columns if c not in ("golden_id", "valid_from", "valid_to")]
    goes_on = F.col("real_").isNull() & F.lag("valid_to").over(w).eqNullSafe(F.col("valid_from"))
    runs = marked.withColumn("run_", F.sum(F.when(goes_on, 0).otherwise(1)).over(w))
    stitched = runs.groupBy("golden_id", "run_").agg(F.min("valid_from").alias("valid_from"), F.max("valid_to").alias("valid_to"), *[F.first(c).alias(c) for c in values])
    return resolve(light).unionByName(stitched.select(*solved.columns))


def checked_broadcast(df: DataFrame, most: int = 200_000) -> DataFrame:
    """The frame with a broadcast hint if it has at most ``most`` rows, counted; else as it is."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan, before adaptive changes."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")
