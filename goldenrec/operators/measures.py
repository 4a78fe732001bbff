"""Business and quality measures: savings, prices, cycle times, coverage, segments, and what a run reads and shuffles."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def with_item_minimum(offers: DataFrame, item: str = "item_id", price: str = "unit_c") -> DataFrame:
    """Offers with the smallest price of their item; the minimum is aggregated before it is joined, so hot items don't gather."""
    least = offers.groupBy(F.col(item).alias("of_")).agg(F.min(price).alias("min_c"))
    return offers.join(least, F.col(item) == F.col("of_")).drop("of_")


def total_savings(offers: DataFrame, item: str = "item_id", price: str = "unit_c", quantity: str = "quantity") -> DataFrame:
    """Paid minus the smallest offered price of the same item, times quantity: per item, and in total where the item is null."""
    sums = offers.groupBy(item).agg(F.sum(F.col(price) * F.col(quantity)).alias("paid"), F.sum(quantity).alias("q"), F.min(price).alias("m"))
    saved = (F.col("paid") - F.col("m") * F.col("q")).cast("long")
    return sums.withColumn("s", saved).rollup(item).agg(F.sum("s").alias("savings_c"))


def price_spread(offers: DataFrame, item: str = "item_id", price: str = "unit_c") -> DataFrame:
    """Items that are offered at different prices."""
    return offers.groupBy(item).agg(F.min(price).alias("min_c"), F.max(price).alias("max_c")).where("min_c <> max_c").withColumn("spread_c", F.col("max_c") - F.col("min_c"))


def best_offer(offers: DataFrame, item: str = "item_id", price: str = "unit_c", supplier: str = "supplier_id") -> DataFrame:
    """The cheapest offer of each item, of equal ones the smaller supplier's: one aggregation."""
    best = offers.groupBy(item).agg(F.min(F.struct(F.col(price).alias("unit_c"), F.col(supplier).alias("supplier_id"))).alias("b"))
    return best.select(item, "b.supplier_id", "b.unit_c")


def cycle_time(log: DataFrame, case: str, at: str, order: str, kind: str, begin: str, end: str, cohort: Column) -> DataFrame:
    """(cohort, n, avg_us): events of kind ``begin`` that an ``end`` of the same case follows, and the mean time to it in whole microseconds."""
    rows = log.where(F.col(kind).isin(begin, end))
    ahead = Window.partitionBy(case).orderBy(at, order).rowsBetween(1, Window.unboundedFollowing)
    done = rows.withColumn("done_", F.min(F.when(F.col(kind) == end, F.col(at))).over(ahead)).where((F.col(kind) == begin) & F.col("done_").isNotNull())
    mean = F.floor(F.sum(F.timestamp_diff("MICROSECOND", F.col(at), F.col("done_"))) / F.count(F.lit(1))).cast("long")
    return done.groupBy(cohort.alias("cohort")).agg(F.count(F.lit(1)).alias("n"), mean.alias("avg_us"))


def coverage(v: DataFrame) -> DataFrame:
    """One row: golden records, source systems, links and versions covered."""
    return v.agg(F.count_distinct("golden_id").alias("golden_records"), F.count_distinct("source_system").alias("systems"), F.count_distinct("source_record_id").alias("links"), F.count(F.lit(1)).alias("versions"))


def segment_by_reach(df: DataFrame, within: str, reach: str, key: str, n: int = 4) -> DataFrame:
    return df.withColumn("quartile", F.ntile(n).over(Window.partitionBy(within).orderBy(F.desc(reach), key)))


def measured(df: DataFrame, name: str = "rows") -> dict[str, float]:
    """Run a frame into nothing and tell its rows and seconds, counted on the way by an observation."""
    from pyspark.sql import Observation

    seen = Observation(name)
    began = time.perf_counter()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    return {"rows": seen.get["rows"], "seconds": time.perf_counter() - began}
