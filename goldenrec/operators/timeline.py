"""The bitemporal timeline: what held when, as known at a date.

Versions are rows with a half-open validity [valid_from, valid_to) and a create_date. All steps cluster on golden_id, so a
chain of them shuffles the versions once: :func:`timeline` deals them by that key first and every later window, distinct
and join finds them in place.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from goldenrec.model import ACTIVE, INACTIVE, MERGED, attributes_of

PER_PERIOD, PER_RECORD = "per_period", "per_source_record"


def joined_versions(golden: DataFrame, source_record: DataFrame, version: DataFrame, include_inactive: bool = False) -> DataFrame:
    """Versions of live headers and links, with the link's golden_id and system; merged versions are out, tombstones stay.

    Status filters sit below the joins, headers first, so that scans and runtime filters prune what hidden records hold.
    """
    live = (MERGED,) if include_inactive else (MERGED, INACTIVE)
    headers = golden.where(~F.col("status").isin(*live)).select("golden_id")
    links = source_record.where(~F.col("status").isin(*live)).drop("status", "create_date", "shard")
    rows = version.where(F.col("status") != MERGED).drop("golden_id", "source_system", "shard")
    return rows.join(links.join(headers, "golden_id", "left_semi"), "source_record_id").select("golden_id", "source_record_id", "source_system", *[c for c in rows.columns if c != "source_record_id"])


def live(v: DataFrame) -> DataFrame:
    """Without merged versions; tombstones take part in every ranking."""
    return v.where(F.col("status") != MERGED)


def known_at(v: DataFrame, kappa: str | None = None) -> DataFrame:
    """Versions created up to ``kappa``, a day or an instant; it stands first in every chain, so that it reaches the scan.

    A day counts to its end. Where creation is kept by day, an instant counts as its day.
    """
    if kappa is None:
        return v
    kind = v.schema["create_date"].dataType
    if isinstance(kind, T.DateType):
        return v.where(F.col("create_date") <= F.lit(kappa).cast("date"))
    if len(str(kappa)) <= len("9999-12-31"):
        return v.where(F.col("create_date") < F.date_add(F.lit(kappa).cast("date"), 1).cast(kind))
    return v.where(F.col("create_date") <= F.lit(kappa).cast(kind))


def latest_versions(v: DataFrame, latest: str = PER_PERIOD) -> DataFrame:
    """The newest revision of each link, or (lossless for timelines) of each link and equal validity pair."""
    keys = ["golden_id", "source_record_id"] + (["valid_from", "valid_to"] if latest == PER_PERIOD else [])
    if latest not in (PER_PERIOD, PER_RECORD):
        raise ValueError(f"latest is {PER_PERIOD} or {PER_RECORD}, not {latest}")
    newest = Window.partitionBy(*keys).orderBy(F.desc("revision"), F.desc("create_date"))
    return v.withColumn("rank_", F.row_number().over(newest)).where("rank_ = 1").drop("rank_")


def well_formed(v: DataFrame) -> DataFrame:
    return v.where(F.col("valid_from").isNotNull() & F.col("valid_to").isNotNull() & (F.col("valid_from") < F.col("valid_to")))


def elementary_periods(v: DataFrame) -> DataFrame:
    """(golden_id, period_from, period_to) between neighbouring ends of any surviving version of a golden record."""
    ends = well_formed(v).select("golden_id", F.explode(F.array("valid_from", "valid_to")).alias("period_from")).distinct()
    following = F.lead("period_from").over(Window.partitionBy("golden_id").orderBy("period_from"))
    return ends.withColumn("period_to", following).where(F.col("period_to").isNotNull())


def slice_versions(v: DataFrame, periods: DataFrame) -> DataFrame:
    """Every version once for each elementary period that it covers."""
    p = periods.withColumnRenamed("golden_id", "of_golden")
    return v.join(p, (F.col("golden_id") == F.col("of_golden")) & (F.col("valid_from") <= F.col("period_from")) & (F.col("valid_to") >= F.col("period_to"))).drop("of_golden")


def overlay(sliced: DataFrame, drop_tombstones: bool = True) -> DataFrame:
    """In each period the newest covering revision of each link; tombstones go only after they have hidden older revisions."""
    newest = Window.partitionBy("golden_id", "source_record_id", "period_from").orderBy(F.desc("revision"), F.desc("create_date"))
    top = sliced.withColumn("rank_", F.row_number().over(newest)).where("rank_ = 1").drop("rank_")
    return top.where(F.col("status") != INACTIVE) if drop_tombstones else top


def sliced(v: DataFrame, kappa: str | None = None, latest: str = PER_PERIOD) -> DataFrame:
    """Known, live, pre-reduced versions over their elementary periods, one shuffle by golden_id."""
    rows = latest_versions(well_formed(live(known_at(v, kappa))).repartition("golden_id"), latest)
    return slice_versions(rows, elementary_periods(rows))


def overlaid(v: DataFrame, kappa: str | None = None, latest: str = PER_PERIOD) -> DataFrame:
    return overlay(sliced(v, kappa, latest))


def timeline(v: DataFrame, kappa: str | None = None, latest: str = PER_PERIOD, coalesce: bool = False) -> DataFrame:
    """What each link says in each period: golden_id, source_record_id, period_from, period_to, revision, create_date, attributes."""
    attrs = attributes_of(v)
    out = overlaid(v, kappa, latest).select("golden_id", "source_record_id", "period_from", "period_to", "revision", "create_date", *attrs)
    return coalesce_periods(out, ["golden_id", "source_record_id"], [*attrs, "revision", "create_date"]) if coalesce else out


def coalesce_periods(t: DataFrame, keys: list[str], values: list[str], start: str = "period_from", stop: str = "period_to") -> DataFrame:
    """Join neighbouring periods with equal values (nulls are equal) into one."""
    order = Window.partitionBy(*keys).orderBy(start)
    same = F.lag(stop).over(order).eqNullSafe(F.col(start))
    for c in values:
        same = same & F.lag(c).over(order).eqNullSafe(F.col(c))
    island = F.sum(F.when(same, 0).otherwise(1)).over(order)
    merged = t.withColumn("island_", island).groupBy(*keys, "island_").agg(F.min(start).alias(start), F.max(stop).alias(stop), *[F.first(c).alias(c) for c in values])
    return merged.select(*t.columns)


def as_of(v: DataFrame, tau: str, kappa: str | None = None) -> DataFrame:
    """One row a link: what held at ``tau`` as known at ``kappa``. No periods are built; both cuts reach the scan."""
    at = F.lit(tau).cast("date")
    covering = live(known_at(v, kappa)).where((F.col("valid_from") <= at) & (F.col("valid_to") > at))
    return latest_versions(covering, PER_RECORD).where(F.col("status") != INACTIVE)


def as_of_many(v: DataFrame, probes: DataFrame) -> DataFrame:
    """:func:`as_of` for a table of probes (golden_id, tau, kappa): one row a probe and link. A kappa that is a day counts to its end."""
    p = probes.withColumnRenamed("golden_id", "of_golden")
    by_day = isinstance(v.schema["create_date"].dataType, T.DateType)
    known = F.col("create_date") < F.date_add("kappa", 1) if isinstance(probes.schema["kappa"].dataType, T.DateType) and not by_day else F.col("create_date") <= (F.col("kappa").cast("date") if by_day else F.col("kappa"))
    hit = live(v).join(p, (F.col("golden_id") == F.col("of_golden")) & (F.col("valid_from") <= F.col("tau")) & (F.col("valid_to") > F.col("tau")) & known).drop("of_golden")
    newest = Window.partitionBy("golden_id", "source_record_id", "tau", "kappa").orderBy(F.desc("revision"), F.desc("create_date"))
    return hit.withColumn("rank_", F.row_number().over(newest)).where("rank_ = 1").drop("rank_").where(F.col("status") != INACTIVE)


def version_at(v: DataFrame, revision: int | None = None, kappa: str | None = None) -> DataFrame:
    """Each link's row of a revision, or its newest row known at a date."""
    if revision is not None:
        return v.where(F.col("revision") == revision)
    return latest_versions(known_at(v, kappa), PER_RECORD)


def timeline_diff(before: DataFrame, after: DataFrame, keys: list[str], start: str = "valid_from", stop: str = "valid_to") -> DataFrame:
    """Periods that two states of a timeline don't share: added, removed, or changed (same period, other values)."""
    values = [c for c in before.columns if c not in (*keys, start, stop)]
    on = [*keys, start, stop]
    both = before.select(*on, F.struct(*values).alias("old")).join(after.select(*on, F.struct(*values).alias("new")), on, "full_outer")
    change = F.when(F.col("old").isNull(), "added").when(F.col("new").isNull(), "removed").when(~F.col("old").eqNullSafe(F.col("new")), "changed")
    return both.withColumn("change", change).where(F.col("change").isNotNull()).select(*on, "change")


def check_timeline(v: DataFrame) -> DataFrame:
    """(golden_id, source_record_id, revision, violation): empty or null periods, revisions repeated or older by date than one before."""
    order = Window.partitionBy("golden_id", "source_record_id").orderBy("revision")
    found = F.array_compact(
        F.array(
            F.when(F.col("valid_from").isNull() | F.col("valid_to").isNull(), F.lit("null end")),
            F.when(F.col("valid_from") >= F.col("valid_to"), F.lit("empty period")),
            F.when(F.lag("revision").over(order) == F.col("revision"), F.lit("repeated revision")),
            F.when(F.lag("create_date").over(order) > F.col("create_date"), F.lit("create date falls")),
            F.when(~F.col("status").isin(ACTIVE, INACTIVE, MERGED), F.lit("unknown status")),
        )
    )
    return v.withColumn("violation", found).select("golden_id", "source_record_id", "revision", F.explode("violation").alias("violation"))


def timeline_bruteforce(v: DataFrame, kappa: str | None = None) -> DataFrame:
    """The timeline's rows at every boundary date, by a point query a date: the check of the fast path, for small inputs."""
    rows = well_formed(live(known_at(v, kappa)))
    dates = rows.select("golden_id", F.explode(F.array("valid_from", F.date_sub("valid_from", 1), "valid_to", F.date_sub("valid_to", 1))).alias("tau")).distinct()
    return as_of_many(rows, dates.withColumn("kappa", F.lit("9999-12-31").cast("date")))


def shard(golden_id: Column, shards: int = 64) -> Column:
    """The horizontal partition of a golden record: all three tables shard alike, so their joins are co-located."""
    return F.pmod(F.xxhash64(golden_id), F.lit(shards)).cast("int")
