"""The lifecycle of records: appended revisions, soft deletes, cancelled operations, status propagation and merges.

Nothing is updated in place. Every call takes and gives DataFrames of versions, links or headers; a store is the three of them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from goldenrec.model import ACTIVE, INACTIVE, MERGED
from goldenrec.operators import timeline as tl


@dataclass(frozen=True)
class Store:
    golden: DataFrame
    source_record: DataFrame
    version: DataFrame

    def joined(self) -> DataFrame:
        return tl.joined_versions(self.golden, self.source_record, self.version)


def upsert(version: DataFrame, rows: DataFrame, operation: str, create_date: str) -> DataFrame:
    """Append ``rows`` (versions without revision, create_date, operation_id) as the next revisions of their links, in order of valid_from."""
    top = version.groupBy("source_record_id").agg(F.max("revision").alias("top_"))
    order = Window.partitionBy("source_record_id").orderBy("valid_from", "valid_to")
    new = rows.join(top, "source_record_id", "left").withColumns({"revision": (F.coalesce("top_", F.lit(0)) + F.row_number().over(order)).cast(version.schema["revision"].dataType), "create_date": F.lit(create_date).cast("date"), "operation_id": F.lit(operation)})
    return version.unionByName(new.select(*version.columns))


def soft_delete(golden: DataFrame, ids: DataFrame) -> DataFrame:
    """Headers of ``ids`` (golden_id) become inactive and hide everything below; versions stay as they are."""
    return _set_status(golden, ids, "golden_id", INACTIVE)


def restore(golden: DataFrame, ids: DataFrame) -> DataFrame:
    return _set_status(golden, ids, "golden_id", ACTIVE)


def _set_status(rows: DataFrame, ids: DataFrame, key: str, status: str) -> DataFrame:
    marked = ids.select(F.col(key).alias("key_")).distinct().withColumn("hit_", F.lit(True))
    return rows.join(marked, F.col(key) == F.col("key_"), "left").withColumn("status", F.when(F.col("hit_"), status).otherwise(F.col("status"))).drop("key_", "hit_")


def soft_delete_period(version: DataFrame, periods: DataFrame, operation: str, create_date: str) -> DataFrame:
    """Append a tombstone for each (source_record_id, valid_from, valid_to): the period is deleted, older revisions in it stay hidden."""
    links = version.groupBy("source_record_id").agg(F.first("golden_id").alias("golden_id"), F.first("source_system").alias("source_system"))
    rows = periods.join(links, "source_record_id").withColumn("status", F.lit(INACTIVE))
    for c in version.columns:
        if c not in rows.columns and c not in ("revision", "create_date", "operation_id"):
            rows = rows.withColumn(c, F.lit(None).cast(version.schema[c].dataType))
    return upsert(version, rows, operation, create_date)


def enrich_links(store: Store, rows: DataFrame, operation: str, create_date: str, system: str = "enrichment") -> Store:
    """The store with what enrichment rules found, ``rows`` (golden_id, valid_from, valid_to, attributes): a link a record,
    flagged by is_enrichment, and a version a row. Links that sources sent have the flag false."""
    own = rows.withColumns({"source_record_id": F.concat(F.lit(f"{system}-"), F.col("golden_id").cast("string")), "source_system": F.lit(system)})
    flag = F.col("is_enrichment") if "is_enrichment" in store.source_record.columns else F.lit(False)
    links = store.source_record.withColumn("is_enrichment", flag)
    new = own.select("golden_id", "source_record_id", "source_system").distinct().withColumns({"status": F.lit(ACTIVE), "create_date": F.lit(create_date).cast("date"), "is_enrichment": F.lit(True)})
    for c in store.version.columns:
        if c not in own.columns and c not in ("revision", "create_date", "operation_id"):
            own = own.withColumn(c, F.lit(ACTIVE) if c == "status" else F.lit(None).cast(store.version.schema[c].dataType))
    return replace(store, source_record=links.unionByName(new, allowMissingColumns=True), version=upsert(store.version, own, operation, create_date))


def purge(store: Store, ids: DataFrame, role: str) -> Store:
    """Remove golden records for good; only administrators may."""
    if role != "administrator":
        raise PermissionError("only administrators purge records")
    links = store.source_record.join(ids, "golden_id", "left_semi").select("source_record_id")
    return Store(store.golden.join(ids, "golden_id", "left_anti"), store.source_record.join(ids, "golden_id", "left_anti"), store.version.join(links, "source_record_id", "left_anti"))


def propagate_status(golden: DataFrame, v: DataFrame) -> DataFrame:
    """Headers whose records have no live period left become inactive; never the other way down."""
    alive = tl.overlaid(v).select("golden_id").distinct().withColumn("alive_", F.lit(True))
    status = F.when(F.col("alive_").isNull() & (F.col("status") == ACTIVE), INACTIVE).otherwise(F.col("status"))
    return golden.join(alive, "golden_id", "left").withColumn("status", status).drop("alive_")


def touch_headers(golden: DataFrame, v: DataFrame) -> DataFrame:
    """``golden`` with update_date: the newest creation date among versions that show in the timeline."""
    seen = tl.overlaid(v).groupBy("golden_id").agg(F.max("create_date").alias("update_date"))
    return golden.drop("update_date").join(seen, "golden_id", "left")


def merge_golden(store: Store, clusters: DataFrame, operation: str) -> Store:
    """Merge (golden_id, survivor_id): losers become MERGED, their links are re-pointed; the operation can be read off the headers."""
    losers = clusters.where("golden_id <> survivor_id").select(F.col("golden_id").alias("loser_"), F.col("survivor_id").alias("to_"))
    lost = F.col("to_").isNotNull()
    golden = store.golden.join(losers, F.col("golden_id") == F.col("loser_"), "left").withColumns({"status": F.when(lost, MERGED).otherwise(F.col("status")), "operation_id": F.when(lost, F.lit(operation)).otherwise(F.col("operation_id"))}).drop("loser_", "to_")
    moved = store.source_record.join(losers, F.col("golden_id") == F.col("loser_"), "left").withColumn("golden_id", F.coalesce("to_", "golden_id")).drop("loser_", "to_")
    return replace(store, golden=golden, source_record=moved)


def cancel_operation(store: Store, operation: str, scope: str = "version") -> Store:
    """The store without one operation's effect: its versions (earlier revisions show again) or the records that it created."""
    if scope == "version":
        return replace(store, version=store.version.where(~F.col("operation_id").eqNullSafe(F.lit(operation))))
    if scope == "golden":
        return replace(store, golden=store.golden.where(~F.col("operation_id").eqNullSafe(F.lit(operation))))
    raise ValueError(f"scope is version or golden, not {scope}")


def revert_bulk_load(store: Store, operation: str) -> Store:
    """Undo a load: the records it created and the versions it wrote; everything else stays."""
    return cancel_operation(cancel_operation(store, operation, "golden"), operation, "version")


def history(store: Store, ids: DataFrame) -> DataFrame:
    """(golden_id, at, kind, object_id, operation_id) of the records in ``ids``, to be ordered by ``at``."""
    text = lambda c: F.col(c).cast("string")
    links = store.source_record.join(ids, "golden_id", "left_semi")
    versions = store.version.drop("golden_id").join(links.select("source_record_id", "golden_id"), "source_record_id")
    headers = store.golden.join(ids, "golden_id", "left_semi")
    return (
        headers.select("golden_id", F.lit(None).cast("date").alias("at"), F.lit("header").alias("kind"), text("golden_id").alias("object_id"), "operation_id")
        .unionByName(links.select("golden_id", F.col("create_date").alias("at"), F.lit("link").alias("kind"), F.col("source_record_id").alias("object_id"), F.lit(None).cast("string").alias("operation_id")))
        .unionByName(versions.select("golden_id", F.col("create_date").alias("at"), F.lit("version").alias("kind"), F.concat_ws("#", "source_record_id", text("revision")).alias("object_id"), "operation_id"))
    )
