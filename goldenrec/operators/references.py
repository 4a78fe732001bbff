"""References between records: single per instant, many-to-many and containment; browsing and search over them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def check_single_reference(edges: DataFrame, keys: list[str], target: str = "to_id") -> DataFrame:
    """(keys, valid_from, valid_to, n_targets): elementary periods in which a record points to more than one target."""
    ends = edges.select(*keys, F.explode(F.array("valid_from", "valid_to")).alias("lo")).distinct()
    periods = ends.withColumn("hi", F.lead("lo").over(Window.partitionBy(*keys).orderBy("lo"))).where(F.col("hi").isNotNull())
    on = [F.col(f"e.{k}") == F.col(f"p.{k}") for k in keys] + [F.col("valid_from") <= F.col("lo"), F.col("valid_to") >= F.col("hi")]
    hit = edges.alias("e").join(periods.alias("p"), on)
    counts = hit.groupBy(*[F.col(f"p.{k}").alias(k) for k in keys], F.col("lo").alias("valid_from"), F.col("hi").alias("valid_to")).agg(F.size(F.collect_set(target)).alias("n_targets"))
    return counts.where("n_targets > 1")


def many_to_many(edges: DataFrame, left: str, right: str) -> DataFrame:
    """Distinct pairs with the number of edges between them."""
    return edges.groupBy(left, right).agg(F.count(F.lit(1)).alias("n_edges"))


def nest_children(parents: DataFrame, children: DataFrame, parent_key: str, child_key: str, columns: list[str], name: str = "children") -> DataFrame:
    """Parents with their children as an ordered array of structs; parents without any have an empty one."""
    nested = children.groupBy(F.col(child_key).alias("key_")).agg(F.array_sort(F.collect_list(F.struct(*columns))).alias(name))
    out = parents.join(nested, F.col(parent_key) == F.col("key_"), "left").drop("key_")
    empty = F.from_json(F.lit("[]"), nested.schema[name].dataType)
    return out.withColumn(name, F.coalesce(name, empty))


def orphans(children: DataFrame, parents: DataFrame, child_key: str, parent_key: str) -> DataFrame:
    """Children whose parent isn't there, null keys among them."""
    return children.join(parents.select(F.col(parent_key).alias("key_")).distinct(), F.col(child_key) == F.col("key_"), "left_anti")


def cascade_status(children: DataFrame, parents: DataFrame, child_key: str, parent_key: str) -> DataFrame:
    """Children of inactive parents are inactive: no part outlives its whole."""
    gone = parents.where("status <> 'ACTIVE'").select(F.col(parent_key).alias("key_")).distinct().withColumn("gone_", F.lit(True))
    return children.join(gone, F.col(child_key) == F.col("key_"), "left").withColumn("status", F.when(F.col("gone_"), "INACTIVE").otherwise(F.col("status"))).drop("key_", "gone_")


def references_of(edges: DataFrame, ids: DataFrame) -> DataFrame:
    return edges.join(ids.select(F.col("id").alias("from_id")), "from_id", "left_semi")


def referrers_of(edges: DataFrame, ids: DataFrame) -> DataFrame:
    return edges.join(ids.select(F.col("id").alias("to_id")), "to_id", "left_semi")


def search_via_reference(records: DataFrame, path: list[tuple[DataFrame, str, str]], predicate: Column) -> DataFrame:
    """Records whose chain of references leads to one that meets ``predicate``. ``path``: (table, key here, key in the table); tables are semi-joined from the far end."""
    far: DataFrame | None = None
    for i in range(len(path) - 1, -1, -1):
        target, _, key = path[i]
        rows = target.where(predicate) if far is None else target.join(far, target[path[i + 1][1]] == far["key_"], "left_semi")
        far = rows.select(F.col(key).alias("key_")).distinct()
    return records.join(far, records[path[0][1]] == far["key_"], "left_semi")
