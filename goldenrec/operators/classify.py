"""Classification trees: paths, roll-ups, versions, inheritance and mappings; closures of ownership chains."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def tree_paths(nodes: DataFrame, max_depth: int = 32) -> DataFrame:
    """(node_id, path, depth) of (node_id, parent_id) nodes; paths run from a root. Levels are joined one by one, the loop
    ends at the deepest; what hangs on a cycle or a missing parent is in no path."""
    level = nodes.where(F.col("parent_id").isNull()).select("node_id", F.array("node_id").alias("path"))
    out = level
    for _ in range(max_depth - 1):
        level = nodes.join(level.select(F.col("node_id").alias("up_"), "path"), F.col("parent_id") == F.col("up_")).select("node_id", F.array_append("path", F.col("node_id")).alias("path"))
        if level.isEmpty():
            return out.withColumn("depth", F.size("path"))
        out = out.unionByName(level)
    raise RuntimeError(f"the tree is deeper than {max_depth - 1}")


def ancestor_closure(paths: DataFrame) -> DataFrame:
    """(node_id, ancestor_id, distance), the node itself at distance 0."""
    return paths.select("node_id", "depth", F.posexplode("path").alias("pos", "ancestor_id")).select("node_id", "ancestor_id", (F.col("depth") - 1 - F.col("pos")).alias("distance"))


def classify(df: DataFrame, rules: list[tuple[Column, str]], otherwise: str = "unclassified", name: str = "node_id") -> DataFrame:
    """The node of the first rule that holds."""
    out = F.lit(otherwise)
    for condition, node in reversed(rules):
        out = F.when(condition, F.lit(node)).otherwise(out)
    return df.withColumn(name, out)


def rollup_by_tree(df: DataFrame, levels: list[str], measures: list[Column]) -> DataFrame:
    """Measures at every level of a tree given as columns, with level_no 0 for the whole."""
    deep = sum((F.when(F.grouping(c) == 0, 1).otherwise(0) for c in levels), F.lit(0))
    return df.rollup(*levels).agg(*measures, deep.alias("level_no"))


def tree_diff(before: DataFrame, after: DataFrame) -> DataFrame:
    """Nodes added, removed or moved between two versions of a tree."""
    a, b = before.select("node_id", F.col("parent_id").alias("old_parent"), F.lit(1).alias("a")), after.select("node_id", F.col("parent_id").alias("new_parent"), F.lit(1).alias("b"))
    both = a.join(b, "node_id", "full_outer")
    change = F.when(F.col("a").isNull(), "added").when(F.col("b").isNull(), "removed").when(~F.col("old_parent").eqNullSafe(F.col("new_parent")), "moved")
    return both.withColumn("change", change).where(F.col("change").isNotNull()).select("node_id", "change", "old_parent", "new_parent")


def inherit_attributes(closure: DataFrame, attributes: DataFrame) -> DataFrame:
    """(node_id, name, value): each attribute from the nearest node of (node_id, name, value) on the way to the root."""
    own = attributes.select(F.col("node_id").alias("ancestor_id"), "name", "value")
    return closure.join(own, "ancestor_id").groupBy("node_id", "name").agg(F.min_by("value", "distance").alias("value"))


def map_classifier(assignments: DataFrame, mapping: DataFrame) -> DataFrame:
    """Assignments under another classifier, by (node_id, to_node); unmapped nodes give null."""
    return assignments.join(mapping, "node_id", "left").withColumn("node_id", F.col("to_node")).drop("to_node")


def ultimate_parent(edges: DataFrame, checkpoint=lambda df: df, max_rounds: int = 40) -> DataFrame:
    """(id, root_id, depth) of (id, parent_id) chains by pointer doubling: a chain of n takes log2 n rounds.

    A null parent marks a root. ``checkpoint`` cuts the lineage between rounds on large inputs. Cycles raise.
    """
    state = edges.select("id", F.coalesce("parent_id", "id").alias("root_id"), F.when(F.col("parent_id").isNull(), 0).otherwise(1).alias("depth"))
    for _ in range(max_rounds):
        up = state.select(F.col("id").alias("mid_"), F.col("root_id").alias("up_"), F.col("depth").alias("more_"))
        new = checkpoint(state.join(up, F.col("root_id") == F.col("mid_")).select("id", F.col("up_").alias("root_id"), (F.col("depth") + F.col("more_")).alias("depth")))
        settled = new.join(edges.select(F.col("id").alias("mid_"), F.col("parent_id").alias("up_")), F.col("root_id") == F.col("mid_")).where(F.col("up_").isNotNull()).isEmpty()
        state = new
        if settled:
            return state
    raise ValueError("a chain has a cycle or is too long")


def ntile_segments(df: DataFrame, within: list[str], by: list[Column], n: int = 4, name: str = "segment_no") -> DataFrame:
    return df.withColumn(name, F.ntile(n).over(Window.partitionBy(*within).orderBy(*by)))
