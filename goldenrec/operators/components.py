"""Connected components of a graph of ids by alternating star contractions, each round written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from goldenrec.plans.storage import discard, materialise


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for the nodes of ``edges`` (a, b); component is the smallest node reachable.

    A large-star round hangs every larger neighbour on a node's least neighbour, a small-star round does so for the
    smaller ones; the graph is a set of stars once no round changes an edge, after O(log n) rounds in practice.
    Minima are pre-aggregated; nulls and loops are dropped; an empty graph gives an empty result. A round's files go as
    soon as the next one's are written.
    """
    links = materialise(edges.where("a IS NOT NULL AND b IS NOT NULL AND a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc-edges")
    print_ = _print_of(links)
    for _ in range(max_rounds):
        if print_[0] == 0:
            break
        old, links = links, materialise(_small_star(_large_star(links)), "cc-round")
        discard(old)
        new = _print_of(links)
        if new == print_:
            break
        print_ = new
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return links.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(links.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())


def _print_of(links: DataFrame) -> tuple:
    """Count and order-free hash sums of the edges."""
    return tuple(links.select(F.count(F.lit(1)), F.sum(F.shiftright(F.xxhash64("a", "b"), 20)), F.sum(F.shiftright(F.xxhash64("b", "a"), 21))).first())


def _large_star(links: DataFrame) -> DataFrame:
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m")).withColumn("m", F.least("u", "m"))
    # only edges to larger neighbours move: they are the rows of ``links`` seen from their smaller end
    return links.join(least, links["b"] == least["u"]).select("a", F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
    moved = links.join(least, links["a"] == least["u"]).where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b"))).distinct()
