"""The blocked vector join against all pairs: classes, numbers of links and the banded match's recall."""

from __future__ import annotations

from pyspark.sql import functions as F

from goldenrec.operators import match as mt
from goldenrec.sources import registries as reg

SF = "/root/testdata/sf0.001"


def test_blocked_links_are_those_of_all_pairs_and_copies_count(spark):
    e = reg.table(spark, SF, "embeddings").where("vec_id < 150").select(F.col("vec_id").alias("record_id"), F.col("embedding").cast("array<double>").alias("embedding"))
    copies = e.where("record_id < 12").withColumn("record_id", F.col("record_id") + 1000)
    v = e.unionByName(copies).localCheckpoint()
    pairs = mt.match_vectors_bruteforce(v).select("left_id", "right_id").collect()
    links, up = dict.fromkeys((r[0] for r in v.select("record_id").collect()), 0), {}
    for a, b in pairs:
        links[a], links[b] = links[a] + 1, links[b] + 1
    up = {i: i for i in links}
    for _ in links:
        for a, b in pairs:
            up[a] = up[b] = min(up[a], up[b])
    found = {r["record_id"]: (r["class_id"], r["n_links"]) for r in mt.vector_classes(v).collect()}
    assert found == {i: (up[i], links[i]) for i in links}
    counted = mt.match_quality(mt.match_vectors(v), mt.match_vectors_bruteforce(v)).first()
    assert mt.vector_recall(v).first() == counted


def test_vectors_without_a_direction_have_no_links(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [0.0, 0.0]), (4, None), (5, [float("nan"), 1.0]), (6, [1.0, None]), (7, [1.0, 0.0, 0.0]), (8, [-1.0, 0.0])]
    v = spark.createDataFrame(rows, "record_id long, embedding array<double>")
    found = {tuple(r) for r in mt.vector_classes(v).select("record_id", "class_id", "n_links").collect()}
    assert found == {(1, 1, 1), (2, 1, 1), *((i, i, 0) for i in range(3, 9))}
