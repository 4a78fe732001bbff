from __future__ import annotations

import random
import re
from collections import defaultdict

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from goldenrec.llm import mixing


def brute_targets(totals: dict, weights=(5, 2, 1), cap=3) -> dict:
    order = sorted(totals, key=lambda s: (s is None, (s or "").encode()))
    w = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    target, open_ = {}, set(order)
    left = float(sum(totals.values()))
    while open_:
        share = left / sum(w[s] for s in open_)
        over = {s for s in open_ if share * w[s] > cap * totals[s]}
        if not over:
            return target | {s: share * w[s] for s in open_}
        for s in over:
            target[s] = float(cap * totals[s])
            left -= target[s]
        open_ -= over
    return target


@settings(max_examples=12, deadline=None)
@given(st.dictionaries(st.one_of(st.none(), st.text(alphabet="abzéZ", min_size=0, max_size=3)), st.integers(0, 50), min_size=1, max_size=7))
def test_water_filling_equals_resharing_by_rounds(spark, totals):
    out = mixing.water_fill(spark.createDataFrame(list(totals.items()), "mix_source string, mix_total long"))
    got = {r["mix_source"]: r["mix_target"] for r in out.collect()}
    want = brute_targets(totals)
    assert set(got) == set(want) and all(abs(got[s] - want[s]) < 1e-6 for s in want)


def rows():
    out = [(i, f"w{i} " * (i % 37), f"s{i % 3}") for i in range(300)]
    return [*out, (300, None, "s0"), (301, "", "s1"), (302, "a b", None), (302, "a b", None), (None, "x y z", "s2"), (303, "long " * 4000, "s2")]


def test_mix_spends_each_budget(spark):
    docs = spark.createDataFrame(rows(), "doc_id long, text string, source string")
    got = mixing.mix(docs).collect()
    again = mixing.mix(docs.repartition(7)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again)) and len(got) == len(rows())
    totals, taken, target = defaultdict(int), defaultdict(int), {}
    for r in got:
        assert r["size"] == len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")) and r["taken"] == r["size"] * r["copies"] <= 3 * r["size"]
        totals[r["source"]] += r["size"]
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
    want = brute_targets(dict(totals))
    for s in totals:
        assert abs(target[s] - want[s]) < 1e-6
        largest = max(r["size"] for r in got if r["source"] == s)
        assert abs(taken[s] - target[s]) <= largest
    assert {r["source_size"] for r in got if r["source"] == "s0"} == {totals["s0"]}


def test_epochs_repeat_rows_and_keep_columns(spark):
    docs = spark.createDataFrame([(i, "a b c", "s", "own") for i in range(5)], "doc_id long, text string, source string, copies string")
    out = mixing.epochs(docs)
    assert out.columns == docs.columns and out.count() == 5
    assert "_copies" in mixing.mix(docs).columns


def test_many_sources_join_without_broadcast(spark, monkeypatch):
    docs = spark.createDataFrame(rows(), "doc_id long, text string, source string")
    want = sorted(map(str, mixing.mix(docs).collect()))
    monkeypatch.setattr(mixing, "BROADCAST_SOURCES", 0)
    assert sorted(map(str, mixing.mix(docs).collect())) == want


def test_empty_and_wordless_tables(spark):
    kind = "doc_id long, text string, source string"
    assert mixing.mix(spark.createDataFrame([], kind)).count() == 0
    out = mixing.mix(spark.createDataFrame([(1, None, None), (2, "", "a")], kind)).select(F.sum("taken").alias("t"), F.max("target").alias("g")).first()
    assert (out["t"], out["g"]) == (0, 0.0)


def brute_cut(rows, budget):
    """Rows (size, key) in order of key: the last key whose row brings the sum nearer to the budget."""
    run, cut = 0, -1.0
    sums: dict[float, int] = defaultdict(int)
    for size, key in rows:
        sums[key] += size
    for key, size in sorted(sums.items()):
        run += size
        if run - size / 2 <= budget:
            cut = key
    return cut


def test_the_chosen_documents_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(mixing, "SORTED", 20)
    monkeypatch.setattr(mixing, "SLICES", 8)
    r = random.Random(3)
    rows = [(None if i % 11 == 0 else f"s{i % 4 if i % 3 else 0}", r.randrange(60), 2.5 if i % 40 == 0 else r.expovariate(1) / (0.1 if i % 5 == 0 else 1)) for i in range(3000)]
    rows += [("same", 5, 1.0)] * 50
    df = spark.createDataFrame(rows, "mix_source string, mix_size long, mix_key double").cache()
    for share in (0.0, 0.003, 0.2, 0.7, 0.999):
        total = defaultdict(int)
        for s, n, _ in rows:
            total[s] += n
        budgets = [(s, share * n) for s, n in total.items()]
        got = {x["cut_source"]: x["mix_cut"] for x in mixing.budget_cuts(df, spark.createDataFrame(budgets, "mix_source string, mix_budget double")).collect()}
        taken = lambda cut, s: sum(n for q, n, k in rows if q == s and k <= cut)  # noqa: B023, E731
        for s, budget in budgets:
            want = brute_cut([(n, k) for q, n, k in rows if q == s], budget) if budget else -1.0
            assert taken(got.get(s, -1.0), s) == taken(want, s), (share, s)


def test_the_query_takes_the_smallest_keys(spark):
    out = mixing.op9_mixing(spark, "/root/testdata/sf0.01")
    assert [f.name for f in out.schema][:5] == ["doc_id", "size", "source_size", "target", "taken"] and [f.dataType.simpleString() for f in out.schema][:5] == ["bigint", "bigint", "bigint", "double", "bigint"]
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    u = (F.pmod(F.xxhash64(F.lit(17), "doc_id", "text"), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    key = {x["doc_id"]: x["k"] for x in docs.select("doc_id", (-F.log(u) / mixing.quality_weight(F.col("text"))).alias("k")).collect()}
    by = defaultdict(list)
    for x in out.collect():
        by[x["source"]].append(x)
    totals = {s: sum(x["size"] for x in v) for s, v in by.items()}
    want = brute_targets(totals)
    for s, v in by.items():
        whole, rest = divmod(want[s], totals[s])
        cut = brute_cut([(x["size"], key[x["doc_id"]]) for x in v], rest)
        assert all(x["target"] == pytest.approx(want[s]) and (x["size"] == 0 or x["copies"] == whole + (key[x["doc_id"]] <= cut)) for x in v)


def test_learned_scores_weigh_documents(spark):
    docs = spark.createDataFrame([(i, "a b c d e", "s" if i < 400 else "t", 0.9 if i % 2 else 0.05) for i in range(800)], "doc_id long, text string, source string, score double")
    out = mixing.mix(docs, weights=(1, 3), quality=lambda text: F.col("score")).where("source = 's'")
    got = {x["good"]: x["n"] for x in out.groupBy((F.col("score") > 0.5).alias("good")).agg(F.sum("copies").alias("n")).collect()}
    assert got[True] > 3 * got[False]
