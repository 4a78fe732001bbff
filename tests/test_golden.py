"""The worked examples, brute force, invariants and plans of timelines and resolution."""

from __future__ import annotations

import datetime as dt

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from goldenrec.operators import lifecycle as lc
from goldenrec.operators import resolve as rs
from goldenrec.operators import timeline as tl
from goldenrec.plans import rewrites as rw
from goldenrec.sources import registries as reg

SF = "/root/testdata/sf0.001"
D = dt.date.fromisoformat


def rows_of(df, *columns):
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=str)


def periods(df):
    return [(r["city_name"], r["revision"], str(r["period_from"]), str(r["period_to"])) for r in df.orderBy("period_from").collect()]


@pytest.mark.parametrize(
    ("kappa", "expected"),
    [
        ("2018-06-01", [("Saint-Petersburg", 1, "1703-05-27", "9999-12-31")]),
        ("2019-12-31", [("Saint-Petersburg", 1, "1703-05-27", "1924-01-26"), ("Leningrad", 2, "1924-01-26", "1991-09-06"), ("Saint-Petersburg", 1, "1991-09-06", "9999-12-31")]),
        ("2021-01-01", [("Saint-Petersburg", 1, "1703-05-27", "1914-09-01"), ("Petrograd", 3, "1914-09-01", "1924-01-26"), ("Leningrad", 2, "1924-01-26", "1991-09-06"), ("Saint-Petersburg", 1, "1991-09-06", "9999-12-31")]),
    ],
)
def test_city_history(spark, kappa, expected):
    assert periods(tl.timeline(reg.city(spark), kappa)) == expected


def test_city_literal_reading_and_boundaries(spark):
    city = reg.city(spark)
    assert periods(tl.timeline(city, latest=tl.PER_RECORD)) == [("Petrograd", 3, "1914-09-01", "1924-01-26")]
    probes = {"1914-08-31": "Saint-Petersburg", "1914-09-01": "Petrograd", "1924-01-25": "Petrograd", "1924-01-26": "Leningrad", "1991-09-05": "Leningrad", "1991-09-06": "Saint-Petersburg", "1703-05-26": None}
    for day, name in probes.items():
        row = tl.as_of(city, day).first()
        assert (row["city_name"] if row else None) == name, day


def golden(df):
    return [(r["name"], r["city"], r["year_of_birth"], r["valid_from"].year, r["valid_to"].year) for r in df.orderBy("valid_from").collect()]


BY_RECORD = [("John", None, 1993, 1989, 2000), ("John", None, 1993, 2000, 2005), ("John", "Saint-Petersburg", 1991, 2005, 9999)]
BY_ATTRIBUTE = [("John", None, 1993, 1989, 2000), ("John", "Saint-Petersburg", 1991, 2000, 2005), ("John", "Saint-Petersburg", 1991, 2005, 9999)]


def record(v, **options):
    return golden(rs.resolve_by_record(v, reg.PERSON_WEIGHTS, **options))


def attribute(v, **options):
    return golden(rs.resolve_by_attribute(v, reg.PERSON_ATTRIBUTE_WEIGHTS, reg.PERSON_WEIGHTS, **options))


def test_person_by_record_and_by_attribute(spark):
    assert record(reg.person(spark)) == BY_RECORD
    assert attribute(reg.person(spark)) == BY_ATTRIBUTE


def more(spark, *rows):
    p = reg.person(spark)
    return p.unionByName(spark.createDataFrame([tuple(D(x) if i in (4, 5, 6) else x for i, x in enumerate(r)) for r in rows], p.schema))


def test_person_variations(spark):
    merged = more(spark, ("etalon1", "origin2", "source2", 3, "1989-01-01", "2005-01-01", "2021-12-01", "MERGED", "Jim", "Rome", 1900))
    assert record(merged) == BY_RECORD and attribute(merged) == BY_ATTRIBUTE
    gone = more(spark, ("etalon1", "origin2", "source2", 3, "2000-01-01", "2005-01-01", "2021-12-01", "INACTIVE", None, None, None))
    assert record(gone) == [BY_RECORD[0], ("John", "Saint-Petersburg", 1991, 2000, 2005), BY_RECORD[2]]
    back = more(spark, ("etalon1", "origin2", "source2", 3, "2000-01-01", "2005-01-01", "2021-12-01", "INACTIVE", None, None, None), ("etalon1", "origin2", "source2", 4, "2000-01-01", "2005-01-01", "2021-12-02", "ACTIVE", "John", None, 1993))
    assert record(back) == BY_RECORD
    p = reg.person(spark)
    assert record(p.where("NOT (source_record_id = 'origin1' AND revision = 2)"))[2][1] == "Moscow"
    early = record(p, kappa="2021-11-09")
    assert early[0][2] == 1992 and early[2][1] == "Moscow"
    equal = golden(rs.resolve_by_record(p, {}))
    assert equal[1] == ("John", None, 1993, 2000, 2005)  # the newest creation decides
    with pytest.raises(ValueError):
        rs.resolve_by_record(p, {"source1": None})
    with pytest.raises(ValueError):
        rs.resolve_by_attribute(p, {"nothing": {}})


def test_two_links_of_one_system(spark):
    extra = more(spark, ("etalon1", "origin3", "source2", 1, "1995-01-01", "2005-01-01", "2021-11-12", "ACTIVE", "Johnny", "Oslo", None))
    got = record(extra)
    assert [x[:3] for x in got if x[3] in (1995, 2000)] == [("Johnny", "Oslo", None)] * 2
    filled = attribute(extra)
    assert [x[:3] for x in filled if x[3] == 1995] == [("Johnny", "Oslo", 1993)]


@settings(max_examples=15, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.data())
def test_random_versions_against_brute_force(spark, data):
    day = lambda n: D("2000-01-01") + dt.timedelta(days=n)
    rows = []
    for link in range(data.draw(st.integers(1, 4))):
        for revision in range(1, data.draw(st.integers(1, 4)) + 1):
            a = data.draw(st.integers(0, 9))
            b = data.draw(st.integers(a + 1, 11))
            rows.append((1 + link % 2, f"l{link}", f"s{data.draw(st.integers(0, 1)) if revision == 0 else link % 2}", revision, day(a), day(b), day(revision), data.draw(st.sampled_from(["ACTIVE", "ACTIVE", "INACTIVE", "MERGED"])), data.draw(st.one_of(st.none(), st.integers(0, 2))), data.draw(st.one_of(st.none(), st.integers(0, 2)))))
    v = spark.createDataFrame(rows, "golden_id long, source_record_id string, source_system string, revision int, valid_from date, valid_to date, create_date date, status string, a int, b int")
    weights = {"s0": 2, "s1": 1}
    rec = {(r["golden_id"], d): (r["a"], r["b"]) for r in rs.resolve_by_record(v, weights).collect() for d in range(11) if r["valid_from"] <= day(d) < r["valid_to"]}
    att = {(r["golden_id"], d): (r["a"], r["b"]) for r in rs.resolve_by_attribute(v, {"b": {"s0": 1, "s1": 2}}, weights).collect() for d in range(11) if r["valid_from"] <= day(d) < r["valid_to"]}
    for g in (1, 2):
        for d in range(11):
            top = {}
            for r in rows:
                if r[0] == g and r[7] != "MERGED" and r[4] <= day(d) < r[5] and (r[1] not in top or r[3] > top[r[1]][3]):
                    top[r[1]] = r
            left = [r for r in top.values() if r[7] == "ACTIVE"]
            if not left:
                assert (g, d) not in rec and (g, d) not in att
                continue
            order = lambda w: lambda r: (-w[r[2]], -r[6].toordinal(), -r[3], r[2], r[1])
            best = min(left, key=order(weights))
            assert rec[g, d] == (best[8], best[9])
            first = lambda i, w: next((r[i] for r in sorted(left, key=order(w)) if r[i] is not None), None)
            assert att[g, d] == (first(8, weights), first(9, {"s0": 1, "s1": 2}))


def test_timeline_equals_point_queries(spark):
    v = reg.offers(spark, SF).where("golden_id <= 25").cache()
    slow = {(r["golden_id"], r["source_record_id"], r["tau"]): r["revision"] for r in tl.timeline_bruteforce(v).collect()}
    line = tl.timeline(v).collect()
    by_link: dict = {}
    for r in line:
        by_link.setdefault((r["golden_id"], r["source_record_id"]), []).append(r)
    for (g, link, tau), revision in slow.items():
        assert [r["revision"] for r in by_link[g, link] if r["period_from"] <= tau < r["period_to"]] == [revision]
    assert len(slow) >= len(line)


def test_pre_reduction_is_lossless(spark):
    v = tl.well_formed(tl.live(reg.offers(spark, SF, dense=True)))
    plain = tl.overlay(tl.slice_versions(v, tl.elementary_periods(v)))
    assert plain.exceptAll(tl.overlaid(v).select(*plain.columns)).isEmpty() and plain.count() == tl.overlaid(v).count()


def test_periods_are_disjoint_and_coalescing_keeps_answers(spark):
    v = reg.offers(spark, SF)
    plain, joined = rs.resolve_by_record(v, reg.OFFER_WEIGHTS).cache(), rs.resolve_by_record(v, reg.OFFER_WEIGHTS, coalesce=True).cache()
    assert tl.timeline_diff(plain, plain, ["golden_id"]).isEmpty() and joined.count() < plain.count()
    for day in ("1995-06-01", "1998-06-30", "2000-01-01"):
        at = lambda df: rows_of(df.where(f"valid_from <= DATE '{day}' AND valid_to > DATE '{day}'"), "golden_id", "price_cents", "discount_pct", "tax_pct")  # noqa: E731, B023
        assert at(plain) == at(joined) == rows_of(rs.golden_as_of(v, day, mode="record", source_weights=reg.OFFER_WEIGHTS), "golden_id", "price_cents", "discount_pct", "tax_pct")


def test_order_and_partitions_change_nothing(spark):
    v = reg.offers(spark, SF).where("golden_id < 40")
    a = rows_of(rs.resolve_by_attribute(v, reg.OFFER_TAX_WEIGHTS, reg.OFFER_WEIGHTS), "golden_id", "valid_from", "price_cents", "tax_pct")
    assert a == rows_of(rs.resolve_by_attribute(v.orderBy(F.rand(3)).repartition(9), reg.OFFER_TAX_WEIGHTS, reg.OFFER_WEIGHTS), "golden_id", "valid_from", "price_cents", "tax_pct")


def test_refresh_equals_rebuild(spark, tmp_path):
    v = reg.offers(spark, SF).where("golden_id < 60").cache()
    resolve = lambda x: rs.resolve_by_record(x, reg.OFFER_WEIGHTS)
    path = str(tmp_path / "golden")
    rs.materialize_golden(resolve(v), path, 8)
    changed = v.withColumn("price_cents", F.when(F.col("golden_id") % 10 == 0, F.col("price_cents") + 1).otherwise(F.col("price_cents")))
    gone = changed.where("golden_id <> 20")
    rs.refresh_golden(spark, gone, changed.where("golden_id % 10 = 0").select("golden_id"), path, resolve, 8)
    columns = ("golden_id", "valid_from", "valid_to", "price_cents", "discount_pct", "tax_pct")
    assert rows_of(spark.read.parquet(path), *columns) == rows_of(resolve(gone), *columns)


def test_lifecycle_round_trips(spark):
    v = reg.offers(spark, SF).where("golden_id < 30")
    store = lc.Store(reg.offer_headers(spark, SF).where("golden_id < 30"), reg.offer_links(v), v)
    ids = spark.createDataFrame([(3,), (7,)], "golden_id long")
    with pytest.raises(PermissionError):
        lc.purge(store, ids, "operator")
    assert rows_of(lc.purge(store, ids, "administrator").joined(), "golden_id", "revision") == rows_of(v.where("golden_id NOT IN (3, 7) AND status <> 'MERGED'"), "golden_id", "revision")
    hidden = lc.soft_delete(store.golden, ids)
    assert hidden.where("status = 'INACTIVE'").count() == 2 and lc.restore(hidden, ids).where("status = 'ACTIVE'").count() == store.golden.count()
    assert tl.check_timeline(v).where("violation <> 'create date falls'").isEmpty()


def test_one_shuffle_and_no_nested_loops(spark):
    spark.catalog.clearCache()
    v = reg.offers(spark, SF)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = tl.timeline(v)._jdf.queryExecution().executedPlan().toString()
        where = rs.resolve_by_record(v, reg.OFFER_WEIGHTS).where("golden_id = 5")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    for bad in ("BroadcastNestedLoopJoin", "CartesianProduct", "BatchEvalPython", "ArrowEvalPython"):
        assert bad not in plan
    assert "EqualTo(l_partkey,5)" in where  # a filter on the golden record reaches the scan


def test_rewrites_equal_the_plain_plans(spark):
    v = reg.offers(spark, SF).where("golden_id < 30")
    resolve = lambda x: rs.resolve_by_record(x, reg.OFFER_WEIGHTS)
    columns = ("golden_id", "valid_from", "valid_to", "price_cents", "discount_pct", "tax_pct")
    want = rows_of(resolve(v), *columns)
    assert rows_of(rw.in_time_buckets(v, resolve, threshold=5, first="1993-01-01", last="2003-01-01"), *columns) == want
    big = F.col("price_cents") > 100_000
    assert rows_of(rw.golden_where(v, big, resolve), *columns) == rows_of(resolve(v).where(big), *columns)
