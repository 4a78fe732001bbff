"""The six deployments re-expressed: logistics, product catalogue, purchasing, fashion, personal account, onboarding."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from goldenrec.hub.governance import Access, Grant
from goldenrec.operators import classify as cl
from goldenrec.operators import measures as ms
from goldenrec.operators import rules as ru
from goldenrec.operators import timeline as tl
from goldenrec.plans.rewrites import checked_broadcast
from goldenrec.sources import registries as reg
from goldenrec.sources.registries import cents, table
from goldenrec.streaming import intake

AT = "1998-06-30"
#: Subscribers with the topic and least value they want: fixed values of the workload.
SUBSCRIPTIONS = (("alpha", "purchase", 50.0), ("beta", "purchase", 90.0), ("beta", "error", 0.0), ("gamma", "view", 75.0))


def _standardised(spark, d):
    p = table(spark, d, "part")
    band = F.when(F.col("p_size") <= 10, "small").when(F.col("p_size") <= 30, "medium").otherwise("large")
    return ru.standardise(p, {"colour": F.lower(F.split_part("p_name", F.lit(" "), F.lit(1))), "noun": F.lower(F.split_part("p_name", F.lit(" "), F.lit(2))), "brand_no": F.regexp_extract("p_brand", r"(\d+)", 1), "size_band": band})


def uc1_standardise_parts(spark, d):
    return _standardised(spark, d).select(F.col("p_partkey").alias("part_id"), "colour", "noun", "brand_no", "size_band")


def uc1_classify_parts(spark, d):
    return _standardised(spark, d).select(F.col("p_partkey").alias("part_id"), F.concat_ws("/", "p_type", "p_brand", "noun").alias("node_path"))


def uc1_class_rollup(spark, d):
    p = _standardised(spark, d).withColumn("c", cents(F.col("p_retailprice")))
    return cl.rollup_by_tree(p, ["p_type", "p_brand", "noun"], [F.count(F.lit(1)).alias("n"), F.sum("c").alias("sum_price_cents")])


def _part_rules():
    return ru.RuleSet(
        ru.ValidationRule("size in range", ("p_size",), lambda s: s.between(1, 40)),
        ru.ValidationRule("price over 950", ("p_retailprice",), lambda p: p > 950, "warning"),
        ru.ValidationRule("brand known", ("p_brand",), lambda b: b.isin("Brand#1", "Brand#2", "Brand#3", "Brand#4")),
        ru.ValidationRule("two words", ("p_name",), lambda n: F.size(F.split(n, " ")) == 2),
    )


def uc1_quality_report(spark, d):
    return ru.quality_report(_part_rules().apply(table(spark, d, "part")))


def uc2_product_tree(spark, d):
    """Nodes of the part tree with depth and number of nodes below, from a closure."""
    p = table(spark, d, "part")
    top = p.select(F.col("p_type").alias("node_id"), F.lit(None).cast("string").alias("parent_id")).distinct()
    mid = p.select(F.concat_ws("/", "p_type", "p_brand").alias("node_id"), F.col("p_type").alias("parent_id")).distinct()
    low = p.select(F.concat_ws("/", "p_type", "p_brand", "p_name").alias("node_id"), F.concat_ws("/", "p_type", "p_brand").alias("parent_id")).distinct()
    closure = cl.ancestor_closure(cl.tree_paths(top.unionByName(mid).unionByName(low)))
    depth = closure.groupBy(F.col("node_id").alias("of_")).agg((F.max("distance") + 1).alias("depth"))
    below = closure.groupBy(F.col("ancestor_id").alias("node_id")).agg((F.count(F.lit(1)) - 1).alias("n_below"))
    return below.join(depth, F.col("node_id") == F.col("of_")).select("node_id", "depth", "n_below")


def _lines(spark, d):
    return table(spark, d, "lineitem").select("l_partkey", "l_suppkey", "l_orderkey", cents(F.col("l_extendedprice")).alias("c"))


def uc2_tree_financials(spark, d):
    by_part = _lines(spark, d).groupBy("l_partkey").agg(F.sum("c").alias("c"))
    rows = by_part.join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return cl.rollup_by_tree(rows, ["p_type", "p_brand", "p_name"], [F.sum("c").alias("revenue_cents")])


def uc2_segment_offers(spark, d):
    rows = _lines(spark, d).join(table(spark, d, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    rows = rows.join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, d, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.cube(F.col("c_mktsegment").alias("segment"), F.col("p_type").alias("type")).agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("revenue_cents"))


def uc2_availability(spark, d):
    live = tl.as_of(reg.offers(spark, d), AT).groupBy("golden_id").agg(F.count(F.lit(1)).alias("n"))
    parts = table(spark, d, "part").select(F.col("p_partkey").alias("part_id"))
    n = F.coalesce("n", F.lit(0)).cast("long")
    return parts.join(live, F.col("part_id") == F.col("golden_id"), "left").select("part_id", n.alias("n_offers"), (n > 0).alias("available"))


def _items(spark, d):
    """(item_id, part_id): parts alike in name, brand and type are one item, named by the smallest key."""
    p = table(spark, d, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    firsts = p.groupBy("p_name", "p_brand", "p_type").agg(F.min("p_partkey").alias("item_id"))
    return p.join(firsts, ["p_name", "p_brand", "p_type"]).select("item_id", F.col("p_partkey").alias("part_id"))


def _item_lines(spark, d):
    unit = cents(F.col("l_extendedprice") / F.col("l_quantity"))
    lines = table(spark, d, "lineitem").select("l_partkey", F.col("l_suppkey").alias("supplier_id"), F.col("l_quantity").cast("long").alias("quantity"), unit.alias("unit_c"), F.col("l_shipdate").cast("date").alias("ship"))
    return lines.join(_items(spark, d), F.col("l_partkey") == F.col("part_id"))


def uc3_contractor_services(spark, d):
    return _item_lines(spark, d).groupBy("supplier_id", "item_id").agg(F.min("ship").alias("first_ship"), F.max("ship").alias("last_ship"))


def uc3_best_offer(spark, d):
    v = tl.as_of(reg.offers(spark, d), AT).select("golden_id", F.col("price_cents").alias("unit_c"), F.split_part("source_record_id", F.lit("-"), F.lit(2)).cast("long").alias("supplier_id"))
    return ms.best_offer(v.join(_items(spark, d), F.col("golden_id") == F.col("part_id")))


def _subscriptions(spark):
    return spark.createDataFrame(list(SUBSCRIPTIONS), "subscriber string, topic string, min_value double")


def uc3_subscription_feed(spark, d):
    fed = intake.subscribe(table(spark, d, "events"), _subscriptions(spark))
    return fed.groupBy("subscriber", "event_type").agg(F.count(F.lit(1)).alias("n"))


def _reach(spark, d):
    e = table(spark, d, "events").groupBy("user_id").agg(F.sum(cents(F.col("value"))).alias("r"), F.count(F.lit(1)).alias("k"))
    c = table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    rows = c.join(e, F.col("c_custkey") == F.col("user_id"), "left")
    return rows.select(F.col("c_custkey").alias("client_id"), F.col("c_mktsegment").alias("segment"), F.coalesce("r", F.lit(0)).cast("long").alias("reach_c"), F.coalesce("k", F.lit(0)).cast("long").alias("n_events"))


def uc4_top_reach(spark, d):
    return _reach(spark, d).orderBy(F.desc("reach_c"), "client_id").limit(50).select("client_id", "reach_c")


def uc4_segments(spark, d):
    return ms.segment_by_reach(_reach(spark, d), "segment", "reach_c", "client_id").select("client_id", "segment", "reach_c", "quartile")


def uc5_account_view(spark, d):
    """Each client with orders and event totals as one JSON document."""
    o = table(spark, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_list(F.struct("o_orderdate", "o_orderkey", cents(F.col("o_totalprice")).alias("cents")))).alias("orders"))
    e = table(spark, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n_events"))
    c = table(spark, d, "customer").select("c_custkey", "c_name")
    rows = c.join(o, F.col("c_custkey") == F.col("o_custkey"), "left").join(e, F.col("c_custkey") == F.col("user_id"), "left")
    doc = F.to_json(F.struct(F.col("c_custkey").alias("client"), F.col("c_name").alias("name"), "orders", F.coalesce("n_events", F.lit(0)).alias("events")))
    said = rows.select(F.col("c_custkey").alias("client_id"), doc.alias("account_json"))
    # read back, as its receivers would
    back = F.from_json("account_json", "client long, name string, orders array<struct<o_orderdate:timestamp_ntz,o_orderkey:long,cents:long>>, events long")
    read = said.select("client_id", back.alias("a"))
    spent = F.aggregate(F.coalesce("a.orders", F.array().cast("array<struct<o_orderdate:timestamp_ntz,o_orderkey:long,cents:long>>")), F.lit(0).cast("long"), lambda t, o: t + o["cents"])
    return read.select("client_id", F.col("a.name").alias("name"), F.coalesce(F.size("a.orders"), F.lit(0)).alias("n_orders"), spent.alias("spent_c"), F.col("a.orders")[0]["o_orderkey"].alias("first_order"), F.col("a.events").alias("n_events"))


def account_access() -> Access:
    return Access().grant("operator", Grant("client", frozenset({"read"}), ("client_id", "name", "nation"), F.col("region") == "ASIA"))


def uc5_authorised_view(spark, d):
    n = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = table(spark, d, "customer").join(checked_broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    view = rows.select(F.col("c_custkey").alias("client_id"), F.col("c_name").alias("name"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"), "c_acctbal")
    return account_access().authorise("operator", "read", "client", view)


def uc5_stream_feed(spark, d):
    """The feed of the subscriptions from a stream of events, run to its end into memory."""
    name = f"feed_{abs(hash(d)) % 10**8}"
    schema = table(spark, d, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    fed = intake.subscribe(stream, _subscriptions(spark)).groupBy("subscriber", "event_type").agg(F.count(F.lit(1)).alias("n"))
    query = fed.writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def onboarding_rules(spark, d):
    nation = table(spark, d, "nation").select("n_nationkey", "n_name")
    busy = table(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n_orders"))
    return ru.RuleSet(
        ru.EnrichmentRule("nation", ("c_nationkey",), ("n_name",), lookup=nation, on=(("c_nationkey", "n_nationkey"),)),
        ru.EnrichmentRule("orders", ("c_custkey",), ("n_orders",), lookup=busy, on=(("c_custkey", "o_custkey"),)),
        ru.ValidationRule("name pattern", ("c_name",), lambda n: n.rlike(r"^Customer#\d{9}$")),
        ru.ValidationRule("balance not negative", ("c_acctbal",), lambda b: b >= 0),
        ru.ValidationRule("nation exists", ("n_name",), lambda n: n.isNotNull()),
        ru.ValidationRule("has five orders", ("n_orders",), lambda n: n >= 5),
    )


def uc6_onboarding_checks(spark, d):
    return onboarding_rules(spark, d).apply(table(spark, d, "customer")).select(F.col("c_custkey").alias("client_id"), F.size("errors").alias("n_errors"))


def uc6_duplicate_clients(spark, d):
    """Candidates of one nation, segment and balance (in hundreds): each with the smallest of its block, not every pair."""
    c = table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", F.floor(F.col("c_acctbal") / 100).cast("long").alias("hundreds"))
    keys = ["c_nationkey", "c_mktsegment", "hundreds"]
    firsts = c.groupBy(*keys).agg(F.min("c_custkey").alias("left_id"), F.count(F.lit(1)).alias("n")).where("n > 1")
    return c.join(firsts, keys).where("c_custkey <> left_id").select("left_id", F.col("c_custkey").alias("right_id"))


def uc6_ultimate_parent(spark, d):
    k = F.col("c_custkey")
    edges = table(spark, d, "customer").select(k.alias("id"), F.when(k >= 10, F.floor(k / 10).cast("long")).alias("parent_id"))
    return cl.ultimate_parent(edges).select(F.col("id").alias("client_id"), "root_id", "depth")


def uc6_cycle_time(spark, d):
    """Every signup to the same user's next purchase; cohorts by the signup's date."""
    e = table(spark, d, "events").select("user_id", "event_id", "ts", "event_type")
    cohort = F.when(F.col("ts") < F.lit("2024-01-16").cast("timestamp_ntz"), "before").otherwise("after")
    return ms.cycle_time(e, "user_id", "ts", "event_id", "event_type", "signup", "purchase", cohort)


def uc6_inventory(spark, d):
    out = None
    for name in ("customer", "nation", "region", "supplier", "part"):
        one = ru.profile(table(spark, d, name), name)
        out = one if out is None else out.unionByName(one)
    return out


def coverage(spark, d):
    return ms.coverage(reg.offers(spark, d))


QUERIES = {f.__name__: f for f in (uc1_standardise_parts, uc1_classify_parts, uc1_class_rollup, uc1_quality_report, uc2_product_tree, uc2_tree_financials, uc2_segment_offers, uc2_availability, uc3_contractor_services, uc3_best_offer, uc3_subscription_feed, uc4_top_reach, uc4_segments, uc5_account_view, uc5_authorised_view, uc5_stream_feed, uc6_onboarding_checks, uc6_duplicate_clients, uc6_ultimate_parent, uc6_cycle_time, uc6_inventory)} | {
    "uc3_unified_items": _items,
    "uc3_price_spread": lambda p, d: ms.price_spread(_item_lines(p, d)),
    "uc3_total_savings": lambda p, d: ms.total_savings(_item_lines(p, d)),
    "uc4_enriched_clients": _reach,
    "measure_coverage": coverage,
}

_C = "CAST(floor({} * 100 + 0.5) AS BIGINT)"
_STD = "SELECT *, lower(split_part(p_name, ' ', 1)) AS colour, lower(split_part(p_name, ' ', 2)) AS noun, regexp_extract(p_brand, '(\\d+)', 1) AS brand_no, CASE WHEN p_size <= 10 THEN 'small' WHEN p_size <= 30 THEN 'medium' ELSE 'large' END AS size_band FROM part"
_ITEMS = "items AS (SELECT min(p_partkey) OVER (PARTITION BY p_name, p_brand, p_type) AS item_id, p_partkey AS part_id FROM part)"
_LINES = f"il AS (SELECT l.*, item_id, {_C.format('(l_extendedprice / l_quantity)')} AS unit_c, CAST(l_quantity AS BIGINT) AS quantity FROM lineitem l JOIN items ON l_partkey = part_id)"
_REACH = f"reach AS (SELECT c_custkey AS client_id, c_mktsegment AS segment, CAST(coalesce((SELECT sum({_C.format('value')}) FROM events WHERE user_id = c_custkey), 0) AS BIGINT) AS reach_c, (SELECT count(*) FROM events WHERE user_id = c_custkey) AS n_events FROM customer)"
_SUBS = "subs AS (SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', {c})" for a, b, c in SUBSCRIPTIONS) + ") t(subscriber, topic, min_value))"
_FEED = f"WITH {_SUBS} SELECT subscriber, event_type, count(*) AS n FROM events, subs WHERE event_type = topic AND value >= min_value GROUP BY ALL"


def _at() -> str:
    from goldenrec.workload import sql as s

    return f"{s.W1}, hit AS (SELECT * FROM w WHERE status <> 'MERGED' AND valid_from <= DATE '{AT}' AND valid_to > DATE '{AT}'), cur AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY source_record_id ORDER BY revision DESC) AS r FROM hit) WHERE r = 1 AND status <> 'INACTIVE')"


def _profile(name: str, columns: str) -> list[str]:
    return [f"SELECT '{name}' AS table_name, '{c}' AS column_name, count(*) AS n_rows, CAST(count(*) - count({c}) AS BIGINT) AS n_nulls, count(DISTINCT {c}) AS n_distinct FROM {name}" for c in columns.split()]


ORACLES = {
    "uc5_account_view": "SELECT c_custkey AS client_id, c_name AS name, CAST(count(o_orderkey) AS INTEGER) AS n_orders, CAST(coalesce(sum(CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT)), 0) AS BIGINT) AS spent_c, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first_order, (SELECT count(*) FROM events WHERE user_id = c_custkey) AS n_events FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey, c_name",
    "uc1_standardise_parts": f"SELECT p_partkey AS part_id, colour, noun, brand_no, size_band FROM ({_STD})",
    "uc1_classify_parts": f"SELECT p_partkey AS part_id, p_type || '/' || p_brand || '/' || noun AS node_path FROM ({_STD})",
    "uc1_class_rollup": f"SELECT p_type, p_brand, noun, count(*) AS n, CAST(sum({_C.format('p_retailprice')}) AS BIGINT) AS sum_price_cents, CAST(3 - grouping(p_type) - grouping(p_brand) - grouping(noun) AS INTEGER) AS level_no FROM ({_STD}) GROUP BY ROLLUP (p_type, p_brand, noun)",
    "uc1_quality_report": "SELECT rule, severity, count(*) AS n_errors FROM (SELECT 'size in range' AS rule, 'error' AS severity FROM part WHERE p_size NOT BETWEEN 1 AND 40 UNION ALL SELECT 'price over 950', 'warning' FROM part WHERE p_retailprice <= 950 UNION ALL SELECT 'brand known', 'error' FROM part WHERE p_brand NOT IN ('Brand#1', 'Brand#2', 'Brand#3', 'Brand#4') UNION ALL SELECT 'two words', 'error' FROM part WHERE len(string_split(p_name, ' ')) <> 2) GROUP BY ALL",
    "uc2_product_tree": "SELECT p_type AS node_id, 1 AS depth, count(DISTINCT p_brand) + count(DISTINCT p_brand || '/' || p_name) AS n_below FROM part GROUP BY p_type UNION ALL SELECT p_type || '/' || p_brand, 2, count(DISTINCT p_name) FROM part GROUP BY p_type, p_brand UNION ALL SELECT DISTINCT p_type || '/' || p_brand || '/' || p_name, 3, 0 FROM part",
    "uc2_tree_financials": f"SELECT p_type, p_brand, p_name, CAST(sum({_C.format('l_extendedprice')}) AS BIGINT) AS revenue_cents, CAST(3 - grouping(p_type) - grouping(p_brand) - grouping(p_name) AS INTEGER) AS level_no FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ROLLUP (p_type, p_brand, p_name)",
    "uc2_segment_offers": f"SELECT c_mktsegment AS segment, p_type AS type, count(*) AS n, CAST(sum({_C.format('l_extendedprice')}) AS BIGINT) AS revenue_cents FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY CUBE (c_mktsegment, p_type)",
    "uc2_availability": f"WITH {_at()} SELECT p_partkey AS part_id, (SELECT count(*) FROM cur WHERE golden_id = p_partkey) AS n_offers, EXISTS (SELECT 1 FROM cur WHERE golden_id = p_partkey) AS available FROM part",
    "uc3_unified_items": f"WITH {_ITEMS} SELECT * FROM items",
    "uc3_contractor_services": f"WITH {_ITEMS}, {_LINES} SELECT l_suppkey AS supplier_id, item_id, CAST(min(l_shipdate) AS DATE) AS first_ship, CAST(max(l_shipdate) AS DATE) AS last_ship FROM il GROUP BY l_suppkey, item_id",
    "uc3_price_spread": f"WITH {_ITEMS}, {_LINES} SELECT item_id, min(unit_c) AS min_c, max(unit_c) AS max_c, max(unit_c) - min(unit_c) AS spread_c FROM il GROUP BY item_id HAVING min(unit_c) <> max(unit_c)",
    "uc3_total_savings": f"WITH {_ITEMS}, {_LINES}, m AS (SELECT *, min(unit_c) OVER (PARTITION BY item_id) AS lo FROM il) SELECT item_id, CAST(sum((unit_c - lo) * quantity) AS BIGINT) AS savings_c FROM m GROUP BY GROUPING SETS ((item_id), ())",
    "uc3_best_offer": f"WITH {_at()}, {_ITEMS} SELECT item_id, supplier_id, price_cents AS unit_c FROM (SELECT item_id, CAST(split_part(source_record_id, '-', 2) AS BIGINT) AS supplier_id, price_cents, row_number() OVER (PARTITION BY item_id ORDER BY price_cents, CAST(split_part(source_record_id, '-', 2) AS BIGINT)) AS k FROM cur JOIN items ON golden_id = part_id) WHERE k = 1",
    "uc3_subscription_feed": _FEED,
    "uc4_enriched_clients": f"WITH {_REACH} SELECT * FROM reach",
    "uc4_top_reach": f"WITH {_REACH} SELECT client_id, reach_c FROM reach ORDER BY reach_c DESC, client_id LIMIT 50",
    "uc4_segments": f"WITH {_REACH} SELECT client_id, segment, reach_c, CAST(ntile(4) OVER (PARTITION BY segment ORDER BY reach_c DESC, client_id) AS INTEGER) AS quartile FROM reach",
    "uc5_authorised_view": "SELECT c_custkey AS client_id, c_name AS name, n_name AS nation FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA'",
    "uc5_stream_feed": _FEED,
    "uc6_onboarding_checks": "SELECT c_custkey AS client_id, CAST(NOT regexp_matches(c_name, '^Customer#\\d{9}$') AS INTEGER) + CAST(c_acctbal < 0 AS INTEGER) + CAST(NOT EXISTS (SELECT 1 FROM nation WHERE n_nationkey = c_nationkey) AS INTEGER) + CAST((SELECT count(*) FROM orders WHERE o_custkey = c_custkey) < 5 AS INTEGER) AS n_errors FROM customer",
    "uc6_duplicate_clients": "SELECT left_id, c_custkey AS right_id FROM (SELECT c_custkey, min(c_custkey) OVER (PARTITION BY c_nationkey, c_mktsegment, CAST(floor(c_acctbal / 100) AS BIGINT)) AS left_id FROM customer) WHERE c_custkey <> left_id",
    "uc6_ultimate_parent": "SELECT c_custkey AS client_id, CAST(substr(CAST(c_custkey AS VARCHAR), 1, 1) AS BIGINT) AS root_id, CAST(length(CAST(c_custkey AS VARCHAR)) - 1 AS INTEGER) AS depth FROM customer",
    "uc6_cycle_time": "WITH s AS (SELECT ts, (SELECT min(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts > e.ts OR p.ts = e.ts AND p.event_id > e.event_id)) AS done FROM events e WHERE event_type = 'signup') SELECT CASE WHEN ts < TIMESTAMP '2024-01-16' THEN 'before' ELSE 'after' END AS cohort, count(*) AS n, CAST(floor(sum(date_diff('microsecond', ts, done)) / count(*)) AS BIGINT) AS avg_us FROM s WHERE done IS NOT NULL GROUP BY 1",
    "uc6_inventory": " UNION ALL ".join(_profile("customer", "c_custkey c_name c_nationkey c_acctbal c_mktsegment") + _profile("nation", "n_nationkey n_name n_regionkey") + _profile("region", "r_regionkey r_name") + _profile("supplier", "s_suppkey s_name s_nationkey s_acctbal") + _profile("part", "p_partkey p_name p_brand p_type p_size p_retailprice")),
    "measure_coverage": "SELECT count(DISTINCT l_partkey) AS golden_records, count(DISTINCT l_suppkey % 4) AS systems, count(DISTINCT (l_partkey, l_suppkey)) AS links, count(*) AS versions FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
}
