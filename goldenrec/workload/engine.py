"""Match engines and drafts, learned workflow steps, enrichment links, model drafts, schema matching, materialised timelines."""

from __future__ import annotations

from pyspark.sql import functions as F

from goldenrec.hub import governance as gv
from goldenrec.hub import pipeline as pl
from goldenrec.model import Attribute, Metamodel, RegistryDef, conform
from goldenrec.operators import lifecycle as lc
from goldenrec.operators import match as mt
from goldenrec.operators import resolve as rs
from goldenrec.operators import rules as ru
from goldenrec.operators import timeline as tl
from goldenrec.plans.storage import staging_path
from goldenrec.sources import adapters as ad
from goldenrec.sources import registries as reg
from goldenrec.sources.registries import table
from goldenrec.workload import sql as s


def _parts(spark, d):
    p = table(spark, d, "part")
    return mt.match_projection(p, "p_partkey", {"name": F.col("p_name"), "brand": F.col("p_brand"), "kind": F.col("p_type"), "size": F.col("p_size")})


def _features(pairs):
    same = lambda c: (F.col(c) == F.col(f"first_.{c}")).cast("double")
    return pairs.select(F.col("first_.record_id").alias("left_id"), F.col("record_id").alias("right_id"), same("brand").alias("same_brand"), same("kind").alias("same_kind"), F.abs(F.col("size") - F.col("first_.size")).cast("double").alias("size_gap"))


def _learned(spark, d):
    """A classifier of part pairs of one name, taught that equal brand and type make a duplicate."""
    p = _parts(spark, d)
    firsts = p.groupBy("name").agg(F.min(F.struct("record_id", "brand", "kind", "size")).alias("first_"))
    pairs = _features(p.join(firsts, "name").where("record_id <> first_.record_id"))
    model = mt.MatchModel(["same_brand", "same_kind", "size_gap"]).fit(pairs.withColumn("label", ((F.col("same_brand") == 1) & (F.col("same_kind") == 1)).cast("double")))
    return model, pairs


def match_engines(spark, d):
    """Links of parts by two engines at once: equality of name, brand and type, and the learned classifier within a name."""
    model, _ = _learned(spark, d)
    found = mt.run_engines(_parts(spark, d), mt.ExactEngine(("name", "brand", "kind")), mt.LearnedEngine(model, ("name",), _features))
    return found.select("left_id", "right_id", F.array_contains("rules", "exact").alias("is_exact"), F.array_contains("rules", "learned").alias("is_learned"))


_FIRSTS = "SELECT p_partkey, min(p_partkey) OVER (PARTITION BY p_name, p_brand, p_type) AS e, min(p_partkey) OVER (PARTITION BY p_name) AS f, first_value(p_brand) OVER (PARTITION BY p_name ORDER BY p_partkey) AS b, first_value(p_type) OVER (PARTITION BY p_name ORDER BY p_partkey) AS t, p_brand, p_type FROM part"
_ENGINES = f"""WITH k AS ({_FIRSTS}), x AS (SELECT e AS left_id, p_partkey AS right_id FROM k WHERE e <> p_partkey), y AS (SELECT f AS left_id, p_partkey AS right_id FROM k WHERE f <> p_partkey AND b = p_brand AND t = p_type)
SELECT left_id, right_id, bool_or(is_exact) AS is_exact, bool_or(NOT is_exact) AS is_learned FROM (SELECT *, TRUE AS is_exact FROM x UNION ALL SELECT *, FALSE FROM y) GROUP BY left_id, right_id"""


def match_drafts(spark, d):
    """Drafts of every thirtieth part, its name in capitals, against the parts there are."""
    p = _parts(spark, d)
    some = p.where("record_id % 30 = 0").withColumn("name", F.upper("name"))
    drafts = gv.drafts_of(some, "record_id", ["name", "brand", "kind"])
    return mt.match_drafts(p, drafts, ["name", "brand", "kind"], "name string, brand string, kind string", mt.normalised)


_NORM = "trim(regexp_replace(lower({}), '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'))"
_N = ", ".join(f"{_NORM.format(c)} AS {c}" for c in ("p_name", "p_brand", "p_type"))
_DRAFTS = f"WITH n AS (SELECT p_partkey, {_N} FROM part), g AS (SELECT p_name, p_brand, p_type, min(p_partkey) AS record_id, count(*) AS n_records FROM n GROUP BY ALL) SELECT 'draft-' || n.p_partkey AS draft_id, record_id, n_records FROM n JOIN g USING (p_name, p_brand, p_type) WHERE n.p_partkey % 30 = 0"


def workflow_learned(spark, d):
    """Proposed part duplicates that a learned step accepts or rejects: the states of the cases."""
    model, pairs = _learned(spark, d)
    flow = gv.Workflow("new", {("new", "propose"): "proposed", ("proposed", "accept"): "matched", ("proposed", "reject"): "closed", ("proposed", "review"): "waiting"})
    proposed = pairs.select("right_id", F.lit("propose").alias("event"), F.lit(1).alias("step"))
    decided = gv.Activity(model, sure=0.5).events(pairs, "right_id", "event", F.lit(2).alias("step"))
    return flow.advance(proposed.unionByName(decided), "right_id", "event", ["step"])


_LEARNED = f"WITH k AS ({_FIRSTS}) SELECT p_partkey AS right_id, CASE WHEN b = p_brand AND t = p_type THEN 'matched' ELSE 'closed' END AS state FROM k WHERE f <> p_partkey"


def lc_enrichment_links(spark, d):
    """Links and golden rows of every tenth part after enrichment found a tax rate for it, by which link won."""
    v = reg.offers(spark, d).drop("source_system", "golden_id")
    full = reg.offers(spark, d)
    store = lc.Store(reg.offer_headers(spark, d), reg.offer_links(full), full)
    ids = store.golden.where("golden_id % 10 = 0").select("golden_id", F.lit("1990-01-01").cast("date").alias("valid_from"), F.lit("9999-12-31").cast("date").alias("valid_to"), F.lit(99).cast("long").alias("tax_pct"))
    new = lc.enrich_links(store, ids, "enrich-1", "2001-01-01")
    rows = new.version.join(new.source_record.select("source_record_id", "is_enrichment"), "source_record_id")
    return rows.groupBy("is_enrichment").agg(F.count_distinct("source_record_id").alias("links"), F.count(F.lit(1)).alias("versions"), F.count_if(F.col("tax_pct") == 99).alias("found")).select("*", F.lit(len(v.columns)).alias("n_columns"))


_ENRICHED = s.query(s.W1, body="SELECT FALSE AS is_enrichment, count(DISTINCT source_record_id) AS links, count(*) AS versions, 0 AS found, 10 AS n_columns FROM w UNION ALL SELECT TRUE, count(*), count(*), count(*), 10 FROM (SELECT DISTINCT golden_id FROM w WHERE golden_id % 10 = 0)")


def draft_model(spark, d):
    """A model revision from drafts of a registry for each priority of orders, a sum of money for each year that has any.

    They change one registry, add others and drop one; all but the changed one are revised once the years from 1996 on are
    in. Drafts of the records of orders in progress lie among them and leave the model alone.
    """
    changed, dropped = "1-URGENT", "5-LOW"
    model = Metamodel((RegistryDef(changed, (Attribute("name"), Attribute("segment"))), RegistryDef(dropped, (Attribute("x"),))))
    orders = table(spark, d, "orders")
    year = F.year(F.col("o_orderdate").cast("date"))
    none = F.array().cast("array<string>")
    field = F.struct(F.concat(F.lit("value_"), year.cast("string")).alias("name"), F.lit("money").alias("kind"), F.lit(False).alias("required"), F.lit(False).alias("array"), none.alias("values"), none.alias("nested"))

    def payload(when):
        fields = F.array_sort(F.collect_set(F.when(when, field)))
        return F.when(F.col("o_orderpriority") == dropped, "null").otherwise(F.to_json(F.struct(F.col("o_orderpriority").alias("name"), F.lit("registry").alias("kind"), fields.alias("attributes"))))

    said = orders.where(F.col("o_orderpriority").isNotNull()).groupBy("o_orderpriority").agg(payload(year <= 1995).alias("early"), payload(year.isNotNull()).alias("late"))
    named = said.withColumn("draft_id", F.concat(F.lit("model-"), "o_orderpriority"))
    models = named.select("draft_id", F.lit("model").alias("target_kind"), F.col("o_orderpriority").alias("target_id"), F.lit(1).alias("revision"), F.col("early").alias("payload"), F.lit("OPEN").alias("status"))
    records = gv.drafts_of(orders.where("o_orderstatus = 'P'"), "o_orderkey", ["o_totalprice"])
    later = named.where(F.col("o_orderpriority") != changed).select("draft_id", F.col("late").alias("payload"))
    return gv.model_rows(spark, gv.publish_model(model, gv.draft_revise(models.unionByName(records), later)))


_MODEL = """WITH o AS (SELECT o_orderpriority AS p, year(CAST(o_orderdate AS DATE)) AS y FROM orders WHERE o_orderpriority IS NOT NULL)
SELECT DISTINCT 2 AS revision, p AS registry, 'value_' || y AS attribute, 'money' AS kind FROM o WHERE p <> '5-LOW' AND y IS NOT NULL AND (p <> '1-URGENT' OR y <= 1995)
UNION ALL SELECT CASE WHEN EXISTS (FROM o) THEN 2 ELSE 1 END, r, a, 'string' FROM (VALUES ('1-URGENT', 'name'), ('1-URGENT', 'segment'), ('5-LOW', 'x')) t(r, a) WHERE r NOT IN (SELECT p FROM o)"""


def dq_schema_match(spark, d):
    """The customer table's columns matched with the supplier table's."""
    return ru.match_schemas(table(spark, d, "customer"), table(spark, d, "supplier"))


_CUST, _SUPP = ("c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"), ("s_suppkey", "s_name", "s_nationkey", "s_acctbal")
_CELLS = lambda t, cols: " UNION ".join(f"SELECT '{c}' AS c, CAST({c} AS VARCHAR) AS v FROM {t}" for c in cols)
_SCHEMAS = f"""WITH a AS ({_CELLS('customer', _CUST)}), b AS ({_CELLS('supplier', _SUPP)}),
x AS (SELECT c, count(*) AS n FROM a GROUP BY c), y AS (SELECT c, count(*) AS n FROM b GROUP BY c), o AS (SELECT a.c AS l, b.c AS r, count(*) AS n FROM a JOIN b ON a.v = b.v GROUP BY ALL),
p AS (SELECT x.c AS l, y.c AS r, x.n AS nl, y.n AS nr, coalesce(o.n, 0) AS m, regexp_replace(x.c, '^[^_]*_', '') AS u, regexp_replace(y.c, '^[^_]*_', '') AS w FROM x CROSS JOIN y LEFT JOIN o ON o.l = x.c AND o.r = y.c),
q AS (SELECT l, r, round((m / (nl + nr - m) + 1 - levenshtein(u, w) / greatest(length(u), length(w))) / 2, 6) AS score FROM p)
SELECT l AS left_column, r AS right_column, score FROM q QUALIFY row_number() OVER (PARTITION BY l ORDER BY score DESC, r) = 1"""


def dq_complete_table(spark, d):
    """Orders whose priority was lost, completed from a second source."""
    o = table(spark, d, "orders").select("o_orderkey", "o_orderpriority", "o_custkey")
    lost = o.withColumn("o_orderpriority", F.when(F.pmod("o_orderkey", F.lit(4)) != 0, F.col("o_orderpriority")))
    return ru.complete_table(lost, o.where("o_orderkey % 8 = 0"), "o_orderkey", ["o_orderpriority"])


def dq_enum_lookup(spark, d):
    """Orders by the label of their status, one of whose codes the enumeration lacks."""
    codes = spark.createDataFrame([("F", "finished"), ("O", "open")], "code string, label string")
    return ru.enum_lookup(table(spark, d, "orders"), "o_orderstatus", codes, "status").groupBy("status", "status_known").agg(F.count(F.lit(1)).alias("n"))


def _suppliers(spark, d):
    """(part, system, supplier) with the newest shipping date; system R has nothing to say about every third part."""
    rows = table(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("golden_id"), F.col("l_returnflag").alias("source_system"), F.col("l_suppkey").alias("member")).agg(F.max(F.col("l_shipdate").cast("date")).alias("create_date"))
    empty = (F.col("source_system") == "R") & (F.pmod("golden_id", F.lit(3)) == 0)
    return rows.withColumn("member", F.when(~empty, F.col("member")))


def _set(how, weights):
    def run(spark, d):
        sets = rs.resolve_reference_set(_suppliers(spark, d), how, weights)
        return sets.select(F.col("golden_id").alias("part_id"), F.explode("members").alias("supplier_id"))

    return run


_SETS = """WITH w AS (SELECT l_partkey AS g, l_returnflag AS s, l_suppkey AS m, max(CAST(l_shipdate AS DATE)) AS c FROM lineitem GROUP BY ALL), e AS (SELECT g, s, c, CASE WHEN s = 'R' AND g % 3 = 0 THEN NULL ELSE m END AS m FROM w),
t AS (SELECT g, s FROM (SELECT g, s, max(c) AS c FROM e WHERE {0} GROUP BY g, s) QUALIFY row_number() OVER (PARTITION BY g ORDER BY {1} s) = 1) SELECT DISTINCT g AS part_id, m AS supplier_id FROM e JOIN t USING (g, s) WHERE m IS NOT NULL"""


def offer_refresh(spark, d):
    """Golden offers written at a date, then refreshed for the records that changed since; the whole is the state of today."""
    v, path = reg.offers(spark, d), staging_path(spark, "golden-offers")
    golden = lambda x: rs.resolve_by_record(x, reg.OFFER_WEIGHTS)
    rs.materialize_golden(golden(v.where("create_date <= DATE '1996-06-30'")), path, 8)
    rs.refresh_golden(spark, v, v.where("create_date > DATE '1996-06-30'").select("golden_id").distinct(), path, golden, 8)
    return spark.read.parquet(path).drop("shard")


def lc_purge(spark, d):
    """Rows left in the store's three tables after every ninth record was purged."""
    v = reg.offers(spark, d)
    store = lc.Store(reg.offer_headers(spark, d), reg.offer_links(v), v)
    left = lc.purge(store, store.golden.where("golden_id % 9 = 0").select("golden_id"), "administrator")
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("part"), "n")
    return count(left.golden, "golden").unionByName(count(left.source_record, "source_record")).unionByName(count(left.version, "version"))


def offer_source_policy(spark, d):
    """Offers under a policy that names S1 their system of record."""
    return rs.SourcePolicy({"offer": "S1"}, reg.OFFER_WEIGHTS).resolve("offer", reg.offers(spark, d))


def src_delivery(spark, d):
    """Rich clients delivered to a consumer as JSON files, moved to its columnar store and read there."""
    base = staging_path(spark, "delivery")
    c = table(spark, d, "customer").where("c_acctbal > 5000")
    sent, kept = ad.FileAdapter(f"{base}/json", "json"), ad.FileAdapter(f"{base}/orc", "orc", partition_by=("c_mktsegment",))
    ad.deliver(c, sent, "clients", ["c_custkey", "c_name", "c_mktsegment"])
    ad.move(spark, sent, kept, ["clients"], {"clients": c.select("c_custkey", "c_name", "c_mktsegment").schema})
    return kept.read(spark, "clients").select("c_custkey", "c_name", F.col("c_mktsegment").cast("string").alias("c_mktsegment"))


def pipe_job(spark, d):
    """A job of a model step, a sub-pipeline and a user's rule, run into a store; its log and what the model became."""
    model = pl.ModelStep(lambda m: m.evolve(RegistryDef("rich", (Attribute("client_id", "long"),))), Metamodel())
    rule = ru.register_rule("well off", lambda c: c >= 500_000)
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("client_id"), reg.cents(F.col("c_acctbal")).alias("balance_c"))
    inner = pl.Pipeline((pl.Apply(lambda df: df.where(ru.user_rule("well off")(F.col("balance_c")))),))
    job, store = pl.Job("select-rich", pl.Pipeline((model, pl.Call(inner), pl.ForEachRecord({"band": F.floor(F.col("balance_c") / 100_000)})))), ad.FileAdapter(staging_path(spark, "job"))
    operation = job.run(c, lambda df: store.write(df, "rich"))
    logged = job.operation_log(spark).select("operation_id", "kind", "actor")
    return store.read(spark, "rich").groupBy("band").agg(F.count(F.lit(1)).alias("n")).withColumns({"operation_id": F.lit(operation), "model_revision": F.lit(model.model.revision)}).join(logged, "operation_id")


def model_conform(spark, d):
    """What of the customers breaks a model with a required number, an enumeration and a date that isn't there."""
    client = RegistryDef("client", (Attribute("c_custkey", "long", required=True), Attribute("c_mktsegment", "enum", values=("BUILDING", "MACHINERY")), Attribute("c_name", "long"), Attribute("since", "date", required=True)))
    return conform(table(spark, d, "customer"), client).select(F.explode("violations").alias("violation")).groupBy("violation").agg(F.count(F.lit(1)).alias("n"))


def offer_arbitrary_first(spark, d):
    """The floor's periods, whichever rows it took: as many as resolution has, each value one that some system gave."""
    v = reg.offers(spark, d)
    some = rs.arbitrary_first(v)
    said = tl.overlaid(v).groupBy("golden_id", F.col("period_from").alias("valid_from")).agg(F.collect_set("price_cents").alias("prices"))
    odd = ~F.coalesce(F.array_contains("prices", F.col("price_cents")), F.lit(True))
    return some.join(said, ["golden_id", "valid_from"]).agg(F.count(F.lit(1)).alias("periods"), F.count_if(odd).alias("made_up"))


_GOLDEN = s.query(s.W1, s.steps(), body=s.by_record(reg.OFFER_WEIGHTS, s.OFFER))
_ALL = {
    "src_delivery": (src_delivery, "SELECT c_custkey, c_name, c_mktsegment FROM customer WHERE c_acctbal > 5000"),
    "pipe_job": (pipe_job, "SELECT 'select-rich-1' AS operation_id, 'select-rich' AS kind, 'system' AS actor, CAST(floor(b / 100000) AS BIGINT) AS band, count(*) AS n, 2 AS model_revision FROM (SELECT CAST(floor(c_acctbal * 100 + 0.5) AS BIGINT) AS b FROM customer) WHERE b >= 500000 GROUP BY floor(b / 100000)"),
    "model_conform": (model_conform, "SELECT violation, count(*) AS n FROM (SELECT unnest(['c_name: type', 'since: required', CASE WHEN c_mktsegment NOT IN ('BUILDING', 'MACHINERY') THEN 'c_mktsegment: enum' END]) AS violation FROM customer) WHERE violation IS NOT NULL GROUP BY violation"),
    "offer_arbitrary_first": (offer_arbitrary_first, s.query(s.W1, s.steps(), body="SELECT count(*) AS periods, 0 AS made_up FROM (SELECT DISTINCT golden_id, lo FROM act)")),
    "match_engines": (match_engines, _ENGINES),
    "match_drafts": (match_drafts, _DRAFTS),
    "workflow_learned": (workflow_learned, _LEARNED),
    "lc_enrichment_links": (lc_enrichment_links, _ENRICHED),
    "draft_model": (draft_model, _MODEL),
    "dq_schema_match": (dq_schema_match, _SCHEMAS),
    "dq_complete_table": (dq_complete_table, "SELECT o_orderkey, CASE WHEN o_orderkey % 4 <> 0 OR o_orderkey % 8 = 0 THEN o_orderpriority END AS o_orderpriority, o_custkey FROM orders"),
    "dq_enum_lookup": (dq_enum_lookup, "SELECT CASE o_orderstatus WHEN 'F' THEN 'finished' WHEN 'O' THEN 'open' END AS status, o_orderstatus IN ('F', 'O') AS status_known, count(*) AS n FROM orders GROUP BY ALL"),
    "ref_set_attribute": (_set("attribute", {"R": 3}), _SETS.format("m IS NOT NULL", "CASE s WHEN 'R' THEN 3 ELSE 0 END DESC, c DESC,")),
    "ref_set_record_empty": (_set("record", {"R": 3}), _SETS.format("TRUE", "CASE s WHEN 'R' THEN 3 ELSE 0 END DESC,")),
    "offer_refresh": (offer_refresh, _GOLDEN),
    "lc_purge": (lc_purge, s.query(s.W1, body="SELECT 'golden' AS part, count(DISTINCT golden_id) AS n FROM w WHERE golden_id % 9 <> 0 UNION ALL SELECT 'source_record', count(DISTINCT source_record_id) FROM w WHERE golden_id % 9 <> 0 UNION ALL SELECT 'version', count(*) FROM w WHERE golden_id % 9 <> 0")),
    "offer_source_policy": (offer_source_policy, s.query(s.W1, s.steps("source_system = 'S1'"), body=s.by_record({}, s.OFFER))),
}
QUERIES = {k: f for k, (f, _) in _ALL.items()}
ORACLES = {k: q for k, (_, q) in _ALL.items()}
