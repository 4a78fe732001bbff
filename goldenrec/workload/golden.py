"""Worked examples, offers, dense offers and clients: timelines, golden records, baselines and point queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from goldenrec.operators import resolve as rs
from goldenrec.operators import timeline as tl
from goldenrec.sources import registries as reg
from goldenrec.workload import sql as s

TAU, KAPPA = "1998-06-30", "1999-12-31"
KNOWN = f"create_date <= DATE '{KAPPA}'"

_offer = lambda spark, d: reg.offers(spark, d)
_client = lambda spark, d: reg.clients(spark, d)
_dense = lambda spark, d: reg.offers(spark, d, dense=True)

_T = "SELECT golden_id, source_record_id, lo AS period_from, hi AS period_to, revision, create_date, {attrs} FROM act"


def _timeline_sql(base: str, attrs: tuple[str, ...], where: str = "TRUE", literal: bool = False, early: bool = False) -> str:
    return s.query(base, s.steps(where, literal, early), body=_T.format(attrs=", ".join(attrs)))


def _record(base: str, weights: dict, attrs: tuple[str, ...], where: str = "TRUE", literal: bool = False, more: str = "") -> str:
    return s.query(base, s.steps(where, literal), body=s.by_record(weights, attrs, more))


def _attribute(base: str, weights: dict, own: dict, attrs: tuple[str, ...], where: str = "TRUE", explain: bool = False) -> str:
    return s.query(base, s.steps(where), body=s.by_attribute(weights, own, attrs, explain))


def _point(base: str, attrs: tuple[str, ...], body, tau: str = TAU, kappa: str = KAPPA) -> str:
    """The state at an instant without building periods: rows that cover it, the newest a link."""
    hit = f"""hit AS (SELECT * FROM w WHERE status <> 'MERGED' AND create_date <= DATE '{kappa}' AND valid_from <= DATE '{tau}' AND valid_to > DATE '{tau}'),
act AS (SELECT *, DATE '{tau}' AS lo, DATE '{tau}' AS hi FROM hit h WHERE revision = (SELECT max(revision) FROM hit i WHERE i.golden_id = h.golden_id AND i.source_record_id = h.source_record_id) AND status <> 'INACTIVE')"""
    return s.query(base, hit, body=f"SELECT golden_id, {', '.join(attrs)} FROM ({body})")


def ex_city_probe(spark, d):
    """Every hundredth client at one day, as known at two dates."""
    ids = reg.table(spark, d, "customer").where("c_custkey % 100 = 0")
    probes = ids.select(F.col("c_custkey").alias("golden_id"), F.lit(TAU).cast("date").alias("tau"), F.explode(F.array(F.lit("1997-12-31").cast("date"), F.lit(KAPPA).cast("date"))).alias("kappa"))
    return tl.as_of_many(_client(spark, d), probes).select("golden_id", "tau", "kappa", "source_record_id", "revision")


def _person_rows(spark, d):
    return tl.latest_versions(tl.live(_client(spark, d)), tl.PER_RECORD)


def ex_person_latest(spark, d):
    return _person_rows(spark, d).select("source_record_id", "revision", *s.CLIENT)


def ex_person_periods(spark, d):
    return tl.elementary_periods(_person_rows(spark, d))


def ex_person_sliced(spark, d):
    rows = _person_rows(spark, d)
    return tl.slice_versions(rows, tl.elementary_periods(rows)).select("source_record_id", "period_from", "period_to", *s.CLIENT)


def offer_record(spark, d, **options):
    return rs.resolve_by_record(_offer(spark, d), reg.OFFER_WEIGHTS, **options)


def offer_attribute(spark, d, **options):
    return rs.resolve_by_attribute(_offer(spark, d), reg.OFFER_TAX_WEIGHTS, reg.OFFER_WEIGHTS, **options)


def dense_tombstone_ablation(spark, d):
    """Rows of the overlay by the time at which tombstones are dropped: after they have hidden older rows, or (wrongly) before."""
    v = _dense(spark, d)
    right = tl.overlaid(v).agg(F.count(F.lit(1)).alias("n")).select(F.lit("after ranking").alias("dropped"), "n")
    wrong = tl.overlaid(v.where("status <> 'INACTIVE'")).agg(F.count(F.lit(1)).alias("n")).select(F.lit("before ranking").alias("dropped"), "n")
    return right.unionByName(wrong)


def client_history(spark, d):
    from pyspark.sql import Window

    w = Window.partitionBy("golden_id", "source_record_id").orderBy("revision")
    v = reg.clients(spark, d)
    return v.select("golden_id", "source_record_id", "revision", "create_date", "status", "value_cents", F.lag("status").over(w).alias("prev_status"), F.lag("value_cents").over(w).alias("prev_value_cents"))


def client_attribute(spark, d, **options):
    return rs.resolve_by_attribute(reg.clients(spark, d), reg.CLIENT_ATTRIBUTE_WEIGHTS, reg.CLIENT_WEIGHTS, **options)


def client_timeline_diff(spark, d):
    return tl.timeline_diff(client_attribute(spark, d, kappa="1998-01-01"), client_attribute(spark, d, kappa="2000-01-01"), ["golden_id"])


def _diff_sql() -> str:
    def side(year: int, n: int) -> str:
        steps = s.steps(f"create_date <= DATE '{year}-01-01'")
        for name in ("live", "ends", "per", "cov", "act"):
            steps = steps.replace(f"{name} AS (", f"{name}{n} AS (").replace(f"FROM {name} ", f"FROM {name}{n} ").replace(f"FROM {name})", f"FROM {name}{n})").replace(f"JOIN {name} ", f"JOIN {name}{n} ").replace(f"FROM {name} UNION", f"FROM {name}{n} UNION")
        return steps + f",\ng{n} AS ({s.by_attribute(reg.CLIENT_WEIGHTS, reg.CLIENT_ATTRIBUTE_WEIGHTS, s.CLIENT, rows=f'act{n}')})"

    row = "(x.segment, x.balance_cents, x.order_status, x.value_cents) IS DISTINCT FROM (y.segment, y.balance_cents, y.order_status, y.value_cents)"
    return s.query(s.W2, side(1998, 1), side(2000, 2), body=f"""SELECT coalesce(x.golden_id, y.golden_id) AS golden_id, coalesce(x.valid_from, y.valid_from) AS valid_from, coalesce(x.valid_to, y.valid_to) AS valid_to,
  CASE WHEN x.golden_id IS NULL THEN 'added' WHEN y.golden_id IS NULL THEN 'removed' ELSE 'changed' END AS change
FROM g1 x FULL OUTER JOIN g2 y ON x.golden_id = y.golden_id AND x.valid_from = y.valid_from AND x.valid_to = y.valid_to
WHERE x.golden_id IS NULL OR y.golden_id IS NULL OR {row}""")


_MAJORITY = s.query(
    s.W1,
    s.steps(),
    *[f"m_{a} AS (SELECT golden_id, lo, {a} FROM (SELECT golden_id, lo, {a}, row_number() OVER (PARTITION BY golden_id, lo ORDER BY count(*) DESC, {a}) AS r FROM act WHERE {a} IS NOT NULL GROUP BY golden_id, lo, {a}) WHERE r = 1)" for a in s.OFFER],
    body="SELECT k.golden_id, " + ", ".join(f"m_{a}.{a}" for a in s.OFFER) + ", k.lo AS valid_from, k.hi AS valid_to FROM (SELECT DISTINCT golden_id, lo, hi FROM act) k " + " ".join(f"LEFT JOIN m_{a} ON m_{a}.golden_id = k.golden_id AND m_{a}.lo = k.lo" for a in s.OFFER),
)

_COALESCED = s.query(
    s.W1,
    s.steps(),
    f"g AS ({s.by_record(reg.OFFER_WEIGHTS, s.OFFER)})",
    "f AS (SELECT *, CASE WHEN lag(valid_to) OVER o = valid_from AND lag(price_cents) OVER o IS NOT DISTINCT FROM price_cents AND lag(discount_pct) OVER o IS NOT DISTINCT FROM discount_pct AND lag(tax_pct) OVER o IS NOT DISTINCT FROM tax_pct THEN 0 ELSE 1 END AS b FROM g WINDOW o AS (PARTITION BY golden_id ORDER BY valid_from))",
    "i AS (SELECT *, sum(b) OVER (PARTITION BY golden_id ORDER BY valid_from) AS island FROM f)",
    body="SELECT golden_id, min(price_cents) AS price_cents, min(discount_pct) AS discount_pct, min(tax_pct) AS tax_pct, min(valid_from) AS valid_from, max(valid_to) AS valid_to FROM i GROUP BY golden_id, island",
)

_STATS = s.query(
    s.W1,
    s.steps(),
    f"r AS ({s.by_record(reg.OFFER_WEIGHTS, s.OFFER)})",
    f"a AS ({s.by_attribute(reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER)})",
    body="SELECT count(*) AS periods, "
    + ", ".join(f"sum(CAST(r.{c} IS NULL AS BIGINT))::BIGINT AS record_nulls_{c}, sum(CAST(a.{c} IS NULL AS BIGINT))::BIGINT AS attribute_nulls_{c}, sum(CAST(r.{c} IS DISTINCT FROM a.{c} AS BIGINT))::BIGINT AS differ_{c}" for c in s.OFFER)
    + ", (SELECT count(*) FROM (SELECT golden_id, lo FROM act GROUP BY golden_id, lo HAVING count(DISTINCT source_system) > 1)) AS contested FROM r JOIN a ON r.golden_id = a.golden_id AND r.valid_from = a.valid_from",
)

def updated_offers(spark, d):
    """Offers with a date of update up to 49 days after creation; every seventh was never updated."""
    late = F.date_add("create_date", F.pmod("price_cents", F.lit(50)).cast("int"))
    return _offer(spark, d).withColumn("update_date", F.when(F.pmod("price_cents", F.lit(7)) != 0, late))


_UPDATED = s.W1.removesuffix(")").replace("w AS (", "w0 AS (") + "),\nw AS (SELECT *, coalesce(CASE WHEN price_cents % 7 <> 0 THEN create_date + CAST(price_cents % 50 AS INTEGER) END, create_date) AS update_date FROM w0)"
_W3 = "w AS (SELECT user_id AS golden_id, user_id || '-' || event_type AS source_record_id, event_type AS source_system, event_id AS revision, CAST(ts AS DATE) AS valid_from, CAST(ts AS DATE) + 7 AS valid_to, ts AS create_date, 'ACTIVE' AS status, CAST(floor(value * 100 + 0.5) AS BIGINT) AS value_cents, CASE WHEN CAST(json_extract(props, '$.k') AS BIGINT) % 10 <> 0 THEN CAST(json_extract(props, '$.k') AS BIGINT) END AS k FROM events)"
NOON, DAY = "2024-01-15 12:00:00", "2024-01-15"


def _activity(spark, d):
    return reg.activity(reg.table(spark, d, "events"))


def _checked(spark, d):
    """Clients some of whose versions are broken: an empty period, a null end, a status that no one knows."""
    v, id_ = reg.clients(spark, d), F.col("golden_id")
    stop = F.when(F.pmod(id_, F.lit(50)) == 0, F.col("valid_from")).when(F.pmod(id_, F.lit(70)) != 0, F.col("valid_to"))
    return tl.check_timeline(v.withColumns({"valid_to": stop, "status": F.when(F.pmod(id_, F.lit(90)) == 0, "LOST").otherwise(F.col("status"))}))


_CHECKED = s.query(s.W2, body=" UNION ALL ".join(f"SELECT golden_id, source_record_id, revision, '{what}' AS violation FROM w WHERE {when}" for what, when in (("empty period", "golden_id % 50 = 0"), ("null end", "golden_id % 50 <> 0 AND golden_id % 70 = 0"), ("unknown status", "golden_id % 90 = 0"))))

QUERIES = {
    "offer_update_recency": lambda p, d: rs.resolve_by_attribute(updated_offers(p, d), reg.OFFER_TAX_WEIGHTS),
    "activity_attribute": lambda p, d: rs.resolve_by_attribute(_activity(p, d)),
    "activity_known_at": lambda p, d: tl.timeline(_activity(p, d), NOON),
    "activity_known_by_day": lambda p, d: tl.timeline(_activity(p, d), DAY),
    "client_version_at": lambda p, d: tl.version_at(reg.clients(p, d), kappa="1998-01-01").select("golden_id", "source_record_id", "revision", "status"),
    "client_second_revision": lambda p, d: tl.version_at(reg.clients(p, d), revision=2).select("golden_id", "source_record_id", "value_cents"),
    "client_check_timeline": _checked,
    "ex_city_timeline": lambda p, d: tl.timeline(_client(p, d)),
    "ex_city_timeline_2018": lambda p, d: tl.timeline(_client(p, d), "1996-06-01"),
    "ex_city_timeline_2019": lambda p, d: tl.timeline(_client(p, d), "1997-12-31"),
    "ex_city_timeline_literal": lambda p, d: tl.timeline(_client(p, d), latest=tl.PER_RECORD),
    "ex_city_probe": ex_city_probe,
    "ex_person_latest": ex_person_latest,
    "ex_person_periods": ex_person_periods,
    "ex_person_sliced": ex_person_sliced,
    "ex_person_record": lambda p, d: rs.resolve_by_record(_client(p, d), reg.CLIENT_WEIGHTS, kappa=KAPPA),
    "ex_person_attribute": lambda p, d: rs.resolve_by_attribute(_client(p, d), reg.CLIENT_ATTRIBUTE_WEIGHTS, reg.CLIENT_WEIGHTS, kappa=KAPPA),
    "dense_timeline": lambda p, d: tl.timeline(_dense(p, d)),
    "dense_golden_record": lambda p, d: rs.resolve_by_record(_dense(p, d), reg.OFFER_WEIGHTS),
    "dense_golden_attribute": lambda p, d: rs.resolve_by_attribute(_dense(p, d), reg.OFFER_TAX_WEIGHTS, reg.OFFER_WEIGHTS),
    "dense_latest_literal": lambda p, d: tl.timeline(_dense(p, d), latest=tl.PER_RECORD),
    "dense_tombstone_ablation": dense_tombstone_ablation,
    "offer_timeline": lambda p, d: tl.timeline(_offer(p, d)),
    "offer_golden_record": offer_record,
    "offer_golden_attribute": offer_attribute,
    "offer_as_of": lambda p, d: rs.golden_as_of(_offer(p, d), TAU, KAPPA, "record", reg.OFFER_WEIGHTS),
    "offer_as_of_attribute": lambda p, d: rs.golden_as_of(_offer(p, d), TAU, KAPPA, "attribute", reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS),
    "offer_conflicts": lambda p, d: rs.conflicts(_offer(p, d), "price_cents"),
    "offer_explain": lambda p, d: offer_attribute(p, d, explain=True),
    "offer_explain_record": lambda p, d: offer_record(p, d, explain=True),
    "offer_coalesced": lambda p, d: offer_record(p, d, coalesce=True),
    "offer_latest_literal": lambda p, d: offer_record(p, d, latest=tl.PER_RECORD),
    "offer_sor_only": lambda p, d: rs.sor_only(_offer(p, d), "S0"),
    "offer_latest_wins": lambda p, d: rs.latest_wins(_offer(p, d)),
    "offer_majority": lambda p, d: rs.majority(_offer(p, d)),
    "offer_null_is_value": lambda p, d: offer_attribute(p, d, null_is_value=True),
    "offer_in_python": lambda p, d: rs.resolve_in_python(_offer(p, d), reg.OFFER_WEIGHTS),
    "offer_stats": lambda p, d: rs.resolution_stats(_offer(p, d), reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS),
    "client_golden_record": lambda p, d: rs.resolve_by_record(reg.clients(p, d), reg.CLIENT_WEIGHTS),
    "client_golden_attribute": client_attribute,
    "client_as_of": lambda p, d: rs.golden_as_of(reg.clients(p, d), TAU, KAPPA, "attribute", reg.CLIENT_WEIGHTS, reg.CLIENT_ATTRIBUTE_WEIGHTS),
    "client_history": client_history,
    "client_timeline_diff": client_timeline_diff,
}

_NULL_VALUE = s.query(s.W1, s.steps(), body=s.by_attribute(reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER).replace("price_cents IS NOT NULL", "TRUE").replace("discount_pct IS NOT NULL", "TRUE").replace("tax_pct IS NOT NULL", "TRUE"))

ORACLES = {
    "offer_update_recency": s.query(_UPDATED, s.steps(), body=s.by_attribute({}, reg.OFFER_TAX_WEIGHTS, s.OFFER).replace("create_date DESC", "update_date DESC")),
    "activity_attribute": s.query(_W3, s.steps(), body=s.by_attribute({}, {}, ("value_cents", "k"))),
    "activity_known_at": _timeline_sql(_W3, ("value_cents", "k"), f"create_date <= TIMESTAMP '{NOON}'"),
    "activity_known_by_day": _timeline_sql(_W3, ("value_cents", "k"), f"CAST(create_date AS DATE) <= DATE '{DAY}'"),
    "client_version_at": s.query(s.W2, body="SELECT golden_id, source_record_id, revision, status FROM w WHERE create_date <= DATE '1998-01-01' QUALIFY row_number() OVER (PARTITION BY golden_id, source_record_id ORDER BY revision DESC) = 1"),
    "client_second_revision": s.query(s.W2, body="SELECT golden_id, source_record_id, value_cents FROM w WHERE revision = 2"),
    "client_check_timeline": _CHECKED,
    "ex_city_timeline": _timeline_sql(s.W2, s.CLIENT),
    "ex_city_timeline_2018": _timeline_sql(s.W2, s.CLIENT, "create_date <= DATE '1996-06-01'"),
    "ex_city_timeline_2019": _timeline_sql(s.W2, s.CLIENT, "create_date <= DATE '1997-12-31'"),
    "ex_city_timeline_literal": _timeline_sql(s.W2, s.CLIENT, literal=True),
    "ex_city_probe": s.query(s.W2, f"p AS (SELECT c_custkey AS id, DATE '{TAU}' AS tau, kappa FROM customer, (VALUES (DATE '1997-12-31'), (DATE '{KAPPA}')) k(kappa) WHERE c_custkey % 100 = 0)", body="SELECT golden_id, tau, kappa, source_record_id, revision FROM (SELECT *, row_number() OVER (PARTITION BY golden_id, source_record_id, kappa ORDER BY revision DESC) AS r FROM w JOIN p ON golden_id = id WHERE status <> 'MERGED' AND valid_from <= tau AND valid_to > tau AND create_date <= kappa) WHERE r = 1 AND status <> 'INACTIVE'"),
    "ex_person_latest": s.query(s.W2, s.steps(literal=True), body="SELECT source_record_id, revision, segment, balance_cents, order_status, value_cents FROM live"),
    "ex_person_periods": s.query(s.W2, s.steps(literal=True), body="SELECT golden_id, lo AS period_from, hi AS period_to FROM per"),
    "ex_person_sliced": s.query(s.W2, s.steps(literal=True), body="SELECT source_record_id, lo AS period_from, hi AS period_to, segment, balance_cents, order_status, value_cents FROM cov"),
    "ex_person_record": _record(s.W2, reg.CLIENT_WEIGHTS, s.CLIENT, KNOWN),
    "ex_person_attribute": _attribute(s.W2, reg.CLIENT_WEIGHTS, reg.CLIENT_ATTRIBUTE_WEIGHTS, s.CLIENT, KNOWN),
    "dense_timeline": _timeline_sql(s.W1B, s.OFFER),
    "dense_golden_record": _record(s.W1B, reg.OFFER_WEIGHTS, s.OFFER),
    "dense_golden_attribute": _attribute(s.W1B, reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER),
    "dense_latest_literal": _timeline_sql(s.W1B, s.OFFER, literal=True),
    "dense_tombstone_ablation": f"SELECT 'after ranking' AS dropped, (SELECT count(*) FROM ({_timeline_sql(s.W1B, s.OFFER)})) AS n UNION ALL SELECT 'before ranking', (SELECT count(*) FROM ({_timeline_sql(s.W1B, s.OFFER, early=True)}))",
    "offer_timeline": _timeline_sql(s.W1, s.OFFER),
    "offer_golden_record": _record(s.W1, reg.OFFER_WEIGHTS, s.OFFER),
    "offer_golden_attribute": _attribute(s.W1, reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER),
    "offer_as_of": _point(s.W1, s.OFFER, s.by_record(reg.OFFER_WEIGHTS, s.OFFER)),
    "offer_as_of_attribute": _point(s.W1, s.OFFER, s.by_attribute(reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER)),
    "offer_conflicts": s.query(s.W1, s.steps(), body="SELECT golden_id, lo AS valid_from, hi AS valid_to, CAST(count(DISTINCT source_system) AS INTEGER) AS n_systems, CAST(count(DISTINCT price_cents) AS INTEGER) AS n_values FROM act GROUP BY golden_id, lo, hi HAVING count(DISTINCT source_system) > 1 AND count(DISTINCT price_cents) > 1"),
    "offer_explain": _attribute(s.W1, reg.OFFER_WEIGHTS, reg.OFFER_TAX_WEIGHTS, s.OFFER, explain=True),
    "offer_explain_record": _record(s.W1, reg.OFFER_WEIGHTS, s.OFFER, more=", source_system AS won_source, source_record_id AS won_link, revision AS won_revision"),
    "offer_coalesced": _COALESCED,
    "offer_latest_literal": _record(s.W1, reg.OFFER_WEIGHTS, s.OFFER, literal=True),
    "offer_sor_only": _record(s.W1, {}, s.OFFER, "source_system = 'S0'"),
    "offer_latest_wins": _record(s.W1, {}, s.OFFER),
    "offer_majority": _MAJORITY,
    "offer_null_is_value": _NULL_VALUE,
    "offer_in_python": _record(s.W1, reg.OFFER_WEIGHTS, s.OFFER),
    "offer_stats": _STATS,
    "client_golden_record": _record(s.W2, reg.CLIENT_WEIGHTS, s.CLIENT),
    "client_golden_attribute": _attribute(s.W2, reg.CLIENT_WEIGHTS, reg.CLIENT_ATTRIBUTE_WEIGHTS, s.CLIENT),
    "client_as_of": _point(s.W2, s.CLIENT, s.by_attribute(reg.CLIENT_WEIGHTS, reg.CLIENT_ATTRIBUTE_WEIGHTS, s.CLIENT)),
    "client_history": s.query(s.W2, body="SELECT golden_id, source_record_id, revision, create_date, status, value_cents, lag(status) OVER o AS prev_status, lag(value_cents) OVER o AS prev_value_cents FROM w WINDOW o AS (PARTITION BY golden_id, source_record_id ORDER BY revision)"),
    "client_timeline_diff": _diff_sql(),
}
