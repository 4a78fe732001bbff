"""Pieces of the DuckDB twins: the derived registries and the steps of resolution, written apart from the Spark plans."""

from __future__ import annotations

W1 = """w AS (
  SELECT l_partkey AS golden_id, l_partkey || '-' || l_suppkey AS source_record_id, 'S' || (l_suppkey % 4) AS source_system,
    CAST(row_number() OVER (PARTITION BY l_partkey, l_suppkey ORDER BY o_orderdate, l_orderkey, l_linenumber, l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax) AS INTEGER) AS revision,
    CAST(l_shipdate AS DATE) AS valid_from,
    CASE WHEN l_linestatus = 'O' AND l_linenumber = 1 THEN DATE '9999-12-31' ELSE CAST(l_shipdate AS DATE) + CAST(30 + 10 * l_quantity AS INTEGER) END AS valid_to,
    CAST(o_orderdate AS DATE) AS create_date,
    CASE WHEN l_linenumber = 7 THEN 'MERGED' WHEN l_returnflag = 'R' AND l_quantity <= 10 THEN 'INACTIVE' ELSE 'ACTIVE' END AS status,
    'load-' || year(o_orderdate) AS operation_id,
    CAST(floor(l_extendedprice / l_quantity * 100 + 0.5) AS BIGINT) AS price_cents,
    nullif(CAST(floor(l_discount * 100 + 0.5) AS BIGINT), 0) AS discount_pct,
    nullif(CAST(floor(l_tax * 100 + 0.5) AS BIGINT), 0) AS tax_pct
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey
)"""

W1B = """w AS (
  SELECT golden_id, golden_id || '-' || source_system AS source_record_id, source_system,
    CAST(row_number() OVER (PARTITION BY golden_id, source_system ORDER BY o_orderdate, l_orderkey, l_linenumber, l_suppkey, l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax) AS INTEGER) AS revision,
    valid_from, CASE WHEN l_linestatus = 'O' AND l_linenumber = 1 THEN DATE '9999-12-31' ELSE CAST(valid_from + INTERVAL 1 YEAR AS DATE) END AS valid_to,
    CAST(o_orderdate AS DATE) AS create_date,
    CASE WHEN l_linenumber = 7 THEN 'MERGED' WHEN l_returnflag = 'R' AND l_quantity <= 10 THEN 'INACTIVE' ELSE 'ACTIVE' END AS status,
    'load-' || year(o_orderdate) AS operation_id,
    CAST(floor(l_extendedprice / l_quantity * 100 + 0.5) AS BIGINT) AS price_cents,
    nullif(CAST(floor(l_discount * 100 + 0.5) AS BIGINT), 0) AS discount_pct,
    nullif(CAST(floor(l_tax * 100 + 0.5) AS BIGINT), 0) AS tax_pct
  FROM (SELECT *, l_partkey AS golden_id, 'S' || (l_suppkey % 4) AS source_system, CAST(date_trunc('quarter', CAST(l_shipdate AS DATE)) AS DATE) AS valid_from FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
)"""

W2 = """w AS (
  SELECT c_custkey AS golden_id, 'CRM-' || c_custkey AS source_record_id, 'CRM' AS source_system, 1 AS revision, DATE '1995-01-01' AS valid_from, DATE '9999-12-31' AS valid_to,
    DATE '1995-01-01' AS create_date, 'ACTIVE' AS status, 'load-crm' AS operation_id, c_mktsegment AS segment, CAST(floor(c_acctbal * 100 + 0.5) AS BIGINT) AS balance_cents,
    CAST(NULL AS VARCHAR) AS order_status, CAST(NULL AS BIGINT) AS value_cents
  FROM customer
  UNION ALL
  SELECT o_custkey, o_custkey || '-' || o_orderpriority, o_orderpriority, CAST(row_number() OVER (PARTITION BY o_custkey, o_orderpriority ORDER BY o_orderdate, o_orderkey) AS INTEGER),
    CAST(o_orderdate AS DATE), CASE WHEN o_orderstatus = 'O' THEN DATE '9999-12-31' ELSE CAST(o_orderdate AS DATE) + 365 END, CAST(o_orderdate AS DATE),
    CASE WHEN o_orderkey % 17 = 0 THEN 'INACTIVE' ELSE 'ACTIVE' END, 'load-' || year(o_orderdate), NULL, NULL, nullif(o_orderstatus, 'P'), CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT)
  FROM orders
)"""

CITY = """w AS (
  SELECT 'city1' AS golden_id, 'origin1' AS source_record_id, 'source1' AS source_system, * FROM (VALUES
    (1, DATE '1703-05-27', DATE '9999-12-31', DATE '2018-01-01', 'ACTIVE', 'Saint-Petersburg'),
    (2, DATE '1924-01-26', DATE '1991-09-06', DATE '2019-06-01', 'ACTIVE', 'Leningrad'),
    (3, DATE '1914-09-01', DATE '1924-01-26', DATE '2020-06-01', 'ACTIVE', 'Petrograd')) t(revision, valid_from, valid_to, create_date, status, city_name)
)"""

PERSON = """w AS (
  SELECT 'etalon1' AS golden_id, * FROM (VALUES
    ('origin1', 'source1', 1, DATE '2000-01-01', DATE '9999-12-31', DATE '2021-11-09', 'ACTIVE', 'John', 'Moscow', 1991),
    ('origin1', 'source1', 2, DATE '2000-01-01', DATE '9999-12-31', DATE '2021-11-10', 'ACTIVE', 'John', 'Saint-Petersburg', 1991),
    ('origin2', 'source2', 1, DATE '1989-01-01', DATE '2005-01-01', DATE '2021-11-08', 'ACTIVE', 'John', NULL, 1992),
    ('origin2', 'source2', 2, DATE '1989-01-01', DATE '2005-01-01', DATE '2021-11-11', 'ACTIVE', 'John', NULL, 1993)) t(source_record_id, source_system, revision, valid_from, valid_to, create_date, status, name, city, year_of_birth)
)"""

OFFER = ("price_cents", "discount_pct", "tax_pct")
CLIENT = ("segment", "balance_cents", "order_status", "value_cents")
PERSONAL = ("name", "city", "year_of_birth")


def steps(where: str = "TRUE", literal: bool = False, early: bool = False, source: str = "w") -> str:
    """CTEs ``live``, ``per``, ``cov`` and ``act``: what is known and not merged, periods, covered periods, newest live row a link.

    ``literal`` keeps one revision a link before periods are built; ``early`` drops tombstones before they can hide anything.
    """
    one = " QUALIFY row_number() OVER (PARTITION BY golden_id, source_record_id ORDER BY revision DESC) = 1" if literal else ""
    return f"""live AS (SELECT * FROM {source} WHERE status <> 'MERGED' AND ({where}){" AND status <> 'INACTIVE'" if early else ''}{one}),
ends AS (SELECT golden_id, valid_from AS d FROM live UNION SELECT golden_id, valid_to FROM live),
per AS (SELECT * FROM (SELECT golden_id, d AS lo, lead(d) OVER (PARTITION BY golden_id ORDER BY d) AS hi FROM ends) WHERE hi IS NOT NULL),
cov AS (SELECT v.*, p.lo, p.hi FROM live v JOIN per p ON v.golden_id = p.golden_id AND v.valid_from <= p.lo AND v.valid_to >= p.hi),
act AS (SELECT * FROM (SELECT *, max(revision) OVER (PARTITION BY golden_id, source_record_id, lo) AS top FROM cov) WHERE revision = top AND status <> 'INACTIVE')"""


def case(weights: dict[str, int]) -> str:
    return "CASE source_system " + " ".join(f"WHEN '{k}' THEN {v}" for k, v in weights.items()) + " ELSE 0 END" if weights else "0"


def by_record(weights: dict[str, int], attrs: tuple[str, ...], more: str = "", rows: str = "act") -> str:
    return f"""SELECT golden_id, {', '.join(attrs)}, lo AS valid_from, hi AS valid_to{more} FROM (
  SELECT *, row_number() OVER (PARTITION BY golden_id, lo ORDER BY {case(weights)} DESC, create_date DESC, revision DESC, source_system, source_record_id) AS r FROM {rows}) WHERE r = 1"""


def by_attribute(weights: dict[str, int], own: dict[str, dict[str, int]], attrs: tuple[str, ...], explain: bool = False, rows: str = "act") -> str:
    def first(a: str, what: str) -> str:
        return f"(array_agg({what} ORDER BY {case(weights | own.get(a, {}))} DESC, create_date DESC, revision DESC, source_system, source_record_id) FILTER (WHERE {a} IS NOT NULL))[1]"

    cols = [f"{first(a, a)} AS {a}" for a in attrs]
    if explain:
        cols += [f"{first(a, 'source_system')} AS {a}__source, {first(a, 'revision')} AS {a}__revision" for a in attrs]
    return f"SELECT golden_id, {', '.join(cols)}, lo AS valid_from, hi AS valid_to FROM {rows} GROUP BY golden_id, lo, hi"


def query(base: str, *ctes: str, body: str) -> str:
    return "WITH " + ",\n".join([base, *ctes]) + "\n" + body
