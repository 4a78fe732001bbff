"""Version registries: the worked examples as literals, and registries derived from the given tables."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.model import ACTIVE, INACTIVE, MERGED, OPEN_END

OFFER_WEIGHTS = {"S0": 40, "S1": 30, "S2": 20, "S3": 10}
OFFER_TAX_WEIGHTS = {"tax_pct": {"S0": 10, "S1": 20, "S2": 30, "S3": 40}}
CLIENT_WEIGHTS = {"1-URGENT": 50, "2-HIGH": 40, "3-MEDIUM": 30, "4-NOT SPECIFIED": 20, "5-LOW": 10, "CRM": 60}
CLIENT_ATTRIBUTE_WEIGHTS = {"segment": {"CRM": 100}, "balance_cents": {"CRM": 100}}
PERSON_WEIGHTS = {"source1": 50, "source2": 100}
PERSON_ATTRIBUTE_WEIGHTS = {"year_of_birth": {"source1": 100, "source2": 50}}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(x: Column) -> Column:
    return F.floor(x * 100 + 0.5).cast("long")


def city(spark: SparkSession) -> DataFrame:
    """The history of one city's name, fixed values of a worked example."""
    rows = [
        ("city1", "origin1", "source1", 1, "1703-05-27", OPEN_END, "2018-01-01", ACTIVE, "Saint-Petersburg"),
        ("city1", "origin1", "source1", 2, "1924-01-26", "1991-09-06", "2019-06-01", ACTIVE, "Leningrad"),
        ("city1", "origin1", "source1", 3, "1914-09-01", "1924-01-26", "2020-06-01", ACTIVE, "Petrograd"),
    ]
    return _literal(spark, rows, "city_name string")


def person(spark: SparkSession) -> DataFrame:
    """Two systems' records of one person, fixed values of a worked example."""
    rows = [
        ("etalon1", "origin1", "source1", 1, "2000-01-01", OPEN_END, "2021-11-09", ACTIVE, "John", "Moscow", 1991),
        ("etalon1", "origin1", "source1", 2, "2000-01-01", OPEN_END, "2021-11-10", ACTIVE, "John", "Saint-Petersburg", 1991),
        ("etalon1", "origin2", "source2", 1, "1989-01-01", "2005-01-01", "2021-11-08", ACTIVE, "John", None, 1992),
        ("etalon1", "origin2", "source2", 2, "1989-01-01", "2005-01-01", "2021-11-11", ACTIVE, "John", None, 1993),
    ]
    return _literal(spark, rows, "name string, city string, year_of_birth int")


def _literal(spark: SparkSession, rows: list[tuple], attributes: str) -> DataFrame:
    dated = [tuple(dt.date.fromisoformat(x) if i in (4, 5, 6) else x for i, x in enumerate(r)) for r in rows]
    fields = "golden_id string, source_record_id string, source_system string, revision int, valid_from date, valid_to date, create_date date, status string, "
    return spark.createDataFrame(dated, fields + attributes)


def offers(spark: SparkSession, sf_dir: str, dense: bool = False) -> DataFrame:
    """Offers of parts by suppliers: many links a system, or (``dense``) one link a system with many overlapping revisions."""
    wanted = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
    lines = table(spark, sf_dir, "lineitem").select(*wanted).join(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    system = F.concat(F.lit("S"), F.pmod("l_suppkey", F.lit(4)).cast("string"))
    shipped = F.col("l_shipdate").cast("date")
    tail = ["l_shipdate", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    if dense:
        link = F.concat_ws("-", F.col("l_partkey").cast("string"), system)
        order = ["o_orderdate", "l_orderkey", "l_linenumber", "l_suppkey", *tail]
        start, closed = F.trunc(shipped, "quarter"), F.add_months(F.trunc(shipped, "quarter"), 12)
    else:
        link = F.concat_ws("-", F.col("l_partkey").cast("string"), F.col("l_suppkey").cast("string"))
        order = ["o_orderdate", "l_orderkey", "l_linenumber", *tail]
        start, closed = shipped, F.date_add(shipped, (30 + 10 * F.col("l_quantity")).cast("int"))
    # golden_id is named below the window, so that a filter on it passes the window and reaches the scan
    keyed = lines.withColumns({"golden_id": F.col("l_partkey"), "link": link, "system": system})
    revision = F.row_number().over(Window.partitionBy("golden_id", "link").orderBy(*order))
    is_open = (F.col("l_linestatus") == "O") & (F.col("l_linenumber") == 1)
    status = F.when(F.col("l_linenumber") == 7, MERGED).when((F.col("l_returnflag") == "R") & (F.col("l_quantity") <= 10), INACTIVE).otherwise(ACTIVE)
    return keyed.select(
        "golden_id",
        F.col("link").alias("source_record_id"),
        F.col("system").alias("source_system"),
        revision.alias("revision"),
        start.alias("valid_from"),
        F.when(is_open, F.lit(OPEN_END).cast("date")).otherwise(closed).alias("valid_to"),
        F.col("o_orderdate").cast("date").alias("create_date"),
        status.alias("status"),
        F.concat(F.lit("load-"), F.year("o_orderdate").cast("string")).alias("operation_id"),
        cents(F.col("l_extendedprice") / F.col("l_quantity")).alias("price_cents"),
        F.nullif(cents(F.col("l_discount")), F.lit(0)).alias("discount_pct"),
        F.nullif(cents(F.col("l_tax")), F.lit(0)).alias("tax_pct"),
    )


def offer_headers(spark: SparkSession, sf_dir: str, hidden: bool = False) -> DataFrame:
    """Golden headers of the offers; with ``hidden`` one in 97 is inactive."""
    ids = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("golden_id")).distinct()
    status = F.when(F.pmod("golden_id", F.lit(97)) == 0, INACTIVE).otherwise(ACTIVE) if hidden else F.lit(ACTIVE)
    return ids.select("golden_id", F.lit("offer").alias("registry"), F.concat(F.lit("import-"), F.pmod("golden_id", F.lit(5)).cast("string")).alias("operation_id"), status.alias("status"))


def offer_links(v: DataFrame) -> DataFrame:
    """Source links of a version registry, one a source_record_id."""
    return v.groupBy("source_record_id", "golden_id", "source_system").agg(F.min("create_date").alias("create_date"), F.max("create_date").alias("update_date")).withColumn("status", F.lit(ACTIVE))


def clients(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clients from a CRM, open-ended, and from order systems by priority."""
    null = F.lit(None)
    crm = table(spark, sf_dir, "customer").select(
        F.col("c_custkey").alias("golden_id"),
        F.concat(F.lit("CRM-"), F.col("c_custkey").cast("string")).alias("source_record_id"),
        F.lit("CRM").alias("source_system"),
        F.lit(1).alias("revision"),
        F.lit("1995-01-01").cast("date").alias("valid_from"),
        F.lit(OPEN_END).cast("date").alias("valid_to"),
        F.lit("1995-01-01").cast("date").alias("create_date"),
        F.lit(ACTIVE).alias("status"),
        F.lit("load-crm").alias("operation_id"),
        F.col("c_mktsegment").alias("segment"),
        cents(F.col("c_acctbal")).alias("balance_cents"),
        null.cast("string").alias("order_status"),
        null.cast("long").alias("value_cents"),
    )
    day = F.col("o_orderdate").cast("date")
    orders = table(spark, sf_dir, "orders").select(
        F.col("o_custkey").alias("golden_id"),
        F.concat_ws("-", F.col("o_custkey").cast("string"), F.col("o_orderpriority")).alias("source_record_id"),
        F.col("o_orderpriority").alias("source_system"),
        F.row_number().over(Window.partitionBy("o_custkey", "o_orderpriority").orderBy("o_orderdate", "o_orderkey")).alias("revision"),
        day.alias("valid_from"),
        F.when(F.col("o_orderstatus") == "O", F.lit(OPEN_END).cast("date")).otherwise(F.date_add(day, 365)).alias("valid_to"),
        day.alias("create_date"),
        F.when(F.pmod("o_orderkey", F.lit(17)) == 0, INACTIVE).otherwise(ACTIVE).alias("status"),
        F.concat(F.lit("load-"), F.year("o_orderdate").cast("string")).alias("operation_id"),
        null.cast("string").alias("segment"),
        null.cast("long").alias("balance_cents"),
        F.when(F.col("o_orderstatus") != "P", F.col("o_orderstatus")).alias("order_status"),
        cents(F.col("o_totalprice")).alias("value_cents"),
    )
    return crm.unionByName(orders)


def activity(events: DataFrame) -> DataFrame:
    """User activity as versions; also of a stream, for which revisions are the event ids themselves."""
    k = F.from_json("props", "k long")["k"]
    return events.select(
        F.col("user_id").alias("golden_id"),
        F.concat_ws("-", F.col("user_id").cast("string"), F.col("event_type")).alias("source_record_id"),
        F.col("event_type").alias("source_system"),
        F.col("event_id").cast("long").alias("revision"),
        F.col("ts").cast("date").alias("valid_from"),
        F.date_add(F.col("ts").cast("date"), 7).alias("valid_to"),
        F.col("ts").alias("create_date"),
        F.lit(ACTIVE).alias("status"),
        F.concat(F.lit("event-"), F.col("event_id").cast("string")).alias("operation_id"),
        cents(F.col("value")).alias("value_cents"),
        F.when(F.pmod(k, F.lit(10)) != 0, k).alias("k"),
    )
