"""Helpers the corpus operators share: the shared folder, durable staging and joins that survive hot keys."""

from __future__ import annotations

import os
import tempfile
import zipfile
from collections.abc import Callable
from functools import reduce, wraps
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.plans.storage import materialise

#: ASCII letters, for lower-casing A-Z alone.
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: A word of the corpus contracts: a run of anything but space and the five ASCII control blanks.
WORD = r"[^\x20\x09-\x0D]+"


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the workers, once an application: their functions import it, and a cluster's nodes don't have it."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    package = Path(__file__).resolve().parent.parent
    path = os.path.join(os.path.realpath(tempfile.mkdtemp()), "goldenrec_code.zip")
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(package.rglob("*.py")):
            z.write(f, f"{package.name}/{f.relative_to(package)}")
    sc.addPyFile(path)
    _SHIPPED.add(sc.applicationId)


def shipped(query: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """A query or stage whose session first gets the package."""

    @wraps(query)
    def run(spark: SparkSession, *rest):
        ship(spark)
        return query(spark, *rest)

    return run


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(c: Column) -> Column:
    return F.translate(c, UPPER, LOWER)


def word_count(c: Column) -> Column:
    """Number of words; null and empty texts have none."""
    return F.coalesce(F.regexp_count(c, F.lit(WORD)), F.lit(0)).cast("long")


def fresh(taken: list[str], *wanted: str) -> list[str]:
    """Column names that clash with none of ``taken`` (Spark's resolution ignores case)."""
    have, out = {x.lower() for x in taken}, []
    for name in wanted:
        while name.lower() in have:
            name = f"_{name}"
        have.add(name.lower())
        out.append(name)
    return out


def hot_keys(df: DataFrame, key: str, share: int = 1000) -> DataFrame:
    """Keys that hold more than 1/``share`` of all rows: fewer than ``share`` rows whatever the corpus, so they may be broadcast."""
    total = df.count()
    n = fresh(df.columns, "n")[0]
    return df.groupBy(key).agg(F.count(F.lit(1)).alias(n)).where((F.col(n) * share > total) & F.col(key).isNotNull()).select(key)


def skew_lookup(big: DataFrame, small: DataFrame, key: str, share: int = 1000) -> DataFrame:
    """Left join of ``big`` with ``small`` (one row a key) in which hot keys meet a broadcast of at most ``share`` rows.

    Rows of the hot keys never shuffle; all others join by an ordinary shuffle in which no key has more than
    1/``share`` of the rows. ``big`` is read three times, so hand over a narrow or staged frame.
    """
    hot = hot_keys(big, key, share)
    chosen = small.join(F.broadcast(hot), key, "left_semi")
    chosen = materialise(chosen, "hot-keys")
    warm = big.join(F.broadcast(chosen), key, "inner")
    cold = big.join(F.broadcast(chosen.select(key)), key, "left_anti").join(small, key, "left")
    return warm.unionByName(cold)


def all_of(*conditions: Column) -> Column:
    return reduce(lambda a, b: a & b, conditions)
