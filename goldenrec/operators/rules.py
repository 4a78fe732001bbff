"""Data quality: validation and enrichment rules with ports, rule sets, aggregate checks, hub processing and profiles."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.plans.rewrites import checked_broadcast

#: Rows of a lookup up to which it is broadcast.
BROADCAST_ROWS = 200_000


@dataclass(frozen=True)
class ValidationRule:
    """Yields an error where ``predicate`` fails; a null predicate fails too unless ``null_ok``. Data stay as they are."""

    name: str
    inputs: tuple[str, ...]
    predicate: Callable[..., Column]
    severity: str = "error"
    message: str = ""
    null_ok: bool = False
    outputs: tuple[str, ...] = ()

    def error(self) -> Column:
        holds = F.coalesce(self.predicate(*[F.col(i) for i in self.inputs]), F.lit(self.null_ok))
        return F.when(~holds, F.struct(F.lit(self.name).alias("rule"), F.lit(self.severity).alias("severity"), F.lit(self.message or self.name).alias("message")))


@dataclass(frozen=True)
class EnrichmentRule:
    """Fills output ports from a lookup registry or by an expression over input ports."""

    name: str
    inputs: tuple[str, ...]
    outputs: tuple[str, ...]
    compute: Callable[..., dict[str, Column]] | None = None
    lookup: DataFrame | None = None
    on: tuple[tuple[str, str], ...] = ()

    def apply(self, df: DataFrame) -> DataFrame:
        if self.compute is not None:
            return df.withColumns(self.compute(*[F.col(i) for i in self.inputs]))
        keys = {b: f"__{self.name}_{b}" for _, b in self.on}
        small = self.lookup.select(*[F.col(b).alias(k) for b, k in keys.items()], *self.outputs)
        if self.lookup.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
            small = F.broadcast(small)
        condition = F.lit(True)
        for a, b in self.on:
            condition = condition & (df[a] == small[keys[b]])
        return df.join(small, condition, "left").drop(*keys.values())


class RuleSet:
    """Rules applied as a unit, wired by their ports: a rule runs after those whose outputs it reads."""

    def __init__(self, *rules: ValidationRule | EnrichmentRule):
        self.rules = self._ordered(list(rules))

    @staticmethod
    def _ordered(rules: list) -> list:
        left, done, made = list(rules), [], set()
        every = {o for r in rules for o in r.outputs}
        while left:
            ready = [r for r in left if all(i in made or i not in every or i in r.outputs for i in r.inputs)]
            if not ready:
                raise ValueError(f"rules wait for each other: {[r.name for r in left]}")
            for r in ready:
                left.remove(r)
                done.append(r)
                made.update(r.outputs)
        return done

    def apply(self, df: DataFrame) -> DataFrame:
        """``df`` with the enriched columns and ``errors``, all validations in one projection."""
        for r in self.rules:
            if isinstance(r, EnrichmentRule):
                df = r.apply(df)
        checks = [r.error() for r in self.rules if isinstance(r, ValidationRule)]
        none = F.from_json(F.lit("[]"), "array<struct<rule:string,severity:string,message:string>>")
        return df.withColumn("errors", F.array_compact(F.array(*checks)) if checks else none)


def quality_report(checked: DataFrame) -> DataFrame:
    """Errors by rule and severity."""
    return checked.select(F.explode("errors").alias("e")).groupBy(F.col("e.rule").alias("rule"), F.col("e.severity").alias("severity")).agg(F.count(F.lit(1)).alias("n_errors"))


def quality_aggregate(df: DataFrame, keys: list[str], aggregates: dict[str, Column], predicate: Column) -> DataFrame:
    """Groups that break a rule over many records: those for which ``predicate`` on the aggregates does not hold."""
    return df.groupBy(*keys).agg(*[a.alias(n) for n, a in aggregates.items()]).where(~F.coalesce(predicate, F.lit(False)))


_USER_RULES: dict[str, Callable[..., Column]] = {}


def register_rule(name: str, fn: Callable[..., Column] | None = None, spark: SparkSession | None = None, java_class: str | None = None) -> Callable[..., Column]:
    """Keep a user's rule under a name: a function of Columns (an ``@arrow_udf`` or ``@pandas_udf`` is one too), or a Java UDF class on the session's path."""
    if java_class:
        spark.udf.registerJavaFunction(name, java_class)
        fn = lambda *c: F.call_function(name, *c)
    _USER_RULES[name] = fn
    return fn


def user_rule(name: str) -> Callable[..., Column]:
    return _USER_RULES[name]


# -- hub processing ---------------------------------------------------------------------------------------------------


def fill_missing(df: DataFrame, values: dict[str, Column]) -> DataFrame:
    return df.withColumns({c: F.coalesce(F.col(c), v) for c, v in values.items()})


def drop_outdated(v: DataFrame, before: str) -> DataFrame:
    """Versions whose validity had not ended by a date."""
    return v.where(F.col("valid_to") > F.lit(before).cast("date"))


def deduplicate(df: DataFrame, keys: list[str], order: list[Column]) -> DataFrame:
    """The first row of each key in an order."""
    return df.withColumn("rank_", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where("rank_ = 1").drop("rank_")


def standardise(df: DataFrame, spec: dict[str, Column]) -> DataFrame:
    return df.withColumns(spec)


def profile(df: DataFrame, name: str, exact: bool = True) -> DataFrame:
    """(table_name, column_name, n_rows, n_nulls, n_distinct) in one pass; distinct counts by sketch unless ``exact``."""
    distinct = F.count_distinct if exact else F.approx_count_distinct
    stats = df.agg(F.count(F.lit(1)).alias("n"), *[x for c in df.columns for x in (F.count_if(F.col(c).isNull()).alias(f"nulls_{c}"), distinct(F.col(c).cast("string")).alias(f"distinct_{c}"))])
    rows = F.array(*[F.struct(F.lit(c).alias("column_name"), F.col("n").alias("n_rows"), F.col(f"nulls_{c}").alias("n_nulls"), F.col(f"distinct_{c}").cast("long").alias("n_distinct")) for c in df.columns])
    return stats.select(F.lit(name).alias("table_name"), F.inline(rows))


#: Patterns of semantic types, tried in this order.
SEMANTIC = (("integer", r"^[+-]?\d{1,18}$"), ("decimal", r"^[+-]?\d+\.\d+$"), ("date", r"^\d{4}-\d{2}-\d{2}$"), ("timestamp", r"^\d{4}-\d{2}-\d{2}[ T]\d{2}:\d{2}"), ("email", r"^[^@\s]+@[^@\s]+\.[^@\s]+$"), ("url", r"^https?://"), ("json", r"^\s*[\[{].*[\]}]\s*$"))


def infer_semantic_type(df: DataFrame, share: float = 0.95) -> DataFrame:
    """(column_name, semantic_type): the first pattern that ``share`` of a column's non-null values meet, else text."""
    named = [(c, t) for c in df.columns for t, _ in SEMANTIC]
    counts = df.agg(*[F.count(c).alias(f"{c}|n") for c in df.columns], *[F.count_if(F.col(c).cast("string").rlike(p)).alias(f"{c}|{t}") for c in df.columns for t, p in SEMANTIC])
    best = {c: F.lit("text") for c in df.columns}
    for c, t in reversed(named):
        best[c] = F.when((F.col(f"`{c}|n`") > 0) & (F.col(f"`{c}|{t}`") >= share * F.col(f"`{c}|n`")), t).otherwise(best[c])
    return counts.select(F.inline(F.array(*[F.struct(F.lit(c).alias("column_name"), best[c].alias("semantic_type")) for c in df.columns])))


def enum_lookup(df: DataFrame, column: str, values: DataFrame, label: str) -> DataFrame:
    """``df`` with the label of an enumeration's code from ``values`` (code, label), and ``<label>_known``: false for other codes; null codes have none."""
    names = checked_broadcast(values.select(F.col("code").alias("code_"), F.col("label").alias("label_")))
    out = df.join(names, F.col(column) == F.col("code_"), "left")
    return out.withColumns({label: F.col("label_"), f"{label}_known": F.when(F.col(column).isNotNull(), F.col("code_").isNotNull())}).drop("code_", "label_")


def match_schemas(left: DataFrame, right: DataFrame) -> DataFrame:
    """(left_column, right_column, score): each left column's best right one, by names and values in equal parts.

    Names by edit distance of what follows a prefix, values by Jaccard similarity of the columns' distinct values as text.
    All distinct values meet by equality; pairs of columns are as many as the schemas have.
    """
    bare = lambda c: F.lower(F.regexp_replace(c, "^[^_]*_", ""))
    sides = []
    for df, name in ((left, "l"), (right, "r")):
        cells = F.explode(F.array(*[F.struct(F.lit(c).alias("c"), F.col(c).cast("string").alias("v")) for c in df.columns]))
        sides.append(df.select(cells.alias("x")).where("x.v IS NOT NULL").groupBy(F.col("x.c").alias(name), F.col("x.v").alias("v")).agg(F.lit(1).alias("one")).drop("one"))
    a, b = sides
    both = a.join(b, "v").groupBy("l", "r").agg(F.count(F.lit(1)).alias("both"))
    spark = left.sparkSession
    names = spark.createDataFrame([(x, y) for x in left.columns for y in right.columns], "l string, r string")
    rows = names.join(a.groupBy("l").agg(F.count(F.lit(1)).alias("n_l")), "l", "left").join(b.groupBy("r").agg(F.count(F.lit(1)).alias("n_r")), "r", "left").join(both, ["l", "r"], "left").fillna(0)
    values = F.col("both") / F.greatest(F.col("n_l") + F.col("n_r") - F.col("both"), F.lit(1))
    spelt = 1 - F.levenshtein(bare(F.col("l")), bare(F.col("r"))) / F.greatest(F.length(bare(F.col("l"))), F.length(bare(F.col("r"))), F.lit(1))
    best = Window.partitionBy("l").orderBy(F.desc("score"), "r")
    scored = rows.withColumn("score", F.round((values + spelt) / 2, 6))
    return scored.withColumn("rank_", F.row_number().over(best)).where("rank_ = 1").select(F.col("l").alias("left_column"), F.col("r").alias("right_column"), "score")


def complete_table(df: DataFrame, other: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """``df`` with nulls of ``columns`` filled from the row of ``other`` with the same key, the first by value where it has several."""
    found = other.groupBy(F.col(key).alias("key_")).agg(*[F.min(c).alias(f"{c}__") for c in columns])
    out = df.join(found, F.col(key) == F.col("key_"), "left")
    return out.withColumns({c: F.coalesce(F.col(c), F.col(f"{c}__")) for c in columns}).select(*df.columns)
