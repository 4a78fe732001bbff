"""Mixing sources to target weights by Efraimidis-Spirakis sampling, in DataFrame operations alone.

Each source gets a share of all words by weight; shares stop at a multiple of what the source has and the excess is
dealt again by weight. A share is spent on complete epochs first; the remaining budget goes to the documents with the
smallest exponential keys ``-ln(u) / quality``, where ``u`` is a hash of the document and so the same in every run.

The plan never sorts the corpus. Keys, sizes and sources are staged as a narrow table. A source's keys are cut at quantiles;
word sums of the slices show in which one its budget ends, and that slice is cut again until few keys are left, which are
sorted to find the last one that still fits. The choice is then a comparison with the source's cut, made in the scan.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.llm.common import fresh, table, word_count
from goldenrec.plans.storage import materialise

#: Rows of source cuts up to which they are broadcast; with more sources they are joined by a salted shuffle.
BROADCAST_SOURCES = 100_000
SALTS = 64
#: Slices of a round, and keys of a source up to which they are sorted.
SLICES, SORTED = 256, 2_000


def quality_weight(text: Column) -> Column:
    """Weight of a document in the draw, 0.1 to 1: the share of its characters that are not mark-up or shouting symbols."""
    marks = F.regexp_count(text, F.lit(r"[|$#%&*!<>{}]"))
    return F.coalesce(F.greatest(F.lit(0.1), 1 - F.try_divide(2 * marks, F.length(text))), F.lit(0.1)).cast("double")


def water_fill(sources: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: float = 3) -> DataFrame:
    """Targets for ``sources`` (mix_source, mix_total): shares by repeating ``weights``, each at most ``cap`` times the total.

    Sources go by code point, null last. A source is capped when the level its fellows would get, with all tighter
    sources capped before it, lies above its own limit; the level of the rest follows in closed form. The window has
    one row a source, not one a document.
    """
    everything = Window.partitionBy()
    order = Window.orderBy(F.col("mix_source").asc_nulls_last())
    by_limit = Window.orderBy("mix_limit", F.col("mix_source").asc_nulls_last())
    before = by_limit.rowsBetween(Window.unboundedPreceding, -1)
    onward = by_limit.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    ranked = (
        sources.withColumn("mix_weight", weight)
        .withColumn("mix_cap", F.col("mix_total") * float(cap))
        .withColumn("mix_limit", F.col("mix_cap") / F.col("mix_weight"))
        .withColumn("mix_all", F.sum("mix_total").over(everything).cast("double"))
    )
    level = (F.col("mix_all") - F.coalesce(F.sum("mix_cap").over(before), F.lit(0.0))) / F.sum("mix_weight").over(onward)
    capped = ranked.withColumn("mix_capped", level > F.col("mix_limit"))
    rest = F.sum(F.when(~F.col("mix_capped"), F.col("mix_weight"))).over(everything)
    spent = F.coalesce(F.sum(F.when(F.col("mix_capped"), F.col("mix_cap"))).over(everything), F.lit(0.0))
    target = F.when(F.col("mix_capped"), F.col("mix_cap")).otherwise(F.least(F.col("mix_cap"), (F.col("mix_all") - spent) / rest * F.col("mix_weight")))
    return capped.select("mix_source", "mix_total", target.alias("mix_target"))


def mix(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: int = 3, quality=quality_weight, seed: int = 17, text: str = "text", source: str = "source", doc_id: str = "doc_id") -> DataFrame:
    """Every row of ``docs`` with its words, its source's words and target, and how often the mix takes it.

    Added columns (an underscore more where the name is taken): ``size``, ``source_size``, ``target``, ``copies`` and
    ``taken`` (= size x copies). ``quality`` maps the text to a weight over 0, or reads a column of learned scores. Null
    texts have size 0; null sources are one source, last in order; rows alike in id and text share a key, so they are taken
    alike; an empty table gives an empty result. A source whose words are all 0 has target 0 and 0 copies. The budget's last
    document is taken if that brings the sum nearer to the target.
    """
    size, key, total, target, copies, taken, cut, epochs, src = fresh(docs.columns, "size", "mix_key", "source_size", "target", "copies", "taken", "mix_cut", "mix_epochs", "mix_source")
    u = (F.pmod(F.xxhash64(F.lit(seed), F.col(doc_id), F.col(text)), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    keyed = docs.withColumns({size: word_count(F.col(text)), key: -F.log(u) / quality(F.col(text)), src: F.col(source)})
    narrow = materialise(keyed.select(F.col(src).alias("mix_source"), F.col(size).alias("mix_size"), F.col(key).alias("mix_key")), "mix-keys")
    goals = water_fill(narrow.groupBy("mix_source").agg(F.sum("mix_size").alias("mix_total")), weights, cap)
    goals = goals.withColumn("mix_epochs", F.when(F.col("mix_total") > 0, F.floor(F.col("mix_target") / F.col("mix_total"))).otherwise(0)).withColumn("mix_budget", F.col("mix_target") - F.col("mix_epochs") * F.col("mix_total"))
    goals = materialise(goals, "mix-goals")
    last = budget_cuts(narrow, goals)
    cuts = goals.join(last, goals["mix_source"].eqNullSafe(last["cut_source"]), "left").select(goals["mix_source"].alias("goal_source"), F.col("mix_total").alias(total), F.col("mix_target").alias(target), F.col("mix_epochs").alias(epochs), F.coalesce("mix_cut", F.lit(-1.0)).alias(cut))
    out = _with_cuts(keyed, materialise(cuts, "mix-cuts"), src, "goal_source")
    out = out.withColumn(copies, (F.col(epochs) + (F.col(key) <= F.col(cut)).cast("int")).cast("int"))
    return out.withColumn(taken, F.col(size) * F.col(copies)).select(*docs.columns, size, total, target, copies, taken)


def budget_cuts(rows: DataFrame, goals: DataFrame) -> DataFrame:
    """(cut_source, mix_cut): the last key that fits each source's mix_budget, from rows (mix_source, mix_size, mix_key).

    Each round cuts a source's keys at their quantiles and keeps the slice in which the budget ends; mix_before words lie
    below it, and its keys are over mix_low. Sources without a budget have no row.
    """
    spent = goals.where("mix_budget > 0").select(F.col("mix_source").alias("open_source"), "mix_budget", F.lit(0).cast("long").alias("mix_before"), F.lit(-1.0).alias("mix_low"))
    spent, left = materialise(spent, "mix-open"), None
    while True:
        most = rows.groupBy("mix_source").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
        if most <= SORTED or most == left:  # few are left, or all have one key
            break
        left = most
        quantiles = F.percentile_approx("mix_key", [i / SLICES for i in range(1, SLICES + 1)], 50 * SLICES)
        bounds = materialise(rows.groupBy(F.col("mix_source").alias("bound_source")).agg(quantiles.alias("mix_bounds")), "mix-bounds")
        # a key's slice is the number of bounds below it
        sliced = _with_cuts(rows, bounds, "mix_source", "bound_source", inner=True).withColumn("mix_slice", F.size(F.filter("mix_bounds", lambda b: b < F.col("mix_key"))))
        sums = sliced.groupBy("mix_source", "mix_slice").agg(F.sum("mix_size").alias("mix_sum"))  # SLICES + 1 rows a source
        source = Window.partitionBy("mix_source")
        known = sums.join(spent, sums["mix_source"].eqNullSafe(spent["open_source"])).withColumn("mix_run", F.col("mix_before") + F.sum("mix_sum").over(source.orderBy("mix_slice")))
        # the budget ends in the first slice whose end reaches it, or behind the last one
        end = F.coalesce(F.min(F.when(F.col("mix_run") >= F.col("mix_budget"), F.col("mix_slice"))).over(source), F.max("mix_slice").over(source))
        found = known.withColumn("mix_end", end).where(F.col("mix_slice") == F.col("mix_end"))
        low, high = (F.get("mix_bounds", F.col("mix_slice") + at) for at in (-1, 0))
        within = found.join(bounds, found["mix_source"].eqNullSafe(bounds["bound_source"]))
        spent = materialise(within.select("open_source", "mix_budget", (F.col("mix_run") - F.col("mix_sum")).alias("mix_before"), F.coalesce(low, "mix_low").alias("mix_low"), F.coalesce(high, F.lit(float("inf"))).alias("mix_high")), "mix-open")
        inside = _with_cuts(rows, spent, "mix_source", "open_source", inner=True).where((F.col("mix_key") > F.col("mix_low")) & (F.col("mix_key") <= F.col("mix_high")))
        rows, spent = materialise(inside.select("mix_source", "mix_size", "mix_key"), "mix-rows"), spent.drop("mix_high")
    keys = rows.groupBy("mix_source", "mix_key").agg(F.sum("mix_size").alias("mix_size"))
    run = F.sum("mix_size").over(Window.partitionBy("mix_source").orderBy("mix_key"))
    last = keys.withColumn("mix_run", run).join(spent, F.col("mix_source").eqNullSafe(F.col("open_source")))
    fits = F.col("mix_before") + F.col("mix_run") - F.col("mix_size") / 2 <= F.col("mix_budget")
    # where no key of the open slice fits, all below it do
    return last.groupBy(F.col("mix_source").alias("cut_source")).agg(F.coalesce(F.max(F.when(fits, F.col("mix_key"))), F.first("mix_low")).alias("mix_cut"))


def _with_cuts(rows: DataFrame, cuts: DataFrame, left: str, right: str, inner: bool = False) -> DataFrame:
    """Null-safe join of rows with a table of one row a source: broadcast when its counted size allows, else salted."""
    how = "inner" if inner else "left"
    if cuts.count() <= BROADCAST_SOURCES:
        return rows.join(F.broadcast(cuts), rows[left].eqNullSafe(cuts[right]), how).drop(right)
    salt, other = fresh([*rows.columns, *cuts.columns], "salt", "salt2")
    salted = rows.withColumn(salt, F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)))
    spread = cuts.withColumn(other, F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return salted.join(spread, salted[left].eqNullSafe(spread[right]) & (salted[salt] == spread[other]), how).drop(right, salt, other)


def epochs(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: the rows of ``docs``, each as often as :func:`mix` takes it."""
    copies = fresh(docs.columns, "copies")[0]
    each = fresh(docs.columns, "copy")[0]
    mixed = mix(docs, **options).where(F.col(copies) > 0)
    return mixed.withColumn(each, F.explode(F.sequence(F.lit(1), F.col(copies)))).select(*docs.columns)


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source")).select("doc_id", "size", "source_size", "target", "taken", "copies", "source")


QUERIES = {"op9_mixing": op9_mixing}
ORACLES: dict[str, str] = {}
