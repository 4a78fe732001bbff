"""Conflict resolution: golden records from overlapping versions of many source systems.

Both modes work on the overlaid periods of a golden record. By record, the whole row of the heaviest system wins; by
attribute, each attribute is taken from the heaviest system that has a value, with weights of its own where given. The
orders are total, so results don't depend on row order or partitions.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Mapping
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from goldenrec.model import INACTIVE, attributes_of
from goldenrec.operators import timeline as tl

Weights = Mapping[str, int]


def _checked(weights: Weights) -> Weights:
    for k, w in weights.items():
        if isinstance(w, bool) or not isinstance(w, int):
            raise ValueError(f"the weight of {k} is {w!r}: weights are integers")
    return weights


def weight_column(weights: Weights, default: int = 0) -> Column:
    """The weight of the row's system as an expression: no join, no broadcast."""
    out = F.lit(default)
    for system, w in _checked(weights).items():
        out = F.when(F.col("source_system") == system, F.lit(w)).otherwise(out)
    return out


def _pick(rows: DataFrame, keys: list[str], weight: Column) -> DataFrame:
    """One row a key: heaviest system, then newest creation, highest revision, system and link by name."""
    order = Window.partitionBy(*keys).orderBy(weight.desc(), F.desc("create_date"), F.desc("revision"), "source_system", "source_record_id")
    return rows.withColumn("rank_", F.row_number().over(order)).where("rank_ = 1").drop("rank_")


def _finish(out: DataFrame, attrs: list[str], more: list[str], coalesce: bool) -> DataFrame:
    out = out.select("golden_id", *attrs, F.col("period_from").alias("valid_from"), F.col("period_to").alias("valid_to"), *more)
    return tl.coalesce_periods(out, ["golden_id"], [*attrs, *more], "valid_from", "valid_to") if coalesce else out


def resolve_by_record(v: DataFrame, source_weights: Weights | None = None, default_weight: int = 0, kappa: str | None = None, latest: str = tl.PER_PERIOD, coalesce: bool = False, explain: bool = False, overlaid: DataFrame | None = None) -> DataFrame:
    """Golden timeline by record: in each period the whole row, nulls too, of the heaviest system's newest link.

    The newest row of each system and then the heaviest system is one order: weight, creation date, revision, names.
    """
    attrs = attributes_of(v)
    rows = overlaid if overlaid is not None else tl.overlaid(v, kappa, latest)
    won = _pick(rows, ["golden_id", "period_from"], weight_column(source_weights or {}, default_weight))
    more = ["won_source", "won_link", "won_revision"] if explain else []
    return _finish(won.withColumnsRenamed({"source_system": "won_source", "source_record_id": "won_link", "revision": "won_revision"}), attrs, more, coalesce)


def _age(v: DataFrame, by: str) -> Column:
    """Time from a column back to a fixed date, to the microsecond: smaller for newer rows, whatever the session's time zone."""
    at = F.coalesce(F.col(by), F.col("create_date").cast(v.schema[by].dataType))
    return F.lit("1970-01-01").cast(v.schema[by].dataType) - at


def _best(attr: str, weight: Column, age: Column, null_is_value: bool, what: Column) -> Column:
    order = F.struct((-weight).alias("w"), age.alias("d"), (-F.col("revision")).alias("r"), F.col("source_system"), F.col("source_record_id"))
    seen = F.lit(True) if null_is_value else F.col(attr).isNotNull()
    return F.min_by(F.when(seen, F.struct(what.alias("x"))), F.when(seen, order))


def resolve_by_attribute(v: DataFrame, attr_weights: Mapping[str, Weights] | None = None, source_weights: Weights | None = None, default_weight: int = 0, recency: str | None = None, null_is_value: bool = False, kappa: str | None = None, latest: str = tl.PER_PERIOD, coalesce: bool = False, explain: bool = False, overlaid: DataFrame | None = None) -> DataFrame:
    """Golden timeline by attribute: each attribute's first non-null value in order of (its own, else the system's) weight and recency.

    All surviving links compete. All attributes are found in one aggregation; without weights recency alone decides: that
    of the column named, else of update_date where versions carry it (creation where it is null), else of creation.
    """
    attrs, attr_weights = attributes_of(v), attr_weights or {}
    if unknown := set(attr_weights) - set(attrs):
        raise ValueError(f"no such attributes: {sorted(unknown)}")
    if recency is not None and recency not in v.columns:
        raise ValueError(f"no such recency: {recency}")
    by = recency or ("update_date" if "update_date" in v.columns else "create_date")
    rows = overlaid if overlaid is not None else tl.overlaid(v, kappa, latest)
    own = {a: weight_column({**(source_weights or {}), **attr_weights.get(a, {})}, default_weight) for a in attrs}
    said = {a: F.struct(F.col(a).alias("value"), F.col("source_system").alias("source"), F.col("revision").alias("revision")) for a in attrs}
    found = rows.groupBy("golden_id", "period_from", "period_to").agg(*[_best(a, own[a], _age(v, by), null_is_value, said[a] if explain else F.col(a)).alias(f"{a}__best") for a in attrs])
    more = [n for a in attrs for n in (f"{a}__source", f"{a}__revision")] if explain else []
    out = found.select("golden_id", "period_from", "period_to", *[F.col(f"{a}__best.x.value" if explain else f"{a}__best.x").alias(a) for a in attrs], *([c for a in attrs for c in (F.col(f"{a}__best.x.source").alias(f"{a}__source"), F.col(f"{a}__best.x.revision").alias(f"{a}__revision"))] if explain else []))
    return _finish(out, attrs, more, coalesce)


def golden_as_of(v: DataFrame, tau: str, kappa: str | None = None, mode: str = "record", source_weights: Weights | None = None, attr_weights: Mapping[str, Weights] | None = None, default_weight: int = 0) -> DataFrame:
    """The golden record at one instant: a filter and an aggregation instead of periods and a range join."""
    attrs = attributes_of(v)
    rows = tl.as_of(v, tau, kappa).withColumns({"period_from": F.lit(tau).cast("date"), "period_to": F.lit(tau).cast("date")})
    if mode == "record":
        out = resolve_by_record(v, source_weights, default_weight, overlaid=rows)
    elif mode == "attribute":
        out = resolve_by_attribute(v, attr_weights, source_weights, default_weight, overlaid=rows)
    else:
        raise ValueError(f"mode is record or attribute, not {mode}")
    return out.select("golden_id", *attrs)


@dataclass(frozen=True)
class SourcePolicy:
    """Which system is the record's source for a registry; registries without one are resolved by weight."""

    systems: Mapping[str, str]
    source_weights: Weights

    def resolve(self, registry: str, v: DataFrame, **options) -> DataFrame:
        if registry in self.systems:
            return sor_only(v, self.systems[registry], **options)
        return resolve_by_record(v, self.source_weights, **options)


# -- baselines -------------------------------------------------------------------------------------------------------


def sor_only(v: DataFrame, system: str, **options) -> DataFrame:
    """One system is always right: its rows alone, the rest is not looked at."""
    return resolve_by_record(v.where(F.col("source_system") == system), **options)


def latest_wins(v: DataFrame, **options) -> DataFrame:
    """The newest created row wins, whatever its system."""
    return resolve_by_record(v, {}, **options)


def arbitrary_first(v: DataFrame, kappa: str | None = None) -> DataFrame:
    """Any row of each period: the floor that resolution has to beat. Not deterministic."""
    attrs = attributes_of(v)
    return _finish(tl.overlaid(v, kappa).groupBy("golden_id", "period_from", "period_to").agg(*[F.any_value(a, True).alias(a) for a in attrs]), attrs, [], False)


def majority(v: DataFrame, kappa: str | None = None) -> DataFrame:
    """Each attribute's most frequent non-null value in each period, of equally frequent ones the smallest."""
    attrs = attributes_of(v)
    rows = tl.overlaid(v, kappa)
    keys = ["golden_id", "period_from", "period_to"]
    out = rows.groupBy(*keys).agg(*[F.collect_list(a).alias(a) for a in attrs])

    def most(values: Column) -> Column:
        counted = F.transform(F.array_distinct(values), lambda x: F.struct((-F.size(F.filter(values, lambda y: y == x))).alias("n"), x.alias("x")))
        return F.array_min(counted)["x"]

    return _finish(out.select(*keys, *[most(F.col(a)).alias(a) for a in attrs]), attrs, [], False)


def resolve_in_python(v: DataFrame, source_weights: Weights | None = None, kappa: str | None = None, default_weight: int = 0) -> DataFrame:
    """Record mode by a sweep over each golden record in Python: n log n work, whatever the number of versions that overlap.

    Where merges give a golden record thousands of versions, the rows of all its periods that :func:`resolve_by_record`
    compares are too many; here a period costs the change of a heap. Attributes never become Python values.
    """
    attrs, fields = attributes_of(v), v.schema
    keys = ["golden_id", "source_record_id", "source_system", "revision", "valid_from", "valid_to", "create_date", "status"]
    rows = tl.well_formed(tl.live(tl.known_at(v, kappa))).select(*keys, *attrs)
    kinds = T.StructType([T.StructField(n, fields[n].dataType) for n in ("golden_id", *attrs, "valid_from", "valid_to")])
    sweep = _sweeper(dict(_checked(source_weights or {})), default_weight)
    return rows.repartition("golden_id").sortWithinPartitions("golden_id").mapInArrow(sweep, kinds)


def _sweeper(weights: dict[str, int], default: int):
    """The sweep as a function that carries all it needs: workers may not have this package."""

    def visible(own: list[int], start: list, stop: list, revision: list, created: list, gone: list) -> list[tuple]:
        """(from, to, row) of one link: its newest revision over time, without tombstones."""
        if len(own) == 1:
            return [] if gone[own[0]] else [(start[own[0]], stop[own[0]], own[0])]
        own.sort(key=lambda i: start[i])
        ends, out, heap, k = sorted({e for i in own for e in (start[i], stop[i])}), [], [], 0
        for lo, hi in zip(ends, ends[1:], strict=False):
            while k < len(own) and start[own[k]] <= lo:
                heapq.heappush(heap, (-revision[own[k]], -created[own[k]], own[k]))
                k += 1
            while heap and stop[heap[0][2]] <= lo:
                heapq.heappop(heap)
            if heap and not gone[i := heap[0][2]]:
                if out and out[-1][2] == i and out[-1][1] == lo:
                    out[-1] = (out[-1][0], hi, i)
                else:
                    out.append((lo, hi, i))
        return out

    def winners(rows: pa.Table) -> tuple[list, list, list]:
        number = lambda c, kind: pc.fill_null(rows[c].cast(kind), -(2**62) if kind == pa.int64() else 0).to_pylist()
        golden, link = rows["golden_id"].to_pylist(), pc.fill_null(rows["source_record_id"].cast(pa.string()), "").to_pylist()
        system, gone = pc.fill_null(rows["source_system"].cast(pa.string()), "").to_pylist(), pc.equal(rows["status"], INACTIVE).to_pylist()
        start, stop = number("valid_from", pa.int32()), number("valid_to", pa.int32())
        created = rows["create_date"].cast(pa.int32() if pa.types.is_date32(rows["create_date"].type) else pa.int64())
        created, revision = pc.fill_null(created.cast(pa.int64()), -(2**62)).to_pylist(), number("revision", pa.int64())
        at, los, his, first = [], [], [], 0
        while first < len(golden):
            last = first
            while last < len(golden) and golden[last] == golden[first]:
                last += 1
            links: dict[str, list[int]] = {}
            for i in range(first, last):
                links.setdefault(link[i], []).append(i)
            spans = sorted(x for own in links.values() for x in visible(own, start, stop, revision, created, gone))
            ends, heap, k = sorted({*start[first:last], *stop[first:last]}), [], 0
            for lo, hi in zip(ends, ends[1:], strict=False):
                while k < len(spans) and spans[k][0] <= lo:
                    _, to, i = spans[k]
                    heapq.heappush(heap, (-weights.get(system[i], default), -created[i], -revision[i], system[i], link[i], i, to))
                    k += 1
                while heap and heap[0][6] <= lo:
                    heapq.heappop(heap)
                if heap:
                    at.append(heap[0][5])
                    los.append(lo)
                    his.append(hi)
            first = last
        return at, los, his

    def resolved(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        at, los, his = winners(rows)
        won = rows.take(pa.array(at, pa.int64())).drop_columns(["source_record_id", "source_system", "revision", "valid_from", "valid_to", "create_date", "status"])
        for name, days in (("valid_from", los), ("valid_to", his)):
            won = won.append_column(name, pa.array(days, pa.int32()).cast(pa.date32()))
        yield from won.combine_chunks().to_batches(max_chunksize=10_000)

    def sweep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []  # rows of golden records that may go on in the next batch
        for batch in batches:
            ids = batch.column(0)
            if batch.num_rows and held and ids[0] == held[-1].column(0)[-1] == ids[-1]:
                held.append(batch)
                continue
            cut = batch.num_rows
            while cut and ids[cut - 1] == ids[-1]:
                cut -= 1
            if batch.num_rows:
                yield from resolved(pa.Table.from_batches([*held, batch.slice(0, cut)]).combine_chunks())
                held = [batch.slice(cut)]
        if held:
            yield from resolved(pa.Table.from_batches(held).combine_chunks())

    return sweep


# -- conflicts, sets and classes --------------------------------------------------------------------------------------


def conflicts(v: DataFrame, attribute: str, kappa: str | None = None) -> DataFrame:
    """Periods in which at least two systems speak and their values of an attribute differ."""
    rows = tl.overlaid(v, kappa)
    counts = rows.groupBy("golden_id", "period_from", "period_to").agg(F.size(F.collect_set("source_system")).alias("n_systems"), F.size(F.collect_set(attribute)).alias("n_values"))
    return counts.where("n_systems > 1 AND n_values > 1").select("golden_id", F.col("period_from").alias("valid_from"), F.col("period_to").alias("valid_to"), "n_systems", "n_values")


def resolve_reference_set(edges: DataFrame, how: str = "intersect", weights: Weights | None = None) -> DataFrame:
    """(golden_id, members) from (golden_id, source_system, member) rows; a null member says that the system's set is empty.

    ``intersect``: what all systems with members agree on; ``union``: what any says. ``record``: the heaviest system's set,
    even if it is empty (no row then). ``attribute``: the set, as one attribute, of the heaviest system that has one, in order
    of ``weights`` (the attribute's own), then of newest create_date where the rows carry it.
    """
    every = edges.select("golden_id", "source_system", "member").distinct()
    pairs = every.where(F.col("member").isNotNull())
    if how == "union":
        chosen = pairs.select("golden_id", "member").distinct()
    elif how == "intersect":
        systems = pairs.groupBy("golden_id").agg(F.size(F.collect_set("source_system")).alias("all_"))
        said = pairs.groupBy("golden_id", "member").agg(F.count(F.lit(1)).alias("n_"))
        chosen = said.join(systems, "golden_id").where("n_ = all_").select("golden_id", "member")
    elif how in ("record", "attribute"):
        speak = edges if how == "record" else edges.where(F.col("member").isNotNull())
        newest = F.max("create_date") if how == "attribute" and "create_date" in edges.columns else F.lit(None).cast("date")
        systems = speak.groupBy("golden_id", "source_system").agg(newest.alias("newest_"))
        first = Window.partitionBy("golden_id").orderBy(weight_column(weights or {}).desc(), F.desc_nulls_last("newest_"), "source_system")
        top = systems.withColumn("rank_", F.row_number().over(first)).where("rank_ = 1").select("golden_id", "source_system")
        chosen = pairs.join(top, ["golden_id", "source_system"], "left_semi").select("golden_id", "member")
    else:
        raise ValueError(f"how is intersect, union, record or attribute, not {how}")
    return chosen.groupBy("golden_id").agg(F.array_sort(F.collect_set("member")).alias("members"))


def resolve_classification(assignments: DataFrame, source_weights: Weights, **options) -> DataFrame:
    """One class node a golden record and period from many systems' assignments: record mode over the node."""
    return resolve_by_record(assignments, source_weights, **options)


def resolution_stats(v: DataFrame, source_weights: Weights, attr_weights: Mapping[str, Weights], kappa: str | None = None) -> DataFrame:
    """One row: periods, those with two systems, null cells by mode, and cells in which the modes differ."""
    attrs = attributes_of(v)
    rows = tl.overlaid(v, kappa)
    spread = rows.groupBy("golden_id", "period_from").agg(F.size(F.collect_set("source_system")).alias("n"))
    a = resolve_by_record(v, source_weights, overlaid=rows).select("golden_id", "valid_from", *[F.col(c).alias(f"r_{c}") for c in attrs])
    b = resolve_by_attribute(v, attr_weights, source_weights, overlaid=rows).select("golden_id", "valid_from", *[F.col(c).alias(f"a_{c}") for c in attrs])
    cells = a.join(b, ["golden_id", "valid_from"]).agg(
        F.count(F.lit(1)).alias("periods"),
        *[F.count_if(F.col(f"r_{c}").isNull()).alias(f"record_nulls_{c}") for c in attrs],
        *[F.count_if(F.col(f"a_{c}").isNull()).alias(f"attribute_nulls_{c}") for c in attrs],
        *[F.count_if(~F.col(f"r_{c}").eqNullSafe(F.col(f"a_{c}"))).alias(f"differ_{c}") for c in attrs],
    )
    return cells.join(spread.agg(F.count_if(F.col("n") > 1).alias("contested")), F.lit(True))


# -- materialised timelines -------------------------------------------------------------------------------------------


def materialize_golden(golden: DataFrame, path: str, shards: int = 64) -> None:
    """Write a golden timeline partitioned by shard."""
    golden.withColumn("shard", tl.shard(F.col("golden_id"), shards)).repartition("shard").write.mode("overwrite").partitionBy("shard").parquet(path)


def refresh_golden(spark: SparkSession, v: DataFrame, changed: DataFrame, path: str, resolve, shards: int = 64) -> None:
    """Recompute the golden records in ``changed`` (golden_id) and overwrite only the shards they lie in.

    ``resolve`` maps versions to a golden timeline. Untouched records of those shards are carried over as they are.
    """
    ids = changed.select("golden_id").distinct()
    touched = ids.select(tl.shard(F.col("golden_id"), shards).alias("shard")).distinct()
    old = spark.read.parquet(path)
    kept = old.join(touched, "shard", "left_semi").join(ids, "golden_id", "left_anti")
    new = resolve(v.join(ids, "golden_id", "left_semi")).withColumn("shard", tl.shard(F.col("golden_id"), shards))
    both = kept.select(*old.columns).unionByName(new.select(*old.columns))
    staged = f"{path}.staged"
    both.write.mode("overwrite").partitionBy("shard").parquet(staged)
    spark.read.schema(both.schema).parquet(staged).repartition("shard").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("shard").parquet(path)
