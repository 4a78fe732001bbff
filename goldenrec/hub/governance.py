"""Drafts, workflow, access, audit and the catalogue."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from goldenrec.model import Metamodel

# -- drafts ----------------------------------------------------------------------------------------------------------

DRAFT = "draft_id string, target_kind string, target_id string, revision int, payload string, status string"


def draft_create(spark: SparkSession, rows: list[tuple[str, str, str, str]]) -> DataFrame:
    """Drafts (draft_id, target_kind, target_id, payload JSON) at revision 1. Targets are records or the model."""
    return spark.createDataFrame([(d, k, t, 1, p, "OPEN") for d, k, t, p in rows], DRAFT)


def drafts_of(df: DataFrame, target_id: str, columns: list[str], kind: str = "record") -> DataFrame:
    """A draft for each row of ``df``, its columns as the payload."""
    key = F.col(target_id).cast("string")
    return df.select(F.concat(F.lit("draft-"), key).alias("draft_id"), F.lit(kind).alias("target_kind"), key.alias("target_id"), F.lit(1).alias("revision"), F.to_json(F.struct(*columns)).alias("payload"), F.lit("OPEN").alias("status"))


def draft_revise(drafts: DataFrame, changes: DataFrame) -> DataFrame:
    """Append the next revision of each draft in ``changes`` (draft_id, payload)."""
    top = newest_drafts(drafts)
    new = top.drop("payload").join(changes.select("draft_id", "payload"), "draft_id").withColumn("revision", F.col("revision") + 1)
    return drafts.unionByName(new.select(*drafts.columns))


def newest_drafts(drafts: DataFrame) -> DataFrame:
    w = Window.partitionBy("draft_id").orderBy(F.desc("revision"))
    return drafts.withColumn("rank_", F.row_number().over(w)).where("rank_ = 1").drop("rank_")


def draft_publish(records: DataFrame, drafts: DataFrame, key: str, schema: str) -> DataFrame:
    """Records with the newest open drafts' values; attributes that a draft doesn't name stay."""
    said = newest_drafts(drafts).where("status = 'OPEN' AND target_kind = 'record'").select(F.col("target_id").alias("draft_target"), F.from_json("payload", schema).alias("p"))
    out = records.join(said, F.col(key).cast("string") == F.col("draft_target"), "left")
    fields = said.schema["p"].dataType.fieldNames()
    return out.withColumns({c: F.coalesce(F.col(f"p.{c}"), F.col(c)) for c in fields}).drop("draft_target", "p")


def draft_merge(base: DataFrame, mine: DataFrame, theirs: DataFrame, key: str, attributes: list[str]) -> DataFrame:
    """(key, attribute, resolution, value) of a three-way merge for attributes that either side changed.

    One side changed: its value. Both to the same: that value. Both differently: a conflict, no value.
    """
    a, b, c = base.alias("a"), mine.alias("b"), theirs.alias("c")
    rows = a.join(b, F.col(f"a.{key}") == F.col(f"b.{key}")).join(c, F.col(f"a.{key}") == F.col(f"c.{key}"))
    cells = []
    for x in attributes:
        o, m, t = (F.col(f"{side}.{x}") for side in "abc")
        kind = F.when(o.eqNullSafe(m) & o.eqNullSafe(t), None).when(m.eqNullSafe(t), "both").when(o.eqNullSafe(t), "mine").when(o.eqNullSafe(m), "theirs").otherwise("conflict")
        value = F.when(kind.isin("both", "mine"), m).when(kind == "theirs", t).cast("string")
        cells.append(F.struct(F.lit(x).alias("attribute"), kind.alias("resolution"), value.alias("value")))
    return rows.select(F.col(f"a.{key}").alias(key), F.inline(F.array(*cells))).where(F.col("resolution").isNotNull())


def publish_model(model: Metamodel, drafts: DataFrame) -> Metamodel:
    """The next revision of the model with the newest open model drafts' registries, JSON as in :meth:`Metamodel.to_json`; a
    payload of null drops the target. Without such drafts the model stays. Drafts of a model are few, a row a registry."""
    rows = newest_drafts(drafts).where("status = 'OPEN' AND target_kind = 'model'").orderBy("target_id").collect()
    if not rows:
        return model
    said = {r["target_id"]: json.loads(r["payload"]) for r in rows}
    new = Metamodel.from_json(json.dumps({"revision": 0, "registries": [p for p in said.values() if p]}))
    return model.evolve(*new.registries, drop=tuple(t for t, p in said.items() if not p))


def model_rows(spark: SparkSession, model: Metamodel) -> DataFrame:
    """(revision, registry, attribute, kind) of a model."""
    rows = [(model.revision, r.name, a.name, a.kind) for r in model.registries for a in r.attributes]
    return spark.createDataFrame(rows, "revision int, registry string, attribute string, kind string")


def drafts_from_conflicts(conflicts: DataFrame) -> DataFrame:
    """An open draft for each golden record with conflicting systems, for an operator to settle."""
    listed = conflicts.groupBy("golden_id").agg(F.array_sort(F.collect_list(F.struct("valid_from", "valid_to", "n_systems", "n_values"))).alias("conflicts"))
    return drafts_of(listed, "golden_id", ["conflicts"])


# -- workflow --------------------------------------------------------------------------------------------------------


@dataclass
class Workflow:
    """States and the events that lead between them; gateways are events with several targets by condition on the case."""

    start: str
    transitions: dict[tuple[str, str], str]

    def step(self, state: Column, event: Column) -> Column:
        out = state
        for (here, said), there in self.transitions.items():
            out = F.when((state == here) & (event == said), there).otherwise(out)
        return out

    @property
    def states(self) -> list[str]:
        return sorted({self.start, *(here for here, _ in self.transitions), *self.transitions.values()})

    def advance(self, events: DataFrame, case: str, event: str, order: list[str], chunk: int = 1000) -> DataFrame:
        """The state of every case after all its events in order.

        A case's events are folded in chunks: each makes a map from any state before it to the state after it, and the maps
        are folded in turn, so no task holds more of a long case than a chunk and its maps.
        """
        states = F.array(*[F.lit(s) for s in self.states])
        numbered = events.withColumn("chunk_", F.floor((F.row_number().over(Window.partitionBy(case).orderBy(*order)) - 1) / chunk))
        chunks = numbered.groupBy(case, "chunk_").agg(F.array_sort(F.collect_list(F.struct(*order, F.col(event).alias("event_")))).alias("es"))
        after = F.transform(states, lambda s: F.aggregate("es", s, lambda x, e: self.step(x, e["event_"])))
        maps = chunks.select(case, "chunk_", after.alias("after")).groupBy(case).agg(F.array_sort(F.collect_list(F.struct("chunk_", "after"))).alias("maps"))
        through = F.aggregate("maps", F.lit(self.start), lambda s, m: F.get(m["after"], (F.array_position(states, s) - 1).cast("int")))
        return maps.select(case, through.alias("state"))


@dataclass
class Activity:
    """A learned step of a workflow: a fitted model scores the cases, and its verdicts are events of them.

    Scores of ``sure`` or more are ``accepted``, those up to 1 - ``sure`` ``rejected``, the rest go to a person (``unsure``).
    """

    model: object
    accepted: str = "accept"
    rejected: str = "reject"
    unsure: str = "review"
    sure: float = 0.9

    def events(self, cases: DataFrame, case: str, event: str, *order: Column) -> DataFrame:
        """(case, event, order...) for rows of ``cases`` with the model's features."""
        score = F.col("score")
        said = F.when(score >= self.sure, self.accepted).when(score <= 1 - self.sure, self.rejected).otherwise(self.unsure)
        return self.model.transform(cases).select(case, said.alias(event), *order)


def sla_breaches(log: DataFrame, case: str, at: str, limit_us: int, tie: str) -> DataFrame:
    """(case, tie, gap_us): events whose successor in the case came later than the limit."""
    w = Window.partitionBy(case).orderBy(at, tie)
    gap = F.timestamp_diff("MICROSECOND", F.col(at), F.lead(at).over(w))
    return log.withColumn("gap_us", gap).where(F.col("gap_us") > limit_us).select(case, tie, "gap_us")


# -- access and audit --------------------------------------------------------------------------------------------------

ACTIONS = ("create", "read", "update", "delete")


@dataclass(frozen=True)
class Grant:
    """What a role may do to a registry: actions, the attributes it sees (all if empty) and the rows."""

    registry: str
    actions: frozenset[str]
    attributes: tuple[str, ...] = ()
    rows: Column | None = None


@dataclass
class Access:
    """Roles and their grants. ``administrator`` may do anything; ``operator`` and others what they are granted."""

    grants: dict[str, list[Grant]] = field(default_factory=dict)

    def grant(self, role: str, grant: Grant) -> Access:
        if unknown := grant.actions - set(ACTIONS):
            raise ValueError(f"no such actions: {sorted(unknown)}")
        self.grants.setdefault(role, []).append(grant)
        return self

    def authorise(self, role: str, action: str, registry: str, df: DataFrame) -> DataFrame:
        """The rows and columns of a registry that a role may act on; nothing granted raises."""
        if role == "administrator":
            return df
        own = [g for g in self.grants.get(role, []) if g.registry == registry and action in g.actions]
        if not own:
            raise PermissionError(f"{role} may not {action} {registry}")
        rows = F.lit(False)
        for g in own:
            rows = rows | (g.rows if g.rows is not None else F.lit(True))
        names = [c for c in df.columns if any(not g.attributes or c in g.attributes for g in own)]
        return df.where(rows).select(*names)


#: Audit levels from quiet to loud: each keeps what the ones before it keep. Fixed values.
LEVELS = ("error", "change", "search", "browse")


def audit(log: DataFrame, level: str) -> DataFrame:
    """The rows of an audit log (…, level) that a setting keeps."""
    return log.where(F.col("level").isin(*LEVELS[: LEVELS.index(level) + 1]))


# -- catalogue ---------------------------------------------------------------------------------------------------------


def catalog_entries(tables: dict[str, DataFrame], domain: dict[str, str], location: str) -> DataFrame:
    """(dataset, domain, location, column_name, data_type, position) of known tables, from schemas alone."""
    spark = next(iter(tables.values())).sparkSession
    rows = [(t, domain.get(t, "other"), f"{location}/{t}.parquet", f.name, f.dataType.simpleString(), i) for t, df in sorted(tables.items()) for i, f in enumerate(df.schema.fields)]
    return spark.createDataFrame(rows, "dataset string, domain string, location string, column_name string, data_type string, position int")


def lineage_closure(edges: DataFrame, max_rounds: int = 20) -> DataFrame:
    """(from_dataset, to_dataset, distance): everything a dataset feeds, at the shortest distance. Cycles end by themselves."""
    known = edges.select("from_dataset", "to_dataset").distinct().withColumn("distance", F.lit(1))
    frontier = known
    for n in range(2, max_rounds + 1):
        step = frontier.alias("f").join(edges.alias("e"), F.col("f.to_dataset") == F.col("e.from_dataset")).select(F.col("f.from_dataset"), F.col("e.to_dataset")).distinct()
        frontier = step.join(known, ["from_dataset", "to_dataset"], "left_anti").withColumn("distance", F.lit(n))
        if frontier.isEmpty():
            return known
        known = known.unionByName(frontier)
    raise RuntimeError(f"the chains are longer than {max_rounds}")
