"""The metamodel: registries, lookups, attributes and references, and the schemas generated from them."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The open end of a validity period, and the status values: fixed values of the data model.
OPEN_END = "9999-12-31"
ACTIVE, INACTIVE, MERGED = "ACTIVE", "INACTIVE", "MERGED"
#: Header columns of a version row; all others are its attributes.
VERSION = ("golden_id", "source_record_id", "source_system", "revision", "valid_from", "valid_to", "create_date", "update_date", "status", "operation_id")

SCALARS = {"string": T.StringType(), "long": T.LongType(), "double": T.DoubleType(), "money": T.LongType(), "boolean": T.BooleanType(), "date": T.DateType(), "timestamp": T.TimestampNTZType(), "file": T.BinaryType(), "variant": T.VariantType()}


def attributes_of(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c not in VERSION and c not in ("period_from", "period_to")]


@dataclass(frozen=True)
class Attribute:
    """``kind`` is a scalar, ``enum``, ``reference`` or ``nested``; ``array`` makes a list of it."""

    name: str
    kind: str = "string"
    required: bool = False
    array: bool = False
    values: tuple[str, ...] = ()
    target: str = ""
    nested: tuple[Attribute, ...] = ()

    def data_type(self) -> T.DataType:
        if self.kind == "nested":
            own: T.DataType = T.StructType([T.StructField(a.name, a.data_type()) for a in self.nested])
        elif self.kind == "reference":
            own = T.StructType([T.StructField("registry", T.StringType()), T.StructField("golden_id", T.LongType())])
        else:
            own = T.StringType() if self.kind == "enum" else SCALARS[self.kind]
        return T.ArrayType(own) if self.array else own


@dataclass(frozen=True)
class RegistryDef:
    name: str
    attributes: tuple[Attribute, ...]
    kind: str = "registry"  # or "lookup"

    def to_struct(self) -> T.StructType:
        return T.StructType([T.StructField(a.name, a.data_type(), not a.required) for a in self.attributes])


@dataclass(frozen=True)
class Metamodel:
    """A revision of the model. Edits give a new revision; earlier ones stay in ``history`` as JSON."""

    registries: tuple[RegistryDef, ...] = ()
    revision: int = 1
    history: tuple[str, ...] = field(default=(), compare=False)

    def registry(self, name: str) -> RegistryDef:
        for r in self.registries:
            if r.name == name:
                return r
        raise KeyError(f"no registry named {name}")

    def to_json(self) -> str:
        return json.dumps({"revision": self.revision, "registries": [asdict(r) for r in self.registries]}, sort_keys=True)

    @staticmethod
    def from_json(text: str) -> Metamodel:
        def attribute(x: dict) -> Attribute:
            return Attribute(**{**x, "values": tuple(x["values"]), "nested": tuple(attribute(n) for n in x["nested"])})

        said = json.loads(text)
        return Metamodel(tuple(RegistryDef(r["name"], tuple(attribute(a) for a in r["attributes"]), r["kind"]) for r in said["registries"]), said["revision"])

    def evolve(self, *changed: RegistryDef, drop: tuple[str, ...] = ()) -> Metamodel:
        """The next revision: registries of the same name are replaced, new ones added, those in ``drop`` removed."""
        new = {r.name: r for r in self.registries if r.name not in drop} | {r.name: r for r in changed}
        return replace(self, registries=tuple(new.values()), revision=self.revision + 1, history=(*self.history, self.to_json()))

    def register_views(self, spark: SparkSession, tables: dict[str, DataFrame]) -> list[str]:
        """A temporary view per registry that has a table, its columns in the model's order and types."""
        names = []
        for r in self.registries:
            if r.name in tables:
                conform(tables[r.name], r).select(*[a.name for a in r.attributes]).createOrReplaceTempView(r.name)
                names.append(r.name)
        return names


def conform(df: DataFrame, registry: RegistryDef, lookups: dict[str, DataFrame] | None = None) -> DataFrame:
    """``df`` cast to the registry's types, with ``violations``: what could not be cast, is missing, or is no value of an enum."""
    checks: list[Column] = []
    out = {}
    for a in registry.attributes:
        given = F.col(a.name) if a.name in df.columns else F.lit(None)
        target = a.data_type()
        value = given.try_cast(target) if not isinstance(target, (T.StructType, T.ArrayType)) else given.cast(target) if a.name in df.columns else F.lit(None).cast(target)
        out[a.name] = value
        checks.append(F.when(given.isNotNull() & value.isNull(), F.lit(f"{a.name}: type")))
        if a.required:
            checks.append(F.when(given.isNull(), F.lit(f"{a.name}: required")))
        if a.kind == "enum" and a.values:
            bad = ~value.isin(*a.values) if not a.array else F.exists(value, lambda x: ~x.isin(*a.values))  # noqa: B023
            checks.append(F.when(value.isNotNull() & bad, F.lit(f"{a.name}: enum")))
    kept = [c for c in df.columns if c not in out]
    return df.select(*kept, *[v.alias(k) for k, v in out.items()], F.array_compact(F.array(*checks)).alias("violations"))


def payload_to_xml(df: DataFrame, attributes: list[str], tag: str = "version", column: str = "payload_xml") -> DataFrame:
    """Attributes as one XML document a row, in place of their columns."""
    return df.withColumn(column, F.to_xml(F.struct(*attributes), {"rowTag": tag})).drop(*attributes)


def payload_from_xml(df: DataFrame, schema: T.StructType, tag: str = "version", column: str = "payload_xml") -> DataFrame:
    return df.withColumn(column, F.from_xml(F.col(column), schema, {"rowTag": tag})).select(*[c for c in df.columns if c != column], f"{column}.*")
