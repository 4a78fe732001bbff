"""Four styles of a hub: registry, consolidation, centralisation and coexistence."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class RegistryHub:
    """Keeps keys and the place of each record; attributes are fetched from the source when asked for."""

    def __init__(self) -> None:
        self.sources: dict[str, tuple[DataFrame, str]] = {}

    def index(self, name: str, source: DataFrame, key: str) -> DataFrame:
        """(golden_id, location) of a source's records; registers the source."""
        self.sources[name] = (source, key)
        return source.select(F.col(key).alias("golden_id"), F.lit(name).alias("location")).distinct()

    def resolve(self, index: DataFrame, name: str, columns: list[str]) -> DataFrame:
        """The wanted columns of the indexed records, read from the source now: only those columns are scanned."""
        source, key = self.sources[name]
        here = index.where(F.col("location") == name).select(F.col("golden_id").alias("key_"))
        return source.join(here, F.col(key) == F.col("key_"), "left_semi").select(*columns)


@dataclass
class ConsolidationHub:
    """Loads batches from living sources: each batch is the sources' newer state and replaces what it names."""

    key: str
    state: DataFrame | None = None
    batches: int = 0

    def load(self, batch: DataFrame) -> DataFrame:
        self.batches += 1
        self.state = batch if self.state is None else self.state.join(batch.select(self.key).distinct(), self.key, "left_anti").unionByName(batch)
        return self.state


@dataclass
class CentralHub:
    """Loads once; then the hub is the only place of change and source loads are refused."""

    key: str
    state: DataFrame | None = None

    def load(self, first: DataFrame) -> DataFrame:
        if self.state is not None:
            raise ValueError("a central hub is loaded once; edit its records in the hub")
        self.state = first
        return first

    def edit(self, where: Column, changes: dict[str, Column]) -> DataFrame:
        self.state = self.state.withColumns({c: F.when(where, v).otherwise(F.col(c)) for c, v in changes.items()})
        return self.state


@dataclass
class CoexistenceHub:
    """Routes domains to styles; their views are united by name."""

    views: dict[str, DataFrame] = field(default_factory=dict)

    def route(self, style: str, view: DataFrame) -> CoexistenceHub:
        self.views[style] = view.withColumn("style", F.lit(style))
        return self

    def union(self) -> DataFrame:
        out = None
        for v in self.views.values():
            out = v if out is None else out.unionByName(v)
        return out
