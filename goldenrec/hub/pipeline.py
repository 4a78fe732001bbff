"""Pipelines over data and model: sequence, branch, per-record, sub-pipeline and model steps; modules and jobs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from datetime import UTC, datetime
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from goldenrec.model import Metamodel


class Step(Protocol):
    def run(self, df: DataFrame) -> DataFrame: ...


@dataclass(frozen=True)
class Apply:
    fn: Callable[[DataFrame], DataFrame]

    def run(self, df: DataFrame) -> DataFrame:
        return df.transform(self.fn)


@dataclass(frozen=True)
class ForEachRecord:
    """Columns computed record by record, in parallel over partitions."""

    columns: dict[str, Column]

    def run(self, df: DataFrame) -> DataFrame:
        return df.withColumns(self.columns)


@dataclass(frozen=True)
class Pipeline:
    steps: tuple[Step, ...]

    def run(self, df: DataFrame) -> DataFrame:
        for s in self.steps:
            df = s.run(df)
        return df


@dataclass(frozen=True)
class Call:
    pipeline: Pipeline

    def run(self, df: DataFrame) -> DataFrame:
        return self.pipeline.run(df)


@dataclass(frozen=True)
class Branch:
    """Records for which the predicate holds go one way, all others, null predicates too, the other; the ways join again."""

    predicate: Column
    then: Step
    otherwise: Step

    def run(self, df: DataFrame) -> DataFrame:
        holds = F.coalesce(self.predicate, F.lit(False))
        return self.then.run(df.where(holds)).unionByName(self.otherwise.run(df.where(~holds)))


@dataclass
class ModelStep:
    """Changes the model on the way; data pass unchanged."""

    change: Callable[[Metamodel], Metamodel]
    model: Metamodel

    def run(self, df: DataFrame) -> DataFrame:
        self.model = self.change(self.model)
        return df


@dataclass
class Job:
    """A named run of a pipeline that leaves a row in the operation log."""

    name: str
    pipeline: Pipeline
    actor: str = "system"
    log: list[tuple[str, str, str, datetime]] = field(default_factory=list)

    def run(self, df: DataFrame, sink: Callable[[DataFrame], None]) -> str:
        operation = f"{self.name}-{len(self.log) + 1}"
        self.log.append((operation, self.name, self.actor, datetime.now(UTC).replace(tzinfo=None)))
        sink(self.pipeline.run(df))
        return operation

    def operation_log(self, spark) -> DataFrame:
        return spark.createDataFrame(self.log, "operation_id string, kind string, actor string, started_at timestamp_ntz")


class Module(Protocol):
    name: str
    needs: tuple[str, ...]

    def init(self) -> None: ...
    def configure(self, settings: dict) -> None: ...
    def start(self) -> None: ...
    def verify(self) -> bool: ...


class System:
    """Boots modules in the order of their needs; a missing need, a cycle or a failed check stops it."""

    def __init__(self, *modules: Module):
        self.modules = {m.name: m for m in modules}

    def order(self) -> list[str]:
        done: list[str] = []

        def visit(name: str, way: tuple[str, ...]) -> None:
            if name in way:
                raise ValueError(f"modules need each other: {' > '.join((*way, name))}")
            if name not in self.modules:
                raise ValueError(f"{way[-1]} needs {name}, which is not there")
            if name not in done:
                for n in self.modules[name].needs:
                    visit(n, (*way, name))
                done.append(name)

        for name in sorted(self.modules):
            visit(name, ())
        return done

    def boot(self, settings: dict[str, dict] | None = None) -> list[str]:
        order = self.order()
        for act in ("init", "configure", "start"):
            for name in order:
                m = self.modules[name]
                m.configure((settings or {}).get(name, {})) if act == "configure" else getattr(m, act)()
        for name in order:
            if not self.modules[name].verify():
                raise RuntimeError(f"{name} did not start")
        return order
