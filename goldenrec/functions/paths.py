"""Path expressions over nested attributes, compiled to Columns.

A path is names divided by ``/``; a step into an array maps over its elements, and ``[...]`` filters them by comparisons on
their fields: ``lines[qty>5]/price``, ``turns[role='user' and n>=2]/text``. A filter may also be a position from 1.
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_STEP = re.compile(r"(?P<name>\w+)(?:\[(?P<filter>[^\]]*)\])?$")
_TEST = re.compile(r"\s*(?P<field>\w+)\s*(?P<op>=|!=|<=|>=|<|>)\s*(?P<value>'[^']*'|-?\d+(?:\.\d+)?)\s*$")
_OPS: dict[str, Callable[[Column, Column], Column]] = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b}


def _tests(text: str) -> Callable[[Column], Column]:
    parts = []
    for one in re.split(r"\s+and\s+", text):
        m = _TEST.match(one)
        if not m:
            raise ValueError(f"not a comparison: {one!r}")
        raw = m["value"]
        value = raw[1:-1] if raw[0] == "'" else float(raw) if "." in raw else int(raw)
        parts.append((m["field"], _OPS[m["op"]], value))

    def holds(x: Column) -> Column:
        out = F.lit(True)
        for field, op, value in parts:
            out = out & op(x[field], F.lit(value))
        return out

    return holds


def _field(name: str) -> Callable[[Column], Column]:
    return lambda x: x[name]


def attribute_path(df: DataFrame, path: str) -> Column:
    """The Column that a path names in ``df``."""
    column: Column | None = None
    kind: T.DataType = df.schema
    for step in path.strip("/").split("/"):
        m = _STEP.match(step)
        if not m:
            raise ValueError(f"not a step: {step!r}")
        name = m["name"]
        inside = kind.elementType if isinstance(kind, T.ArrayType) else kind
        if not isinstance(inside, T.StructType) or name not in inside.fieldNames():
            raise ValueError(f"{path!r}: there is no {name!r} here")
        field = inside[name].dataType
        if column is None:
            column, kind = F.col(name), field
        elif isinstance(kind, T.ArrayType):
            column = F.transform(column, _field(name))
            kind = T.ArrayType(field)
            if isinstance(field, T.ArrayType):
                column, kind = F.flatten(column), field
        else:
            column, kind = column[name], field
        if m["filter"]:
            if not isinstance(kind, T.ArrayType):
                raise ValueError(f"{step!r} filters what is no array")
            if m["filter"].strip().isdigit():
                column, kind = F.get(column, F.lit(int(m["filter"]) - 1)), kind.elementType
            else:
                column = F.filter(column, _tests(m["filter"]))
    return column


#: The rule functions by name.
FUNCTIONS: dict[str, Callable[..., Column]] = {
    "upper": F.upper, "lower": F.lower, "initcap": F.initcap, "trim": F.trim, "concat": F.concat, "join": lambda sep, *c: F.concat_ws(sep, *c), "substring": F.substring,
    "replace": F.regexp_replace, "matches": lambda c, p: c.rlike(p), "length": F.length, "coalesce": F.coalesce, "empty": lambda c: c.isNull() | (F.trim(c) == ""),
    "and": lambda a, b: a & b, "or": lambda a, b: a | b, "not": lambda a: ~a, "min": F.least, "max": F.greatest, "soundex": F.soundex, "distance": F.levenshtein, "in": lambda c, *v: c.isin(*v),
}

#: (from, to): factor. Fixed values of units.
UNITS = {("kg", "g"): 1000.0, ("t", "kg"): 1000.0, ("m", "cm"): 100.0, ("km", "m"): 1000.0, ("h", "min"): 60.0, ("d", "h"): 24.0, ("l", "ml"): 1000.0}


def convert_unit(value: Column, source: str, target: str) -> Column:
    """A measure in another unit, along one known factor or its inverse."""
    if source == target:
        return value
    if (source, target) in UNITS:
        return value * UNITS[source, target]
    if (target, source) in UNITS:
        return value / UNITS[target, source]
    raise ValueError(f"no factor from {source} to {target}")
