"""Scalar and aggregate functions that have no built-in form."""

from __future__ import annotations

import html
import re
from html.entities import html5

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, pandas_udf


def _decoded(text: pa.Array) -> pa.Array:
    return pa.array([None if x is None else html.unescape(x) for x in text.to_pylist()], pa.string())


_CLOSED = re.compile(r"&(?:#[0-9]+|#[xX][0-9a-fA-F]+|[a-zA-Z][a-zA-Z0-9]*);")


def _decoded_closed(text: pa.Array) -> pa.Array:
    one = lambda m: html.unescape(m[0]) if m[0][1] == "#" else html5.get(m[0][1:], m[0])
    return pa.array([None if x is None else _CLOSED.sub(one, x) for x in text.to_pylist()], pa.string())


def decode_entities(text: Column, closed: bool = False) -> Column:
    """Markup entities as characters; null stays null.  With ``closed`` only those that end in a semicolon: a browser also
    takes a bare &amp or &lt, as the default does."""
    return arrow_udf(_decoded_closed if closed else _decoded, "string")(text)


def parse_dewey(code: Column) -> Column:
    """array<int> of a dotted path code such as 1.2.1; empty and null codes have no steps."""
    return F.when(F.coalesce(code, F.lit("")) == "", F.array().cast("array<int>")).otherwise(F.split(code, "[.]").cast("array<int>"))


def _nested(left: pd.Series, right: pd.Series) -> bool:
    ends: list[int] = []
    for low, high in sorted(zip(left, right)):
        while ends and ends[-1] < low:
            ends.pop()
        if low > high or (ends and ends[-1] < high):
            return False
        ends.append(high)
    return True


def _deepest(left: pd.Series, right: pd.Series) -> int:
    ends: list[int] = []
    most = 0
    for low, high in sorted(zip(left, right)):
        while ends and ends[-1] < low:
            ends.pop()
        ends.append(high)
        most = max(most, len(ends))
    return most


def is_well_nested(left: str, right: str) -> Column:
    """Aggregate: whether the intervals of a group nest or lie apart.  A group is a document that fits one task; larger
    ones are for ``validate_nodes``."""
    return pandas_udf(_nested, "boolean")(left, right)


def max_depth(left: str, right: str) -> Column:
    """Aggregate: the deepest nesting of the intervals of a group."""
    return pandas_udf(_deepest, "int")(left, right)
