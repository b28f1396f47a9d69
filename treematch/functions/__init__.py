"""Column functions on region codes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(side: str, name: str) -> Column:
    return F.col(f"{side}.{name}")


def is_desc(a: str, d: str) -> Column:
    """Node ``d`` lies strictly inside node ``a``; both are aliases of node tables."""
    return (_c(a, "doc_id") == _c(d, "doc_id")) & (_c(a, "left") < _c(d, "left")) & (_c(d, "right") < _c(a, "right"))


def within(a: str, d: str, lo: int, hi: int) -> Column:
    gap = _c(d, "level") - _c(a, "level")
    return is_desc(a, d) & gap.between(lo, hi)


def is_child(p: str, c: str) -> Column:
    return within(p, c, 1, 1)


def follows(first: str, second: str) -> Column:
    """``second`` starts after ``first`` has ended."""
    return (_c(first, "doc_id") == _c(second, "doc_id")) & (_c(first, "right") < _c(second, "left"))


def following_sibling(a: str, b: str) -> Column:
    return (_c(a, "doc_id") == _c(b, "doc_id")) & (_c(a, "parent_left") == _c(b, "parent_left")) & (_c(a, "left") < _c(b, "left"))


def interval_case(x: str, y: str) -> Column:
    """How x lies to y: 1 before, 2 contains, 3 inside, 4 after; null in different documents or for the same node."""
    same = _c(x, "doc_id") == _c(y, "doc_id")
    return (
        F.when(same & (_c(x, "right") < _c(y, "left")), 1)
        .when(same & (_c(x, "left") < _c(y, "left")) & (_c(x, "right") > _c(y, "right")), 2)
        .when(same & (_c(x, "left") > _c(y, "left")) & (_c(x, "right") < _c(y, "right")), 3)
        .when(same & (_c(x, "left") > _c(y, "right")), 4)
    )


def leaf_end(side: str) -> Column:
    """A word is a point: its end is its start."""
    return F.coalesce(_c(side, "right"), _c(side, "left"))
