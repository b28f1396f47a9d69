"""Twigs over documents too large for one task.

A document is cut into segments of its codes.  A node that ends in the segment where it starts has all its descendants
there, so whether it can be in an answer is found inside the segment.  The others, the *spine*, are at most as many for
each cut as the tree is deep.  Three steps:

1. every segment is reduced bottom up by itself; its spine nodes leave, with the first and the last start of what
   survived for every query node;
2. the spine of a document, at most segments * (depth + query nodes) rows, is reduced with these bounds bottom up, then
   top down, which needs nothing else, since ancestors of spine nodes are spine nodes;
3. every segment meets the spine nodes that overlap it, reduces top down, and sweeps each branch for the leaves that
   start in it.

Branch solutions then meet by joins on the query nodes they share.  No task holds more than a segment or a spine.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Shape, TwigPattern
from .lists import Counters, Elements
from .reduction import bottom_up, top_down
from .run import streams, with_segments
from .sweeps import path_sweep

_EMIT = 50_000
_SPINE = pa.schema([("doc_id", pa.int64()), ("segment", pa.int32()), ("last", pa.int32()), ("q", pa.int32()), ("left", pa.int64()), ("right", pa.int64()), ("level", pa.int32()), ("qmask", pa.int64()), ("ref", pa.int64())])
_SPINE_DDL = "doc_id bigint, segment int, last int, q int, left bigint, right bigint, level int, qmask bigint, ref bigint"


def _sorted(t: pa.Table, *names: str) -> list[np.ndarray]:
    t = t.sort_by("left")
    return [t.column(n).to_numpy() for n in names]


def _local(shape: Shape, t: pa.Table):
    """The rows of a segment, by left: reduced masks, and which rows are spine."""
    left, right, level, mask, ref, s0, s1 = _sorted(t, "left", "right", "level", "qmask", "ref", "s0", "s1")
    spine = s1 > s0
    return left, right, level, bottom_up(shape, left, right, mask, spine), ref, spine, s1


def _bounds(shape: Shape):
    """Step 1: the spine rows (q = -1), and a row for each query node with survivors: its first start as ``left``, its last
    as ``right``."""

    def run(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        doc, segment = key[0].as_py(), key[1].as_py()
        left, right, level, mask, ref, spine, s1 = _local(shape, t)
        rows = [(doc, segment, int(s1[i]), -1, left[i], right[i], level[i], mask[i], ref[i]) for i in np.flatnonzero(spine)]
        for q in range(len(shape.names)):
            own = left[(mask & np.int64(1 << q) != 0) & ~spine]
            if len(own):
                rows.append((doc, segment, segment, q, own[0], own[-1], 0, 0, 0))
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _SPINE)], schema=_SPINE) if rows else _SPINE.empty_table()

    return run


def _spine(shape: Shape):
    """Step 2.  A bound's two starts stand for all survivors of its segment: a spine node that starts in the segment holds
    one of them if the last lies past its start, one that started before it if the first lies before its end."""

    def run(t: pa.Table) -> pa.Table:
        doc, segment, last, q, left, right, level, mask, ref = _sorted(t, *_SPINE.names)
        node = q < 0
        spine_left, spine_right, flags = left[node], right[node], mask[node].copy()
        points = {}
        for k in range(len(shape.names)):
            own = q == k
            points[k] = np.sort(np.concatenate([left[own], right[own]]))
        for k in reversed(range(len(shape.names))):
            bit = np.int64(1 << k)
            for c in shape.children[k]:
                starts = np.sort(np.concatenate([points[c], spine_left[flags & np.int64(1 << c) != 0]]))
                mine = np.flatnonzero(flags & bit)
                at = np.searchsorted(starts, spine_left[mine], "right")
                has = np.zeros(len(mine), bool)
                inside = at < len(starts)
                has[inside] = starts[at[inside]] < spine_right[mine[inside]]
                flags[mine[~has]] &= ~bit
        flags = top_down(shape, spine_left, spine_right, flags)
        keep = flags != 0
        columns = [doc[node], segment[node], last[node], q[node], spine_left, spine_right, level[node], flags, ref[node]]
        return pa.Table.from_arrays([pa.array(c[keep], f.type) for c, f in zip(columns, _SPINE)], schema=_SPINE)

    return run


def _branch_shape(shape: Shape, branch: list[int]) -> Shape:
    n = len(branch)
    return Shape(tuple(shape.names[q] for q in branch), tuple(range(-1, n - 1)), tuple(shape.lo[q] for q in branch), tuple(shape.hi[q] for q in branch), tuple((k + 1,) if k + 1 < n else () for k in range(n)))


def _sweep(shape: Shape):
    """Step 3: the branch solutions whose leaves start in the segment."""
    n = len(shape.names)
    schema = pa.schema([("doc_id", pa.int64()), ("branch", pa.int32()), *((f"p{q}", pa.int64()) for q in range(n))])

    def run(key, t: pa.Table, spine: pa.Table) -> Iterator[pa.RecordBatch]:
        if not t.num_rows:
            return
        doc, segment = key[0].as_py(), key[1].as_py()
        left, right, level, mask, ref, crossing, _ = _local(shape, t)
        own = ~crossing
        begin, a, b, lev, flags, name = _sorted(spine, "segment", "left", "right", "level", "qmask", "ref") if spine.num_rows else [np.array([], np.int64)] * 6
        here = np.concatenate([np.ones(int(own.sum()), bool), begin == segment])
        left, right, level, mask, ref = (np.concatenate([x[own], y]) for x, y in ((left, a), (right, b), (level, lev), (mask, flags), (ref, name)))
        order = np.argsort(left, kind="stable")
        left, right, level, mask, ref, here = (x[order] for x in (left, right, level, mask, ref, here))
        mask = top_down(shape, left, right, mask)
        for k, branch in enumerate(shape.branches):
            lists, refs = [], []
            for q in branch:
                at = np.flatnonzero((mask & np.int64(1 << q) != 0) & (here if q == branch[-1] else True))
                lists.append(Elements(left[at].tolist(), right[at].tolist(), level[at].tolist()))
                refs.append(ref[at])
            held: list[tuple] = []
            for answer in path_sweep(_branch_shape(shape, branch), lists, Counters()):
                held.append(answer)
                if len(held) == _EMIT:
                    yield packed(doc, k, branch, held, refs)
                    held = []
            if held:
                yield packed(doc, k, branch, held, refs)

    def packed(doc, k, branch, held, refs):
        found = np.array(held, np.int64).reshape(-1, len(branch))
        columns = [pa.array(refs[branch.index(q)][found[:, branch.index(q)]]) if q in branch else pa.nulls(len(found), pa.int64()) for q in range(n)]
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(found), doc)), pa.array(np.full(len(found), k, np.int32)), *columns], schema=schema)

    def table(key: tuple[pa.Scalar, ...], t: pa.Table, spine: pa.Table) -> pa.Table:
        return pa.Table.from_batches(run(key, t, spine), schema)

    return table, ", ".join(f"{f.name} {'int' if f.name == 'branch' else 'bigint'}" for f in schema)


def branch_solutions(nodes: DataFrame, pattern: TwigPattern, segments: int) -> DataFrame:
    """(doc_id, branch, one column a query node); the query nodes of other branches are null."""
    shape = pattern.shape()
    placed = with_segments(streams(nodes, pattern), segments)
    local = placed.groupBy("doc_id", F.col("s0").alias("segment"))
    bounds = local.applyInArrow(_bounds(shape), _SPINE_DDL)
    spine = bounds.groupBy("doc_id").applyInArrow(_spine(shape), _SPINE_DDL)
    each = spine.withColumn("at", F.explode(F.sequence("segment", "last")))
    body, ddl = _sweep(shape)
    met = local.cogroup(each.groupBy("doc_id", F.col("at"))).applyInArrow(body, ddl)
    return met.select("doc_id", "branch", *(F.col(f"p{q}").alias(name) for q, name in enumerate(shape.names)))
