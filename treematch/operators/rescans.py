"""Joins that go back over their input: merge joins with marks, and binary structural joins."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from ..plans.pattern import Edge, Shape
from .lists import Counters, Elements
from .sweeps import path_sweep


#: Rows that a step of ``path_mpm_blocks`` makes at once, unless one element alone has more below it.
_BLOCK = 1 << 18


def path_mpm(shape: Shape, lists: list[Elements], counters: Counters, marks: str = "multi") -> Iterator[tuple]:
    """Path answers by rescanning, see ``path_mpm_blocks``."""
    for block in path_mpm_blocks(shape, lists, counters, marks):
        yield from map(tuple, block.tolist())


def path_mpm_blocks(shape: Shape, lists: list[Elements], counters: Counters, marks: str = "multi") -> Iterator[np.ndarray]:
    """Path answers by rescanning, as arrays of one row an answer, in root-to-leaf order.  For every element, the next list
    is read from a mark until past the element's end.

    'multi' keeps a mark for every level of nesting: inside one ancestor, the next list starts where the previous
    sibling's descendants may start.  'single' keeps one mark a list, moved by the root's elements only, so every
    intermediate element reads the list again from where the root's descendants start.

    What lies between a mark and an element's start is in no answer: it is passed by binary search, and counted as read.
    So ``elements_read`` is what stepping would read, while the work follows the partial answers.
    """
    n = len(shape.names)
    left, right, level = ([np.asarray(getattr(x, f), np.int64) for x in lists] for f in ("left", "right", "level"))
    roots = len(left[0])
    counters["elements_read"] += roots
    if not roots:
        return
    # marks follow the root: nothing before its start can lie under this or a later root
    floor = [None, *(np.searchsorted(left[q], left[0], "right") for q in range(1, n))]
    counters["elements_read"] += sum(int(floor[q][-1]) for q in range(1, n))

    def extend(q: int, prefix: np.ndarray, mark: np.ndarray) -> Iterator[np.ndarray]:
        """Answers that extend the rows of ``prefix``, which end in elements of q; list q + 1 is read from ``mark``."""
        if q + 1 == n:
            yield prefix
            return
        e, i = left[q + 1], prefix[:, q]
        at = np.maximum(mark, np.searchsorted(e, left[q][i], "right"))
        stop = np.maximum(at, np.searchsorted(e, right[q][i], "left"))
        counters["elements_read"] += int((stop - mark).sum()) + int((stop < len(e)).sum())
        ends = np.cumsum(stop - at)
        lo = 0
        while lo < len(prefix):
            done = ends[lo - 1] if lo else 0
            hi = max(lo + 1, int(np.searchsorted(ends, done + _BLOCK, "right")))
            many = (stop - at)[lo:hi]
            up = np.repeat(np.arange(lo, hi), many)
            below = np.arange(len(up)) - np.repeat(np.cumsum(many) - many, many) + at[up]
            gap = level[q + 1][below] - level[q][i[up]]
            fits = (shape.lo[q + 1] <= gap) & (gap <= shape.hi[q + 1])
            up, below = up[fits], below[fits]
            lo = hi
            if not len(up):
                continue
            rows = np.column_stack([prefix[up], below])
            marked = at  # of no use below the last list
            if q + 2 < n:
                marked = floor[q + 2][rows[:, 0]]
                if marks == "multi":
                    sibling = np.flatnonzero(up[1:] == up[:-1]) + 1
                    marked[sibling] = np.maximum(marked[sibling], np.searchsorted(left[q + 2], e[below[sibling - 1]], "right"))
            yield from extend(q + 1, rows, marked)

    for lo in range(0, roots, _BLOCK):
        some = np.arange(lo, min(roots, lo + _BLOCK))
        yield from extend(0, some[:, None], floor[1][some] if n > 1 else some)


def _pair(edge: Edge) -> Shape:
    return Shape(("a", "d"), (-1, 0), (1, edge.lo), (1 << 20, edge.hi), ((1,), ()))


def stack_join(a: Elements, d: Elements, edge: Edge, counters: Counters, order: str = "desc") -> Iterator[tuple]:
    """Pairs by one pass and one stack; 'desc' sorts by descendant, 'anc' by ancestor through self and inherited lists."""
    return path_sweep(_pair(edge), [a, d], counters, "leaf" if order == "desc" else "root")


def mpm_join(a: Elements, d: Elements, edge: Edge, counters: Counters) -> Iterator[tuple]:
    """Pairs by rescanning the descendants of nested ancestors."""
    return path_mpm(_pair(edge), [a, d], counters)
