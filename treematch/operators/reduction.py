"""Semi-join reduction of the candidates of one document or segment, on arrays.

Containment is all that is looked at: child and bounded edges count as descendant ones, which keeps a few nodes too many
and never drops one that an answer needs.
"""

from __future__ import annotations

import numpy as np

from ..plans.pattern import Shape


def bottom_up(shape: Shape, left: np.ndarray, right: np.ndarray, mask: np.ndarray, open_end: np.ndarray | None = None) -> np.ndarray:
    """``mask`` without the flags of nodes that lack a candidate of some child query node inside them.  Rows are sorted by
    left.  Nodes marked in ``open_end`` reach past what is seen here and keep their flags, but support nobody."""
    mask = mask.copy()
    closed = None if open_end is None else ~open_end
    for q in reversed(range(len(shape.names))):
        bit = np.int64(1 << q)
        for c in shape.children[q]:
            mine = np.flatnonzero(mask & bit if closed is None else (mask & bit != 0) & closed)
            below = mask & np.int64(1 << c) != 0
            starts = left[below if closed is None else below & closed]
            at = np.searchsorted(starts, left[mine], "right")
            has = np.zeros(len(mine), bool)
            inside = at < len(starts)
            has[inside] = starts[at[inside]] < right[mine[inside]]
            mask[mine[~has]] &= ~bit
    return mask


def top_down(shape: Shape, left: np.ndarray, right: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """``mask`` without the flags of nodes that have no candidate of their parent query node around them."""
    mask = mask.copy()
    for q in range(1, len(shape.names)):
        bit = np.int64(1 << q)
        mine = np.flatnonzero(mask & bit)
        above = np.flatnonzero(mask & np.int64(1 << shape.parent[q]))
        far = np.maximum.accumulate(right[above]) if len(above) else right[above]
        at = np.searchsorted(left[above], left[mine], "left") - 1
        has = np.zeros(len(mine), bool)
        inside = at >= 0
        has[inside] = far[at[inside]] > right[mine[inside]]
        mask[mine[~has]] &= ~bit
    return mask


def reduced(shape: Shape, left: np.ndarray, right: np.ndarray, mask: np.ndarray) -> np.ndarray:
    return top_down(shape, left, right, bottom_up(shape, left, right, mask))
