"""Shared, never copied lists of partial answers.

A rope is None, ``(CAT, a, b)`` or ``(PRE, element, rest)``: the element set before every suffix that ``rest`` stands
for (a lone element where rest is None).  Ropes are never changed in place, so one can hang in several lists; joining is
one tuple whatever the lengths.
"""

from __future__ import annotations

CAT, PRE = 0, 1


def cat(a, b):
    return b if a is None else a if b is None else (CAT, a, b)


def pre(element, rest=None):
    return (PRE, element, rest)


def suffixes(rope, admits, depth: int = 0):
    """Tuples of the rope in order.  ``admits(depth, upper, lower)`` tests the edge between neighbours."""
    todo = [rope] if rope is not None else []
    while todo:
        r = todo.pop()
        if r[0] == CAT:
            todo.append(r[2])
            todo.append(r[1])
        elif r[2] is None:
            yield (r[1],)
        else:
            for rest in suffixes(r[2], admits, depth + 1):
                if admits(depth, r[1], rest[0]):
                    yield (r[1], *rest)
