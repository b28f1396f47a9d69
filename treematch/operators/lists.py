"""Sorted element lists of one document, cursors over them, and the index of bounding segments."""

from __future__ import annotations

from bisect import bisect_left, bisect_right

INF = float("inf")


class Elements:
    """Elements of one stream, by ascending left."""

    __slots__ = ("left", "right", "level")

    def __init__(self, left, right, level):
        self.left, self.right, self.level = left, right, level

    def __len__(self) -> int:
        return len(self.left)


class Counters(dict):
    """Counts by name."""

    def __missing__(self, key):
        return 0

    def top(self, key: str, value: int) -> None:
        if value > self[key]:
            self[key] = value


class ListCursor:
    """Reads a list from front to back; every position is an element."""

    leaf = True

    def __init__(self, elements: Elements, counters: Counters):
        self.e, self.at, self.counters = elements, 0, counters
        self._load()

    def _load(self) -> None:
        if self.at < len(self.e.left):
            self.left, self.right = self.e.left[self.at], self.e.right[self.at]
            self.counters["elements_read"] += 1
        else:
            self.left = self.right = INF

    def advance(self) -> None:
        self.at += 1
        self._load()

    def _go(self, to: int) -> None:
        self.counters["elements_read"] += to - self.at - 1  # those passed over; the one arrived at is counted by _load
        self.at = to
        self._load()

    def past_ends(self, left) -> None:
        """Advance over elements that end before ``left``; each is read."""
        right, to = self.e.right, self.at
        while to < len(right) and right[to] < left:
            to += 1
        if to > self.at:
            self._go(to)

    def past_starts(self, left) -> None:
        """Advance over this element and those that start at ``left`` or before; each is read."""
        self._go(bisect_right(self.e.left, left, self.at + 1))


class SegmentTree:
    """Pages of ``fanout`` slots.  A slot of level 0 is an element; a slot of a higher level bounds one page below by
    its least left and its greatest right, so slots of a page are ordered by left while their ranges may overlap."""

    def __init__(self, elements: Elements, fanout: int = 32):
        if fanout < 2:
            raise ValueError("a page needs two slots at least")
        self.elements, self.fanout = elements, fanout
        self.lefts, self.rights = [list(elements.left)], [list(elements.right)]
        self._build_from(0)

    def _build_from(self, level: int) -> None:
        f = self.fanout
        del self.lefts[level + 1 :], self.rights[level + 1 :]
        while len(self.lefts[-1]) > f:
            low, high = self.lefts[-1], self.rights[-1]
            self.lefts.append(low[::f])
            self.rights.append([max(high[i : i + f]) for i in range(0, len(high), f)])

    @property
    def height(self) -> int:
        return len(self.lefts)

    def insert(self, left: int, right: int, level: int) -> None:
        """Small in-memory maintenance: slots from the place of insertion on shift, and their bounds follow."""
        e = self.elements
        at = bisect_left(e.left, left)
        e.left.insert(at, left)
        e.right.insert(at, right)
        e.level.insert(at, level)
        self.lefts[0], self.rights[0] = list(e.left), list(e.right)
        self._build_from(0)

    def pages(self, level: int) -> list[tuple[int, int]]:
        return list(zip(self.lefts[level], self.rights[level]))


class SegmentCursor:
    """Moves over a segment tree: ``advance`` to the next slot, climbing at a page's end; ``drill`` to the first slot of
    the page below."""

    def __init__(self, tree: SegmentTree, counters: Counters):
        self.tree, self.e, self.counters = tree, tree.elements, counters
        self.depth, self.at = tree.height - 1, 0
        self._load()

    @property
    def leaf(self) -> bool:
        return self.depth == 0

    def _load(self) -> None:
        low = self.tree.lefts[self.depth]
        if self.at < len(low):
            self.left, self.right = low[self.at], self.tree.rights[self.depth][self.at]
            self.counters["leaf_slots" if self.depth == 0 else "inner_slots"] += 1
            if self.depth == 0:
                self.counters["elements_read"] += 1
        else:
            self.left = self.right = INF

    def advance(self) -> None:
        t, f = self.tree, self.tree.fanout
        self.at += 1
        while self.depth < t.height - 1 and (self.at % f == 0 or self.at >= len(t.lefts[self.depth])):
            self.at = (self.at - 1) // f + 1
            self.depth += 1
        self._load()

    def past_ends(self, left) -> None:
        while self.right < left:
            self.advance()

    def drill(self) -> None:
        self.at *= self.tree.fanout
        self.depth -= 1
        self._load()


def cursor(elements: Elements, counters: Counters, fanout: int | None = None):
    return ListCursor(elements, counters) if fanout is None else SegmentCursor(SegmentTree(elements, fanout), counters)


def first_after(elements: Elements, left: int) -> int:
    return bisect_right(elements.left, left)
