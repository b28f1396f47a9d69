"""Holistic sweeps over the element lists of one document.

A stack entry is ``[element index, pointer into the parent's stack, self ropes, inherited ropes, ...]``.  Elements of a
live stack nest, so the entries at or below a pointer are exactly the ancestors among the parent's elements.

Rules that the methods rest on and that tests pin down:

* one data node may sit in several lists; at equal left the deeper query node goes first, so a node never supports
  itself;
* an exhausted list counts as infinitely far: it drains its parent's list, is left out of the choice of the next head,
  and does not stop other branches from meeting entries that are already stacked;
* before an entry leaves its stack, entries of query nodes below that point at it or above it leave first.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import pairwise

import numpy as np

from ..plans.pattern import Shape
from .lists import INF, Counters, Elements, cursor
from .ropes import cat, pre, suffixes


class Stacks:
    """One stack per query node, with optional root-ordered emission through self and inherited ropes."""

    def __init__(self, shape: Shape, lists: list[Elements], counters: Counters, ropes: bool, emit=None):
        self.shape, self.lists, self.counters, self.ropes, self.emit = shape, lists, counters, ropes, emit
        self.items: list[list[list]] = [[] for _ in shape.names]
        self.leaf_ids = {q: self._leaves_below(q) for q in range(len(shape.names))}

    def _leaves_below(self, q: int) -> list[int]:
        kids = self.shape.children[q]
        return [q] if not kids else [x for c in kids for x in self._leaves_below(c)]

    def clean(self, q: int, left) -> None:
        """Drop the entries of q that end before ``left``."""
        s, right = self.items[q], self.lists[q].right
        while s and right[s[-1][0]] < left:
            if self.ropes:
                self._leave(q)
            else:
                s.pop()

    def push(self, q: int, i: int) -> list:
        up = self.shape.parent[q]
        entry = [i, len(self.items[up]) - 1 if up >= 0 else -1, {}, {}]
        self.items[q].append(entry)
        self.counters["pushed"] += 1
        self.counters.top(f"peak_stack_{self.shape.names[q]}", len(self.items[q]))
        return entry

    def flush(self) -> None:
        """End of the document: everything leaves, deepest query node first."""
        for q in reversed(range(len(self.items))):
            while self.items[q]:
                self._leave(q)

    def _leave(self, q: int) -> None:
        """Pop the top of q, and hand its partial answers on.

        Parents between the entry's pointer and the pointer of the entry below have only this entry: its answers go to
        them.  Parents further down also have the entry below: they will get the answers through what it inherits.
        """
        s = self.items[q]
        k = len(s) - 1
        for c in self.shape.children[q]:
            while self.items[c] and self.items[c][-1][1] >= k:
                self._leave(c)
        i, pointer, own, inherited = s.pop()
        up = self.shape.parent[q]
        leaf = not self.shape.children[q]
        below = s[-1] if s else None
        for b in self.leaf_ids[q]:
            mine = pre(i) if leaf else own.get(b)
            rope = cat(mine, inherited.get(b))
            if rope is None:
                continue
            if up < 0:
                if below is None:
                    self.emit(b, rope)
                else:
                    below[3][b] = cat(below[3].get(b), rope)
                continue
            parents = self.items[up]
            low = below[1] if below is not None else -1
            for j in range(low + 1, pointer + 1):
                p = parents[j]
                p[2][b] = cat(p[2].get(b), pre(p[0], rope))
            if below is not None and low >= 0:
                below[3][b] = cat(below[3].get(b), rope)


def _admit(shape: Shape, lists: list[Elements], branch: list[int]):
    """Edge test for ropes of a branch, or one that is always true."""
    if all(shape.lo[q] <= 1 and shape.hi[q] >= 1 << 20 for q in branch[1:]):
        return lambda depth, upper, lower: True

    def admits(depth: int, upper: int, lower: int) -> bool:
        a, d = branch[depth], branch[depth + 1]
        return shape.lo[d] <= lists[d].level[lower] - lists[a].level[upper] <= shape.hi[d]

    return admits


def expand_leaf(shape: Shape, lists: list[Elements], stacks: Stacks, branch: list[int], entry: list) -> Iterator[tuple]:
    """Tuples of a leaf entry, ordered from the leaf upwards; of a child edge only the pointed-at entry can match, of a
    bounded edge only the nearest ``hi``."""

    def up(k: int, i: int, pointer: int) -> Iterator[tuple]:
        if k == 0:
            yield (i,)
            return
        q, p = branch[k], branch[k - 1]
        lo, hi, level, above = shape.lo[q], shape.hi[q], lists[q].level[i], stacks.items[p]
        first = 0 if hi > pointer else pointer + 1 - hi
        for j in range(first, pointer + 1):
            e = above[j]
            if lo <= level - lists[p].level[e[0]] <= hi:
                for t in up(k - 1, e[0], e[1]):
                    yield (*t, i)

    return up(len(branch) - 1, entry[0], entry[1])


def path_sweep(shape: Shape, lists: list[Elements], counters: Counters, order: str = "leaf", fanout: int | None = None) -> Iterator[tuple]:
    """Answers of a path: element indices, one per query node.  ``order``: leaf (from the leaf up), root, or count,
    which yields one number without expanding an answer."""
    if fanout is None and order != "root":
        yield from _plain_path_sweep(shape, lists, counters, order == "count")
        return
    n = len(shape.names)
    branch, leaf = list(range(n)), n - 1
    out: list[tuple] = []
    admits = _admit(shape, lists, branch)
    stacks = Stacks(shape, lists, counters, order == "root", lambda b, rope: out.extend(suffixes(rope, admits)))
    heads = [cursor(x, counters, fanout) for x in lists]
    while heads[leaf].left != INF:
        q = min(range(n), key=lambda k: (heads[k].left, -k))
        h = heads[q]
        if order == "root":
            for k in reversed(range(n)):
                stacks.clean(k, h.left)
        else:
            for k in range(n):
                stacks.clean(k, h.left)
        if not h.leaf:
            if q and not stacks.items[q - 1] and heads[q - 1].left > h.right:
                h.advance()
            else:
                h.drill()
            continue
        if q == 0 or stacks.items[q - 1]:
            entry = stacks.push(q, h.at)
            if q == leaf:
                if order == "root":
                    stacks._leave(q)
                    if out:
                        yield from out
                        out.clear()
                else:
                    yield from expand_leaf(shape, lists, stacks, branch, entry)
                    stacks.items[q].pop()
        h.advance()
        if out:
            yield from out
            out.clear()
    if order == "root":
        stacks.flush()
        yield from out


def _plain_path_sweep(shape: Shape, lists: list[Elements], counters: Counters, counting: bool) -> Iterator[tuple]:
    """``path_sweep`` without index and ropes: the order of all heads is known beforehand, so it is sorted once.

    Stack entries are (end, element, pointer, level, running number of partial answers).  Only the parent's stack and the
    own one are cleaned before a push: an entry at or below the pointer of a live entry is itself live.
    """
    n, leaf = len(shape.names), len(shape.names) - 1
    if not all(map(len, lists)):
        if counting:
            yield (0,)
        return
    at = np.concatenate([np.asarray(x.left, np.int64) for x in lists])
    of = np.concatenate([np.full(len(x), q, np.int64) for q, x in enumerate(lists)])
    nth = np.concatenate([np.arange(len(x)) for x in lists])
    order = np.lexsort((-of, at))
    order = order[: int(np.flatnonzero(of[order] == leaf)[-1]) + 1]
    rights = np.concatenate([np.asarray(x.right, np.int64) for x in lists])
    levels = np.concatenate([np.asarray(x.level, np.int64) for x in lists])
    stacks: list[list[tuple]] = [[] for _ in range(n)]
    peaks, pushed, total = [0] * n, 0, 0
    free = [shape.lo[q] <= 1 and shape.hi[q] >= 1 << 20 for q in range(n)]

    def up(q: int, level: int, pointer: int, below: tuple) -> Iterator[tuple]:
        """Answers that end in ``below``, whose topmost node is of query node q."""
        above, lo, hi = stacks[q - 1], shape.lo[q], shape.hi[q]
        for j in range(0 if hi > pointer else pointer + 1 - hi, pointer + 1):
            e = above[j]
            if lo <= level - e[3] <= hi:
                if q == 1:
                    yield (e[1], *below)
                else:
                    yield from up(q - 1, e[3], e[2], (e[1], *below))

    for left, right, q, i, level in zip(at[order].tolist(), rights[order].tolist(), of[order].tolist(), nth[order].tolist(), levels[order].tolist()):
        pointer, here = -1, 1
        if q:
            above = stacks[q - 1]
            while above and above[-1][0] < left:
                above.pop()
            if not above:
                continue
            pointer = len(above) - 1
            if counting:
                if free[q]:
                    here = above[-1][4]
                else:
                    lo, hi = shape.lo[q], shape.hi[q]
                    here = sum(e[4] - (above[j - 1][4] if j else 0) for j, e in enumerate(above) if j > pointer - hi and lo <= level - e[3] <= hi)
        pushed += 1
        if q == leaf:
            peaks[q] = 1
            if counting:
                total += here
            elif q == 0:
                yield (i,)
            else:
                yield from up(q, level, pointer, (i,))
            continue
        own = stacks[q]
        while own and own[-1][0] < left:
            own.pop()
        own.append((right, i, pointer, level, here + (own[-1][4] if own else 0)))
        if len(own) > peaks[q]:
            peaks[q] = len(own)
    counters["elements_read"] += len(order)
    counters["pushed"] += pushed
    for q, name in enumerate(shape.names):
        counters.top(f"peak_stack_{name}", peaks[q])
    if counting:
        yield (total,)


def twig_branches(shape: Shape, lists: list[Elements], counters: Counters, fanouts: list[int | None] | None = None) -> dict[int, list[tuple]]:
    """Branch solutions by leaf query node, in root-to-leaf order.

    With look-ahead an element is stacked only if every child list has an element inside it, recursively, and, unless it
    belongs to the root, an ancestor is stacked.
    """
    n = len(shape.names)
    out: dict[int, list[tuple]] = {q: [] for q in shape.leaves}
    tests = {q: _admit(shape, lists, shape.path_to(q)) for q in shape.leaves}
    stacks = Stacks(shape, lists, counters, True, lambda b, rope: out[b].extend(suffixes(rope, tests[b])))
    heads = [cursor(x, counters, f) for x, f in zip(lists, fanouts or [None] * n)]
    kids, parent, plain = shape.children, shape.parent, not any(fanouts or ())

    def next_node(q: int) -> int:
        """The query node whose head comes next among those with a full extension below."""
        if not kids[q]:
            return q
        far, near, chosen = -1, INF, kids[q][0]
        for c in kids[q]:
            found = next_node(c)
            if heads[found].left != INF and (found != c or not heads[c].leaf):
                return found
            left = heads[c].left
            if left > far:
                far = left
            if left < near:
                near, chosen = left, c
        h = heads[q]
        if h.right < far:
            h.past_ends(far)
        return q if h.left < near else chosen

    while True:
        q = next_node(0)
        h = heads[q]
        if h.left == INF:
            break
        up = parent[q]
        if not h.leaf:  # other branches may still need the entries that end before this page, so none is dropped here
            alone = up >= 0 and (not stacks.items[up] or lists[up].right[stacks.items[up][0][0]] < h.left)
            if alone and heads[up].left > h.right:
                h.advance()
            else:
                h.drill()
            continue
        if up >= 0:
            stacks.clean(up, h.left)
        if up < 0 or stacks.items[up]:
            stacks.clean(q, h.left)
            stacks.push(q, h.at)
            if not kids[q]:
                stacks._leave(q)
            h.advance()
        elif plain:  # nothing that starts before the next element of the parent's list can have one above it
            h.past_starts(heads[up].left)
        else:
            h.advance()
    stacks.flush()
    counters["branch_solutions"] += sum(map(len, out.values()))
    return out


def path_branches(shape: Shape, lists: list[Elements], counters: Counters) -> dict[int, list[tuple]]:
    """Branch solutions without look-ahead: one path sweep for every branch, sorted from the root to the leaf.  All of a
    branch's solutions are held for the merge anyway, and sorting them costs less than ropes do."""
    out = {}
    for branch in shape.branches:
        part = Shape(
            tuple(shape.names[q] for q in branch), tuple(range(-1, len(branch) - 1)), tuple(shape.lo[q] for q in branch), tuple(shape.hi[q] for q in branch),
            tuple((k + 1,) if k + 1 < len(branch) else () for k in range(len(branch))),
        )
        out[branch[-1]] = sorted(path_sweep(part, [lists[q] for q in branch], counters))
    counters["branch_solutions"] += sum(map(len, out.values()))
    return out


def _count_sweep(shape: Shape, lists: list[Elements], branch: list[int], counters: Counters) -> None:
    """The counters of a plain path sweep over one branch, without sweeping: an element is stacked if a stacked one of the
    query node above contains it, and a stack is as high as stacked elements of one list nest."""
    if not all(len(lists[q]) for q in branch):
        return
    end, spans = lists[branch[-1]].left[-1], None
    for q in branch:
        left, right = lists[q].left, lists[q].right
        if q != branch[-1]:  # nothing behind the last leaf is read, and a leaf goes before its own node in other lists
            seen = int(np.searchsorted(left, end, "left"))
            left, right = left[:seen], right[:seen]
        counters["elements_read"] += len(left)
        if spans is not None:
            far = np.maximum.accumulate(spans[1])
            at = np.searchsorted(spans[0], left, "left") - 1
            stacked = at >= 0
            stacked[stacked] = far[at[stacked]] >= left[stacked]
            left, right = left[stacked], right[stacked]
        counters["pushed"] += len(left)
        peak = 1 if q == branch[-1] else int((np.arange(1, len(left) + 1) - np.searchsorted(np.sort(right), left, "left")).max(initial=0))
        counters.top(f"peak_stack_{shape.names[q]}", peak if len(left) else 0)
        spans = left, right


def _exact(values: np.ndarray, times: float) -> np.ndarray:
    """The numbers as they are, or as whole numbers of any size if ``times`` as many could pass 64 bits."""
    return values.astype(object) if values.dtype != object and len(values) and float(values.max()) * times >= 1 << 62 else values


def counted_paths(shape: Shape, lists: list[Elements], counters: Counters) -> tuple[int, int]:
    """What ``counted_merge`` gives for ``path_branches``, with the same counters, from sums over ranges of codes: no sweep is
    run and no solution is made.  The columns of ``lists`` are arrays.

    Ways to complete the pattern below an element are the product over the query node's children of the sums of theirs
    over the elements that the edge admits.
    """
    n, branches = len(shape.names), shape.branches
    low = min((int(x.left[0]) for x in lists if len(x)), default=0)
    wide = max((int(x.right.max()) for x in lists if len(x)), default=0) - low + 2
    ranges: dict[int, tuple] = {}

    def ranges_of(c: int) -> tuple:
        """An order of c's list, and where in it the elements that lie admissibly below each one of the parent's list are:
        of a free edge one range in document order, else one range a level."""
        if c not in ranges:
            up, d, lo, hi = lists[shape.parent[c]], lists[c], shape.lo[c], shape.hi[c]
            levels = [None]
            key, order = d.left, None
            if not (lo <= 1 and hi >= 1 << 20):
                key = d.level.astype(np.int64) * wide + (d.left - low)
                order = np.argsort(key, kind="stable")
                key = key[order]
                most = int(d.level.max(initial=0)) - int(up.level.min(initial=0)) if len(up) and len(d) else 0
                levels = range(max(lo, 1), min(hi, most) + 1)
            spans = []
            for gap in levels:
                base = 0 if gap is None else (up.level.astype(np.int64) + gap) * wide - low
                at = np.searchsorted(key, up.left + base, "right")
                spans.append((at, np.maximum(at, np.searchsorted(key, up.right + base, "left"))))
            ranges[c] = order, spans
        return ranges[c]

    def below(c: int, ways: np.ndarray) -> np.ndarray:
        """Of each element of c's parent, the sum of ``ways`` over the elements of c that the edge admits."""
        order, spans = ranges_of(c)
        ways = _exact(ways if order is None else ways[order], len(ways))
        sums = np.concatenate([np.zeros(1, ways.dtype), np.cumsum(ways, dtype=ways.dtype)])
        total = np.zeros(len(lists[shape.parent[c]]), ways.dtype)
        for at, stop in spans:
            total = total + (sums[stop] - sums[at])
        return total

    def times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return _exact(a, float(b.max(initial=0))) * b

    def complete(inside: set[int]) -> tuple[list[np.ndarray], dict[int, np.ndarray]]:
        """Ways to complete, of each query node in ``inside`` and of each edge, the part of the pattern that lies inside."""
        ways, edge = [np.ones(len(x), np.int64) for x in lists], {}
        for q in reversed(range(n)):
            for c in shape.children[q]:
                if c in inside and q in inside:
                    edge[c] = below(c, ways[c])
                    ways[q] = times(ways[q], edge[c])
        return ways, edge

    def total(ways: np.ndarray) -> int:
        return int(_exact(ways, len(ways)).sum())

    for b in branches:
        _count_sweep(shape, lists, b, counters)
    solutions = [total(complete(set(b))[0][0]) for b in branches]
    counters["branch_solutions"] += sum(solutions)
    if len(branches) == 1:
        return solutions[0], 0
    met = [total(complete(set().union(*branches[: k + 1]))[0][0]) for k in range(1, len(branches))]
    if sum(met):
        counters["merged_rows"] += sum(met)
    every, useless = complete(set(range(n)))[1], 0
    for b, made in zip(branches, solutions):
        used = np.ones(len(lists[b[-1]]), np.int64)
        for q, c in zip(b[-2::-1], b[:0:-1]):
            used = below(c, used)
            for other in shape.children[q]:
                if other != c:
                    used = np.where(every[other] > 0, used, 0)
        useless += made - total(used)
    return met[-1], useless


def _shared(shape: Shape) -> list[int]:
    """Of each branch, how many of its topmost query nodes earlier branches have."""
    branches = shape.branches
    return [sum(any(q in x for x in branches[:k]) for q in b) for k, b in enumerate(branches)]


def _groups(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    """Numbers of the rows of two arrays, equal where rows are equal, and how many there are."""
    both = np.concatenate([a, b])
    code = np.unique(both[:, 0], return_inverse=True)[1]
    for c in range(1, both.shape[1]):
        code = np.unique(code * (int(both[:, c].max(initial=0)) + 1) + both[:, c], return_inverse=True)[1]
    return code[: len(a)], code[len(a) :], int(code.max(initial=-1)) + 1


def meeting_counts(shape: Shape, solutions: dict[int, list[tuple]]) -> tuple[list[int], list[np.ndarray]]:
    """How many rows the merge of the first two, three, ... branches has, and which solutions of each branch are in an
    answer, without meeting them: branches form a tree along the prefixes that they share, so sums by prefix do."""
    branches, shared = shape.branches, _shared(shape)
    rows = [np.array(solutions[b[-1]], np.int64).reshape(-1, len(b)) for b in branches]
    carrier = [0, *(next(j for j in range(k) if branches[j][: shared[k]] == branches[k][: shared[k]]) for k in range(1, len(branches)))]
    groups = [None, *(_groups(rows[carrier[k]][:, : shared[k]], rows[k][:, : shared[k]]) for k in range(1, len(branches)))]

    def weights(last: int) -> list[np.ndarray]:
        """Ways to extend each solution by the later branches that hang on its own, up to branch ``last``."""
        w = [np.ones(len(rows[k]), np.int64) for k in range(last + 1)]
        for k in range(last, 0, -1):
            above, own, n = groups[k]
            if float(w[k].sum()) * float(w[carrier[k]].sum()) >= 1 << 62:  # past 64 bits: whole numbers of any size
                w[k], w[carrier[k]] = w[k].astype(object), w[carrier[k]].astype(object)
            sums = np.zeros(n, w[k].dtype)
            np.add.at(sums, own, w[k])
            w[carrier[k]] = w[carrier[k]] * sums[above]
        return w

    met = [int(weights(k)[0].sum()) for k in range(1, len(branches))]
    every = weights(len(branches) - 1)
    used = [np.asarray(every[0] > 0, bool)]
    for k in range(1, len(branches)):
        above, own, n = groups[k]
        live = np.zeros(n, bool)
        live[above[used[carrier[k]]]] = True
        used.append(np.asarray(every[k] > 0, bool) & live[own])
    return met, used


def counted_merge(shape: Shape, solutions: dict[int, list[tuple]], counters: Counters) -> tuple[int, int]:
    """Twig answers, and branch solutions that are in none, as numbers; counts the rows that the merge would make."""
    met, used = meeting_counts(shape, solutions)
    if sum(met):
        counters["merged_rows"] += sum(met)
    return met[-1] if met else len(used[0]), sum(int((~u).sum()) for u in used)


def merge_branches(shape: Shape, solutions: dict[int, list[tuple]], counters: Counters) -> Iterator[tuple]:
    """Twig answers: branch solutions met on the query nodes they share.

    Every list is in root-to-leaf order, so the solutions that share a prefix lie together; the parts of a solution's
    lists are met group by group and answers leave one by one.  Solutions that are in no answer are left out first, so no
    step leads nowhere; ``merged_rows`` still counts what the merge of all of them makes.  What is held beside the lists
    is a place in each.
    """
    branches, shared = shape.branches, _shared(shape)
    met, used = meeting_counts(shape, solutions)
    if sum(met):
        counters["merged_rows"] += sum(met)
    for b in branches:
        if any(x > y for x, y in pairwise(solutions[b[-1]])):
            raise ValueError("branch solutions are not in root-to-leaf order")
    lists = [[row for row, u in zip(solutions[b[-1]], kept.tolist()) if u] for b, kept in zip(branches, used)]
    groups: list[dict[tuple, tuple[int, int]]] = []
    for rows, k in zip(lists[1:], shared[1:]):
        spans, at = {}, 0
        while at < len(rows):
            key, end = rows[at][:k], at + 1
            while end < len(rows) and rows[end][:k] == key:
                end += 1
            spans[key] = (at, end)
            at = end
        groups.append(spans)

    def extend(k: int, answer: list) -> Iterator[tuple]:
        if k == len(branches):
            yield tuple(answer)
            return
        lo, hi = groups[k - 1][tuple(answer[q] for q in branches[k][: shared[k]])]
        fresh, rows = branches[k][shared[k] :], lists[k]
        for at in range(lo, hi):
            for q, i in zip(fresh, rows[at][shared[k] :]):
                answer[q] = i
            yield from extend(k + 1, answer)

    answer = [0] * len(shape.names)
    for row in lists[0]:
        for q, i in zip(branches[0], row):
            answer[q] = i
        yield from extend(1, answer)


def useless_solutions(shape: Shape, solutions: dict[int, list[tuple]], answers: list[tuple]) -> int:
    """Branch solutions that are in no answer."""
    lost = 0
    for branch in shape.branches:
        used = {tuple(a[q] for q in branch) for a in answers}
        lost += sum(s not in used for s in solutions[branch[-1]])
    return lost


def twig_sweep(shape: Shape, lists: list[Elements], counters: Counters, fanouts: list[int | None] | None = None) -> Iterator[tuple]:
    return merge_branches(shape, twig_branches(shape, lists, counters, fanouts=fanouts), counters)


def twig_by_paths(shape: Shape, lists: list[Elements], counters: Counters) -> Iterator[tuple]:
    return merge_branches(shape, path_branches(shape, lists, counters), counters)
