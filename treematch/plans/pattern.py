"""Twig patterns: small rooted trees of node predicates joined by child, descendant or bounded-gap edges."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

ANY_DEPTH = 1 << 20


@dataclass(frozen=True)
class Edge:
    """The level difference that an edge admits, both ends included."""

    lo: int = 1
    hi: int = ANY_DEPTH

    def admits(self, gap: int) -> bool:
        return self.lo <= gap <= self.hi

    @property
    def is_descendant(self) -> bool:
        return self.lo <= 1 and self.hi >= ANY_DEPTH


CHILD, DESCENDANT = Edge(1, 1), Edge()


@dataclass(frozen=True)
class TwigNode:
    """``test`` makes the predicate over NODE_SCHEMA; ``edge`` leads to the parent.  ``mode`` is 'required', 'optional'
    or 'negated'; only leaves' branches may be other than required."""

    name: str
    test: Callable[[], Column]
    children: tuple["TwigNode", ...] = ()
    edge: Edge = DESCENDANT
    mode: str = "required"

    @property
    def is_leaf(self) -> bool:
        return not self.children


def tag(label: str) -> Callable[[], Column]:
    def test() -> Column:
        return F.col("label") == label

    test.label = label  # lets streams look all tests of a pattern up at once
    return test


def valued(label: str, value: str) -> Callable[[], Column]:
    return lambda: (F.col("label") == label) & (F.col("value") == value)


def node(name: str, *children: TwigNode, edge: Edge = DESCENDANT, test: Callable[[], Column] | None = None, mode: str = "required") -> TwigNode:
    return TwigNode(name, test or tag(name), tuple(children), edge, mode)


@dataclass(frozen=True)
class Shape:
    """The numbers that kernels need: query nodes in preorder."""

    names: tuple[str, ...]
    parent: tuple[int, ...]
    lo: tuple[int, ...]
    hi: tuple[int, ...]
    children: tuple[tuple[int, ...], ...] = field(default=())

    @property
    def leaves(self) -> list[int]:
        return [q for q in range(len(self.names)) if not self.children[q]]

    def path_to(self, q: int) -> list[int]:
        out = [q]
        while self.parent[out[-1]] >= 0:
            out.append(self.parent[out[-1]])
        return out[::-1]

    @property
    def branches(self) -> list[list[int]]:
        return [self.path_to(q) for q in self.leaves]

    @property
    def is_path(self) -> bool:
        return all(len(c) <= 1 for c in self.children)

    def edge_ok(self, q: int, gap: int) -> bool:
        return self.lo[q] <= gap <= self.hi[q]

    @property
    def descendant_only(self) -> bool:
        return all(self.lo[q] <= 1 and self.hi[q] >= ANY_DEPTH for q in range(1, len(self.names)))


@dataclass(frozen=True)
class TwigPattern:
    root: TwigNode

    def nodes(self) -> list[TwigNode]:
        """Preorder."""

        def walk(n: TwigNode) -> Iterator[TwigNode]:
            yield n
            for c in n.children:
                yield from walk(c)

        return list(walk(self.root))

    @property
    def names(self) -> list[str]:
        return [n.name for n in self.nodes()]

    @property
    def is_path(self) -> bool:
        return all(len(n.children) <= 1 for n in self.nodes())

    def shape(self) -> Shape:
        names, parent, lo, hi, kids = [], [], [], [], []

        def walk(n: TwigNode, above: int) -> int:
            me = len(names)
            names.append(n.name)
            parent.append(above)
            lo.append(n.edge.lo)
            hi.append(n.edge.hi)
            kids.append(())
            kids[me] = tuple([walk(c, me) for c in n.children])
            return me

        walk(self.root, -1)
        if len(set(names)) != len(names):
            raise ValueError("query nodes need distinct names")
        return Shape(tuple(names), tuple(parent), tuple(lo), tuple(hi), tuple(kids))

    def branches(self) -> list[list[str]]:
        s = self.shape()
        return [[s.names[q] for q in b] for b in s.branches]

    def branch_points(self) -> list[str]:
        return [n.name for n in self.nodes() if len(n.children) > 1]

    def required(self) -> "TwigPattern":
        """The pattern without optional and negated branches."""

        def keep(n: TwigNode) -> TwigNode:
            return replace(n, children=tuple(keep(c) for c in n.children if c.mode == "required"))

        return TwigPattern(keep(self.root))

    def special_branches(self) -> list[tuple[str, TwigNode]]:
        """(parent name, branch) of optional and negated branches."""
        return [(n.name, c) for n in self.nodes() for c in n.children if c.mode != "required"]

    def with_gaps(self, lo: int, hi: int) -> "TwigPattern":
        def walk(n: TwigNode, top: bool) -> TwigNode:
            return replace(n, edge=n.edge if top else Edge(lo, hi), children=tuple(walk(c, False) for c in n.children))

        return TwigPattern(walk(self.root, True))

    def fold_values(self) -> "TwigPattern":
        """Value leaves under a child edge become predicates on the element that holds them.  The element's own value
        is its text, so both forms give the same elements; the folded one reads fewer streams."""

        def walk(n: TwigNode) -> TwigNode:
            kids, test = [], n.test
            for c in n.children:
                folded = getattr(c.test, "value_of", None)
                if c.is_leaf and c.edge == CHILD and folded is not None and c.mode == "required":
                    test = (lambda t, v: lambda: t() & F.array_contains(F.split(F.col("value"), " "), v))(test, folded)
                else:
                    kids.append(walk(c))
            return replace(n, test=test, children=tuple(kids))

        return TwigPattern(walk(self.root))


def path(*steps: str | TwigNode, edge: Edge = DESCENDANT) -> TwigPattern:
    """A path of labels or of nodes, all under the same kind of edge."""
    made: TwigNode | None = None
    for i, s in reversed(list(enumerate(steps))):
        n = s if isinstance(s, TwigNode) else node(s)
        made = replace(n, edge=edge if i else DESCENDANT, children=n.children + ((made,) if made else ()))
    return TwigPattern(made)


def word_test(word: str) -> Callable[[], Column]:
    def test() -> Column:
        return (F.col("kind") == "word") & (F.col("value") == word)

    test.value_of = word
    return test


_TOKEN = re.compile(r"\s*(?://|/|\[|\]|\(|\)|\{|\}|@|=|!=|>=|<=|>|<|,|\.\.|\.|\*|'[^']*'|\"[^\"]*\"|[\w\-:]+)", re.UNICODE)


class _Parser:
    """XPath-like text: ``//a/b[c='x'][.//d]{1,3}``, ``@attr``, ``not(...)`` and ``optional(...)`` branches.

    ``a[b='w']`` is a child element b that holds the word w as a child; ``a='w'`` at a step's end likewise.
    ``//{lo,hi}name`` bounds the level difference of an edge.
    """

    def __init__(self, text: str):
        self.tokens, at = [], 0
        text = text.strip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise ValueError(f"cannot read the pattern at {text[at:]!r}")
            self.tokens.append(m.group().strip())
            at = m.end()
        self.at, self.used = 0, {}

    def peek(self) -> str | None:
        return self.tokens[self.at] if self.at < len(self.tokens) else None

    def take(self, expected: str | None = None) -> str:
        t = self.peek()
        if t is None or (expected is not None and t != expected):
            raise ValueError(f"expected {expected or 'more'}, found {t or 'the end'}")
        self.at += 1
        return t

    def name(self, base: str) -> str:
        n = self.used[base] = self.used.get(base, 0) + 1
        return base if n == 1 else f"{base}_{n}"

    def axis(self, inside: bool) -> Edge:
        if self.peek() == ".":
            self.take()
        if self.peek() == "//":
            self.take()
            edge = DESCENDANT
        elif self.peek() == "/":
            self.take()
            edge = CHILD
        elif inside:
            edge = CHILD
        else:
            raise ValueError(f"expected / or //, found {self.peek()}")
        if self.peek() == "{":
            self.take()
            lo = int(self.take())
            self.take(",")
            hi = int(self.take())
            self.take("}")
            edge = Edge(lo, hi)
        return edge

    def steps(self, inside: bool) -> TwigNode:
        edge = self.axis(inside)
        attribute = self.peek() == "@"
        if attribute:
            self.take()
        label = self.take()
        kids: list[TwigNode] = []
        name = self.name("any" if label == "*" else label)
        test = (lambda: F.col("kind") == "element") if label == "*" else (lambda: (F.col("kind") == "attribute") & (F.col("label") == "@" + label)) if attribute else tag(label)
        while self.peek() == "[":
            self.take()
            kids.append(self.branch())
            self.take("]")
        if self.peek() == "=":
            self.take()
            value = self.take()[1:-1]
            if attribute:
                inner = test
                test = lambda: inner() & (F.col("value") == value)
            else:
                kids.append(TwigNode(self.name(value), word_test(value), (), CHILD))
        if self.peek() in ("/", "//"):
            kids.append(self.steps(False))
        return TwigNode(name, test, tuple(kids), edge)

    def branch(self) -> TwigNode:
        if self.peek() in ("not", "optional") and self.tokens[self.at + 1 : self.at + 2] == ["("]:
            mode = {"not": "negated", "optional": "optional"}[self.take()]
            self.take("(")
            n = replace(self.steps(True), mode=mode)
            self.take(")")
            return n
        return self.steps(True)


def parse_twig(text: str) -> TwigPattern:
    p = _Parser(text)
    n = p.steps(False)
    if p.peek() is not None:
        raise ValueError(f"left over: {p.tokens[p.at:]}")
    return TwigPattern(n)
