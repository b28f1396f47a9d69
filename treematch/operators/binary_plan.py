"""Binary structural joins, one an edge, stitched in any order."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import cut_lineage
from ..plans.pattern import Edge, TwigNode, TwigPattern
from .lists import Counters, Elements
from .native import containment_join
from .rescans import stack_join
from .run import run, streams


def structural_join(ancestors: DataFrame, descendants: DataFrame, edge: Edge, impl: str = "stack", order: str = "desc", hint: str | None = None, lefts: bool = False) -> DataFrame:
    """(doc_id, a, d) pairs of two node tables, with ``lefts`` also their left codes a__l and d__l.  impl: stack (one pass;
    order desc or anc), stack_anc (stack with order anc), mpm (rescans), range (a join on bins of codes with a residual
    test, planned as ``hint`` says: merge, shuffle_hash, broadcast or shuffle_replicate_nl), or cogroup (the stack join
    over two tables met by document)."""
    if impl == "cogroup":
        return cogrouped_join(ancestors, descendants, edge, lefts)
    if impl == "range":
        a = ancestors.select("doc_id", F.col("left").alias("a__l"), F.col("right").alias("__r"), F.col("level").alias("__v"), F.coalesce("ref", "left").alias("a"))
        d = descendants.select("doc_id", F.col("left").alias("d__l"), "right", "level", F.coalesce("ref", "left").alias("d"))
        gap = F.col("level") - F.col("__v")
        d = d.hint(hint) if hint else d
        met = containment_join(a, d, "a__l", "__r", "d__l", "right").where(gap.between(edge.lo, edge.hi))
        return met.select("doc_id", "a", "d", *_LEFTS[: 2 * lefts])
    if impl == "stack_anc":
        impl, order = "stack", "anc"
    side = lambda df, bit: df.select("doc_id", "left", "right", "level", F.lit(bit).cast("bigint").alias("qmask"), F.coalesce("ref", "left").alias("ref"))
    both = side(ancestors, 1).union(side(descendants, 2)).groupBy("doc_id", "left", "right", "level", "ref").agg(F.bit_or("qmask").alias("qmask"))
    shape = TwigPattern(TwigNode("a", lambda: F.lit(True), (TwigNode("d", lambda: F.lit(True), (), edge),))).shape()
    return run(both, shape, {"stack": f"stack_{order}", "mpm": "mpm_join"}[impl], lefts=lefts)


_LEFTS = ("a__l", "d__l")


def cogrouped_join(ancestors: DataFrame, descendants: DataFrame, edge: Edge, lefts: bool = False) -> DataFrame:
    """(doc_id, a, d) pairs by one pass and one stack over the two sides of each document; ``lefts`` as above."""
    names = ("a", "d", *_LEFTS[: 2 * lefts])
    schema = pa.schema([("doc_id", pa.int64()), *((c, pa.int64()) for c in names)])

    def pairs(key: tuple[pa.Scalar, ...], a: pa.Table, d: pa.Table) -> pa.Table:
        sides = [t.sort_by("left") for t in (a, d)]
        lists = [Elements(*(t.column(c).to_pylist() for c in ("left", "right", "level"))) for t in sides]
        found = np.array(list(stack_join(*lists, edge, Counters())), np.int64).reshape(-1, 2)
        codes = [t.column(c).to_numpy() for c in ("ref", "left") for t in sides][: len(names)]
        return pa.Table.from_arrays([pa.array(np.full(len(found), key[0].as_py(), np.int64)), *(pa.array(x[found[:, k % 2]]) for k, x in enumerate(codes))], schema=schema)

    # aliases, since a cogroup of two sides of one table loses the columns that have one identity in both
    side = lambda df: df.select(*(F.col(c).alias(c) for c in ("doc_id", "left", "right", "level")), F.coalesce("ref", "left").alias("ref")).groupBy("doc_id")
    return side(ancestors).cogroup(side(descendants)).applyInArrow(pairs, ", ".join(f"{c} bigint" for c in schema.names))


@dataclass(frozen=True)
class Join:
    """A node of a join tree: query nodes of the left part, of the right part, and the edge's child that links them."""

    left: "Join | int"
    right: "Join | int"
    child: int

    def nodes(self) -> frozenset[int]:
        return frozenset().union(*(frozenset([x]) if isinstance(x, int) else x.nodes() for x in (self.left, self.right)))

    def __str__(self) -> str:
        return f"({self.left}-{self.right})"


def all_join_orders(pattern: TwigPattern) -> list[Join]:
    """Every way to join the pattern's nodes edge by edge: 1, 2, 5, 14, 42 for paths of 2 to 6 nodes."""
    shape = pattern.shape()
    edges = [(shape.parent[q], q) for q in range(1, len(shape.names))]

    def parts(nodes: frozenset[int]) -> list[Join | int]:
        if len(nodes) == 1:
            return list(nodes)
        out = []
        for p, c in edges:
            if p in nodes and c in nodes:
                below, todo = set(), [c]
                while todo:
                    x = todo.pop()
                    below.add(x)
                    todo += [k for k in shape.children[x] if k in nodes]
                rest = nodes - below
                out += [Join(a, b, c) for a in parts(rest) for b in parts(frozenset(below))]
        return out

    return parts(frozenset(range(len(shape.names))))


def left_deep(pattern: TwigPattern) -> Join:
    tree: Join | int = 0
    for q in range(1, len(pattern.names)):
        tree = Join(tree, q, q)
    return tree


def binary_plan(nodes: DataFrame, pattern: TwigPattern, tree: Join | None = None, impl: str = "stack", sizes: bool = False) -> DataFrame:
    """Answers by binary joins in the order of ``tree`` (left-deep by default).

    Each edge is a structural join of the streams; results meet on (doc_id, the node's left code), since several nodes may
    have one ref.  The streams are made once, and each edge reads them.  With ``sizes`` the result is (step, nodes, n):
    the rows of every intermediate result, which is what an order costs.
    """
    shape, tests = pattern.shape(), pattern.nodes()
    if len(tests) == 1:
        return nodes.where(tests[0].test()).select("doc_id", F.coalesce("ref", "left").alias(shape.names[0]))
    tagged = cut_lineage(streams(nodes, pattern))
    pairs: dict[int, DataFrame] = {}
    steps: list[tuple[str, DataFrame]] = []

    def edge(c: int) -> DataFrame:
        if c not in pairs:
            p = shape.parent[c]
            side = lambda q: tagged.where(F.col("qmask").bitwiseAND(F.lit(1 << q).cast("bigint")) != 0)
            found = structural_join(side(p), side(c), Edge(shape.lo[c], shape.hi[c]), impl, lefts=True)
            pairs[c] = found.select("doc_id", *(F.col(x + y).alias(shape.names[q] + y) for x, q in (("a", p), ("d", c)) for y in ("", "__l")))
        return pairs[c]

    def build(t: Join | int) -> DataFrame | None:
        if isinstance(t, int):
            return None
        out = edge(t.child)
        for side, name in ((build(t.left), shape.names[shape.parent[t.child]]), (build(t.right), shape.names[t.child])):
            if side is not None:
                out = out.join(side.drop(name), ["doc_id", f"{name}__l"])
        steps.append((str(t), out))
        return out

    out = build(tree or left_deep(pattern)).select("doc_id", *shape.names)
    if not sizes:
        return out
    parts = [df.agg(F.lit(k).alias("step"), F.lit(name).alias("joined"), F.count("*").alias("n")) for k, (name, df) in enumerate(steps)]
    total = parts[0]
    for p in parts[1:]:
        total = total.union(p)
    return total


def join_branches(branches: list[DataFrame], pattern: TwigPattern) -> DataFrame:
    """Branch solutions, one DataFrame a branch, joined on the document and the query nodes they share."""
    shape = pattern.shape()
    out = branches[0]
    for b in branches[1:]:
        shared = [c for c in b.columns if c in out.columns]
        out = out.join(b, shared)
    return out.select("doc_id", *shape.names)


def branch_frames(nodes: DataFrame, pattern: TwigPattern, method: str = "twig_sweep") -> list[DataFrame]:
    """The branch solutions of each branch, from one kernel pass that is checkpointed, since every branch reads it."""
    shape = pattern.shape()
    every = cut_lineage(run(streams(nodes, pattern), shape, method, "branches"))
    return [every.where(F.col("branch") == k).select("doc_id", *(shape.names[q] for q in b)) for k, b in enumerate(shape.branches)]
