"""Methods made of DataFrame operations only: semi-join reduction by windows, joins on ancestor lists, brute force."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..model import cut_lineage
from ..plans.pattern import TwigNode, TwigPattern


def _flags(pattern: TwigPattern) -> list[TwigNode]:
    return pattern.nodes()


def window_reduce(nodes: DataFrame, pattern: TwigPattern, keep: list[str] | None = None) -> DataFrame:
    """The nodes that can take part in an answer, with ``qmask``; all other columns are kept, or those in ``keep``.

    Bottom up, in descending document order: a node keeps a query node's flag if the nearest later start among the
    surviving nodes of each child query node lies before its end.  Top down, in ascending order: a flag stays if the
    farthest end among earlier surviving nodes of the parent query node lies past its own.  For descendant edges this
    reduces fully; child edges are reduced exactly through parent_left; bounded edges count as descendant ones, which
    drops nothing that is needed.  All windows of a pass share one partitioning and one order.
    """
    shape, tests = pattern.shape(), _flags(pattern)
    keep = keep or nodes.columns
    df = nodes.select(*keep, *(F.coalesce(t.test(), F.lit(False)).alias(f"__f{q}") for q, t in enumerate(tests)))
    df = df.where(reduce(lambda a, b: a | b, (F.col(f"__f{q}") for q in range(len(tests)))))
    down = Window.partitionBy("doc_id").orderBy(F.col("left").desc()).rowsBetween(Window.unboundedPreceding, -1)
    up = Window.partitionBy("doc_id").orderBy("left").rowsBetween(Window.unboundedPreceding, -1)

    def is_child_edge(q: int) -> bool:
        return shape.lo[q] == 1 and shape.hi[q] == 1 and "parent_left" in keep

    def with_child(df: DataFrame, p: int, c: int) -> DataFrame:
        have = df.where(f"__f{c}").select(F.col("doc_id").alias("__d"), F.col("parent_left").alias("__l")).distinct().withColumn("__hit", F.lit(True))
        met = df.join(have, (F.col("doc_id") == F.col("__d")) & (F.col("left") == F.col("__l")), "left")
        return met.withColumn(f"__f{p}", F.col(f"__f{p}") & F.coalesce("__hit", F.lit(False))).drop("__d", "__l", "__hit")

    def with_parent(df: DataFrame, p: int, c: int) -> DataFrame:
        have = df.where(f"__f{p}").select(F.col("doc_id").alias("__d"), F.col("left").alias("__l")).withColumn("__hit", F.lit(True))
        met = df.join(have, (F.col("doc_id") == F.col("__d")) & (F.col("parent_left") == F.col("__l")), "left")
        return met.withColumn(f"__f{c}", F.col(f"__f{c}") & F.coalesce("__hit", F.lit(False))).drop("__d", "__l", "__hit")

    for q in reversed(range(len(tests))):
        for c in shape.children[q]:
            if is_child_edge(c):
                df = with_child(df, q, c)
            else:
                next_start = F.min(F.when(F.col(f"__f{c}"), F.col("left"))).over(down)
                df = df.withColumn(f"__f{q}", F.col(f"__f{q}") & F.coalesce(next_start < F.col("right"), F.lit(False)))
    for q in range(1, len(tests)):
        p = shape.parent[q]
        if is_child_edge(q):
            df = with_parent(df, p, q)
        else:
            last_end = F.max(F.when(F.col(f"__f{p}"), F.col("right"))).over(up)
            df = df.withColumn(f"__f{q}", F.col(f"__f{q}") & F.coalesce(last_end > F.col("right"), F.lit(False)))
    mask = reduce(lambda a, b: a + b, (F.when(F.col(f"__f{q}"), F.lit(1 << q).cast("bigint")).otherwise(F.lit(0).cast("bigint")) for q in range(len(tests))))
    return df.withColumn("qmask", mask).where("qmask != 0").select(*keep, "qmask")


def _stream(tagged: DataFrame, q: int, name: str, anc: bool) -> DataFrame:
    cols = [F.col("doc_id"), F.col("left").alias(f"{name}__l"), F.col("right").alias(f"{name}__r"), F.col("level").alias(f"{name}__v"), F.coalesce("ref", "left").alias(name)]
    if anc:
        cols.append(F.col("anc").alias(f"{name}__a"))
    return tagged.where(F.col("qmask").bitwiseAND(F.lit(1 << q).cast("bigint")) != 0).select(*cols)


#: Answers of one key that a task of ``spread_join`` should make.
PAIRS = 4_000_000


def spread_join(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """``a`` join ``b``, with the rows of a key that makes over PAIRS pairs dealt over up to 256 salts: rows of ``a`` go to
    one each, rows of ``b`` to all.  Few keys can make so many pairs, so their salts are broadcast."""
    sizes = a.groupBy(*keys).agg(F.count("*").alias("__a")).join(b.groupBy(*keys).agg(F.count("*").alias("__b")), keys)
    pairs = F.col("__a").cast("double") * F.col("__b")
    hot = F.broadcast(sizes.where(pairs > PAIRS).select(*keys, F.least(F.ceil(pairs / PAIRS), F.lit(256)).cast("int").alias("__n")))
    n = F.coalesce("__n", F.lit(1))
    dealt = a.join(hot, keys, "left").withColumn("__salt", F.pmod(F.xxhash64(*a.columns), n).cast("int")).drop("__n")
    copied = b.join(hot, keys, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0), n - 1))).drop("__n")
    return dealt.join(copied, [*keys, "__salt"]).drop("__salt")


def native_twig(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Reduction, then one equi-join an edge on (doc_id, ancestor's left), from the lists of ancestors in ``anc``.

    Branches are joined each by itself and then meet on the nodes that they share, so only the last join has as many rows
    as the answer.  Every stream reads the reduced nodes and every branch is counted before it meets another, so both are
    checkpointed.  A join costs a row for every ancestor within the edge's bounds, so it suits trees of moderate depth;
    after full reduction no intermediate result exceeds the answer.
    """
    shape = pattern.shape()
    tagged = cut_lineage(window_reduce(nodes, pattern, [c for c in ("doc_id", "left", "right", "level", "parent_left", "ref", "anc") if c in nodes.columns]))
    parts = []
    for branch in shape.branches:
        out = _stream(tagged, branch[0], shape.names[0], False)
        for q in branch[1:]:
            name, up = shape.names[q], shape.names[shape.parent[q]]
            child = _stream(tagged, q, name, True)
            lo, hi = shape.lo[q], shape.hi[q]
            near = F.slice(F.reverse(f"{name}__a"), lo, hi) if hi < 1 << 20 else F.slice(F.reverse(f"{name}__a"), lo, 1 << 20)
            child = child.withColumn(f"{up}__l", F.explode(near)).drop(f"{name}__a")
            out = out.join(child, ["doc_id", f"{up}__l"])
        out = out.select("doc_id", *(f"{shape.names[q]}__l" for q in branch), *(shape.names[q] for q in branch))
        parts.append(cut_lineage(out) if len(shape.branches) > 1 else out)
    out = parts[0]
    for part in parts[1:]:
        shared = [n for n in shape.names if n in out.columns and n in part.columns]
        out = spread_join(out, part.drop(*shared), ["doc_id", *(f"{n}__l" for n in shared)])
    return out.select("doc_id", *shape.names)


#: Codes in a bin of ``containment_join``.
BIN = 64


def containment_join(ancestors: DataFrame, descendants: DataFrame, low: str, high: str, at: str, end: str) -> DataFrame:
    """Rows of ``ancestors`` with the rows of ``descendants`` of their document that lie inside [low, high].

    An ancestor is laid out over the bins of BIN codes that it overlaps, a descendant lies in the bin where it starts, so
    every pair meets once, in an equi-join on (document, bin) with the containment as residual test.  Over a tree the
    layout has (codes * depth / BIN) rows at most, besides one for each ancestor, and no document is one key.
    """
    place = lambda c: F.floor(F.col(c) / BIN)
    a = ancestors.withColumn("__bin", F.explode(F.sequence(place(low), place(high))))
    d = descendants.withColumn("__bin", place(at))
    return a.join(d, ["doc_id", "__bin"]).where((F.col(low) < F.col(at)) & (F.col(end) < F.col(high))).drop("__bin")


def brute_force(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """The definition: a join of every edge on containment and level difference, without reduction or kernel."""
    shape = pattern.shape()
    parts = []
    for q, t in enumerate(pattern.nodes()):
        n = shape.names[q]
        parts.append(nodes.where(t.test()).select("doc_id", F.col("left").alias(f"{n}__l"), F.col("right").alias(f"{n}__r"), F.col("level").alias(f"{n}__v"), F.coalesce("ref", "left").alias(n)))
    out = parts[0].select("doc_id", f"{shape.names[0]}__l", shape.names[0])
    for q in range(1, len(parts)):
        n, u = shape.names[q], shape.names[shape.parent[q]]
        gap = F.col(f"{n}__v") - F.col(f"{u}__v")
        pairs = containment_join(parts[shape.parent[q]].drop(u), parts[q], f"{u}__l", f"{u}__r", f"{n}__l", f"{n}__r").where(gap.between(shape.lo[q], min(shape.hi[q], 1 << 20)))
        out = out.join(pairs.select("doc_id", f"{u}__l", f"{n}__l", n), ["doc_id", f"{u}__l"])
    return out.select("doc_id", *shape.names)


def navigate(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Node-at-a-time traversal: from every candidate upwards, one parent step a join, until the edge's bound or until no
    walk is left.  A contrast and a test oracle; each step is cut by a checkpoint."""
    shape = pattern.shape()
    up = cut_lineage(nodes.select("doc_id", F.col("left").alias("__at"), F.col("parent_left").alias("__p")))
    parts = [nodes.where(t.test()).select("doc_id", F.col("left").alias(f"{shape.names[q]}__l"), F.coalesce("ref", "left").alias(shape.names[q]), F.col("parent_left").alias("__at")) for q, t in enumerate(pattern.nodes())]
    out = parts[0].drop("__at")
    for q in range(1, len(parts)):
        u = f"{shape.names[shape.parent[q]]}__l"
        out = cut_lineage(out)
        anchors = out.select("doc_id", F.col(u).alias("__at")).distinct()
        walk, met, step = cut_lineage(parts[q].where("__at is not null")), parts[q].withColumnRenamed("__at", u).limit(0), 1
        while step <= shape.hi[q] and not walk.isEmpty():
            if step >= shape.lo[q]:
                met = met.unionByName(walk.join(anchors, ["doc_id", "__at"]).withColumnRenamed("__at", u))
            walk = cut_lineage(walk.join(up, ["doc_id", "__at"]).drop("__at").withColumnRenamed("__p", "__at").where("__at is not null"))
            step += 1
        out = out.join(met, ["doc_id", u])
    return out.select("doc_id", *shape.names)


def nearest_ancestor(nodes: DataFrame, label: str | Column) -> DataFrame:
    """As-of join: each node with the left code of its nearest proper ancestor that satisfies ``label``, or null.

    Open ancestors at a place form a stack; the nearest one that still holds the node is the last earlier match whose end
    lies past the node's.  Among nested matches that is the one with the greatest left, found with the ancestor list.
    """
    hit = F.col("label") == label if isinstance(label, str) else label
    marks = nodes.where(hit).select("doc_id", F.col("left").alias("__a"))
    each = nodes.select("doc_id", "left", F.explode("anc").alias("__a")).join(marks, ["doc_id", "__a"])
    best = each.groupBy("doc_id", "left").agg(F.max("__a").alias("nearest"))
    return nodes.join(best, ["doc_id", "left"], "left")


def range_join(points: DataFrame, ranges: DataFrame, key: str, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """Rows of ``points`` with the rows of ``ranges`` whose [lo, hi] holds them: ranges are laid out over bins of
    ``width``, so the join is an equi-join on (key, bin) with a residual test."""
    p = points.withColumn("__bin", F.floor(F.col(at) / width))
    r = ranges.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, [key, "__bin"]).where(F.col(at).between(F.col(lo), F.col(hi))).drop("__bin")


def interval_join(points: DataFrame, intervals: DataFrame, on: list[str], at: str, lo: str, hi: str) -> DataFrame:
    """Rows of ``points`` with the intervals of the same keys that hold them: an equi-join on the keys with a residual
    test.  For keys with many intervals use ``range_join``, which also joins on bins."""
    return points.join(intervals, on).where(F.col(at).between(F.col(lo), F.col(hi)))
