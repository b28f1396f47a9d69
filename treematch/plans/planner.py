"""``match``: one entry to every method, and the rule that picks one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import cut_lineage
from ..operators import binary_plan as bp
from ..operators import native
from ..operators.run import run, segmented_paths, streams
from ..operators.segments import branch_solutions
from .pattern import TwigNode, TwigPattern

#: What each method can give, and which options it takes.
_TUPLES = ("tuples", "count", "exists")
CAN = {
    "path_sweep": (*_TUPLES, "stats"), "path_mpm": (*_TUPLES, "stats"), "path_mpm_naive": (*_TUPLES, "stats"),
    "twig_sweep": (*_TUPLES, "stats", "branches"), "twig_by_paths": (*_TUPLES, "stats", "branches"),
    "binary": _TUPLES, "native": _TUPLES, "brute": _TUPLES, "navigate": _TUPLES, "window_reduce": ("reduced",),
}
OPTIONS = {
    "path_sweep": {"order", "fanout", "segments"}, "twig_sweep": {"fanout", "index", "merge", "segments"}, "twig_by_paths": {"merge"},
    "binary": {"join_order", "impl", "statistics"},
}
METHODS = (*CAN, "auto")

#: Rows of one document that a task should hold; ``auto`` cuts larger ones into segments.
ROWS_PER_TASK = 2_000_000


def statistics(nodes: DataFrame) -> DataFrame:
    """Per label: nodes, documents, the most in one document, least and mean level.  Counted by label and document first,
    so one hot label is no hot key."""
    one = nodes.groupBy("label", "doc_id").agg(F.count("*").alias("m"), F.min("level").alias("top"), F.sum("level").alias("levels"))
    return one.groupBy("label").agg(F.sum("m").alias("n"), F.count("*").alias("docs"), F.max("m").alias("most"), F.min("top").alias("top"), (F.sum("levels") / F.sum("m")).alias("mean_level"))


def _of_labels(stats: DataFrame, pattern: TwigPattern) -> dict:
    """The rows of ``statistics`` for the pattern's names: as many as it has nodes."""
    return {r["label"]: r for r in stats.where(F.col("label").isin(pattern.names)).collect()}


def order_edges(pattern: TwigPattern, counts: dict[str, int]) -> bp.Join:
    """A left-deep order for binary plans: start at the rarest node, then join the neighbour with the fewest nodes."""
    shape = pattern.shape()
    rest = set(range(len(shape.names)))
    size = lambda q: (counts.get(shape.names[q], 1 << 60), q)
    start = min(rest, key=size)
    rest.discard(start)
    tree, inside = start, {start}
    while rest:
        near = [q for q in rest if shape.parent[q] in inside or any(c in inside for c in shape.children[q])]
        q = min(near, key=size)
        if shape.parent[q] in inside:
            tree = bp.Join(tree, q, q)
        else:
            child = next(c for c in shape.children[q] if c in inside)
            tree = bp.Join(q, tree, child)
        inside.add(q)
        rest.discard(q)
    return tree


def choose(pattern: TwigPattern, order: str | None = None, has_anc: bool = False, mean_level: float | None = None) -> str:
    """Paths and ordered answers: path_sweep.  Descendant-only twigs over shallow trees with ancestor lists: reduction
    and joins without Python.  Everything else: twig_sweep."""
    shape = pattern.shape()
    if shape.is_path:
        return "path_sweep"
    if shape.descendant_only and has_anc and order is None and mean_level is not None and mean_level < 12:
        return "native"
    return "twig_sweep"


def _automatic(pattern: TwigPattern, options: dict) -> str:
    """The method for ``auto``; with ``statistics`` it also sets ``segments`` for documents of over ROWS_PER_TASK rows."""
    has_anc, mean, stats = options.pop("has_anc", False), options.pop("mean_level", None), options.pop("statistics", None)
    limit = options.pop("rows_per_task", ROWS_PER_TASK)
    if stats is not None:
        known = _of_labels(stats, pattern)
        rows = sum(r["most"] for r in known.values())
        mean = mean if mean is not None or not known else sum(r["mean_level"] * r["n"] for r in known.values()) / sum(r["n"] for r in known.values())
        if rows > limit and not {"order", "fanout", "index"} & options.keys():
            options["segments"] = -(-rows // limit)
            return "path_sweep" if pattern.is_path else "twig_sweep"
    return choose(pattern, options.get("order"), has_anc, mean)


def _summed(found: DataFrame, output: str) -> DataFrame:
    """count and exists from tuples."""
    if output == "tuples":
        return found
    return found.groupBy("doc_id").agg((F.count("*") if output == "count" else F.lit(1).cast("bigint")).alias("n"))


def match(nodes: DataFrame, pattern: TwigPattern, method: str = "auto", output: str = "tuples", **options) -> DataFrame:
    """Answers of ``pattern`` over ``nodes``.

    output: tuples (doc_id and one column a query node), count or exists (doc_id, n), nodes:<name> (distinct nodes of one
    query node), branches (branch solutions of the twig methods), stats (counters of the kernels), reduced (nodes that
    can take part; the only output of window_reduce).  options: order (leaf_to_root, root_to_leaf), merge (kernel,
    spark), fanout and index (names of the query nodes read through a segment tree), segments (tasks for one large
    document), join_order, impl (stack, stack_anc, mpm, range), statistics (a table that ``statistics`` made).  What a
    method cannot give or take is refused, see ``CAN`` and ``OPTIONS``.
    """
    if output.startswith("nodes:"):
        name = output[6:]
        if name not in pattern.required().names:
            raise ValueError(f"no query node {name} in the answers")
        return match(nodes, pattern, method, **options).select("doc_id", name).distinct()
    if method not in METHODS:
        raise ValueError(f"no method {method}")
    if pattern.special_branches():
        if output not in _TUPLES:
            raise ValueError(f"{output} needs a pattern without optional and negated branches")
        return _summed(_with_special(nodes, pattern, method, **options), output)
    if method == "auto":
        method = _automatic(pattern, options)
    if method == "window_reduce" and output == "tuples":
        output = "reduced"
    unknown = options.keys() - OPTIONS.get(method, set())
    if output not in CAN[method] or unknown:
        raise ValueError(f"{method} does not give {output}" if output not in CAN[method] else f"{method} does not take {', '.join(sorted(unknown))}")
    shape = pattern.shape()
    if method.startswith("path") and not shape.is_path:
        raise ValueError(f"{method} needs a path")
    if method == "window_reduce":
        return native.window_reduce(nodes, pattern)
    plain = {"brute": native.brute_force, "native": native.native_twig, "navigate": native.navigate}.get(method)
    if plain is not None:
        return _summed(plain(nodes, pattern), output)
    if method == "binary":
        stats, order = options.get("statistics"), options.get("join_order")
        if order is None and stats is not None:
            order = order_edges(pattern, {k: r["n"] for k, r in _of_labels(stats, pattern).items()})
        return _summed(bp.binary_plan(nodes, pattern, order, options.get("impl", "stack")), output)
    segments = options.pop("segments", 0)
    if segments:
        if options or output not in _TUPLES:
            raise ValueError(f"segments give {', '.join(_TUPLES)} and go with no other option")
        if shape.is_path and method == "path_sweep":
            found = segmented_paths(streams(nodes, pattern), shape, segments, output)
            return found if output == "tuples" else found.groupBy("doc_id").agg((F.sum("n") if output == "count" else F.max("n")).alias("n"))
        return _summed(twig_segmented(nodes, pattern, segments), output)
    if options.pop("merge", "kernel") == "spark" and output in _TUPLES:
        return _summed(bp.join_branches(bp.branch_frames(nodes, pattern, method), pattern), output)
    found = run(streams(nodes, pattern), shape, method, output, **options)
    return found.withColumn("n", F.lit(1).cast("bigint")) if output == "exists" else found


def twig_segmented(nodes: DataFrame, pattern: TwigPattern, segments: int) -> DataFrame:
    """A twig over documents too large for one task: branch solutions by segment, met on their common nodes."""
    shape = pattern.shape()
    every = branch_solutions(nodes, pattern, segments)
    if len(shape.branches) == 1:
        return every.select("doc_id", *shape.names)
    every = cut_lineage(every)  # each branch reads it
    parts = [every.where(F.col("branch") == k).select("doc_id", *(shape.names[q] for q in b)) for k, b in enumerate(shape.branches)]
    return bp.join_branches(parts, pattern)


def _with_special(nodes: DataFrame, pattern: TwigPattern, method: str, **options) -> DataFrame:
    """Optional branches are left joins, negated ones anti joins, both on the node that carries the branch."""
    core = pattern.required()
    out = match(nodes, core, method, **options)
    for parent, branch in pattern.special_branches():
        holder = next(t for t in core.nodes() if t.name == parent)
        part = match(nodes, TwigPattern(TwigNode(holder.name, holder.test, (_required(branch),), holder.edge)), "auto")
        if branch.mode == "negated":
            out = out.join(part.select("doc_id", parent).distinct(), ["doc_id", parent], "left_anti")
        else:
            out = out.join(part, ["doc_id", parent], "left")
    return out


def _required(n: TwigNode) -> TwigNode:
    return TwigNode(n.name, n.test, n.children, n.edge)
