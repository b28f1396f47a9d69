"""Running a kernel over the documents of a node table.

All streams of a pattern travel together: a row per node that satisfies some query node, with a bit mask of which ones.
One exchange brings a document's rows together, sorted; the kernel holds one document at a time.  Documents too large
for that are cut into segments (see ``segmented``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Shape, TwigPattern
from . import rescans, sweeps
from .lists import Counters, Elements
from .reduction import reduced

STREAM = ("doc_id", "left", "right", "level", "qmask", "ref")
_EMIT = 50_000


def _masks(pattern: TwigPattern) -> Column:
    """Bits of the query nodes that a node satisfies.  Where every test asks for a label alone, one look-up finds them all:
    the optimizer puts the label's expression wherever it is named, so a test a query node would compute it each time."""
    labels: dict[str, int] = {}
    for q, n in enumerate(pattern.nodes()):
        label = getattr(n.test, "label", None)
        if label is None:
            break
        labels[label] = labels.get(label, 0) | 1 << q
    else:
        known = F.create_map(*(x for label, bits in labels.items() for x in (F.lit(label), F.lit(bits).cast("bigint"))))
        return F.coalesce(F.element_at(known, F.col("label")), F.lit(0).cast("bigint"))
    return sum((F.when(n.test(), F.lit(1 << q).cast("bigint")).otherwise(F.lit(0).cast("bigint")) for q, n in enumerate(pattern.nodes())), F.lit(0).cast("bigint"))


def streams(nodes: DataFrame, pattern: TwigPattern) -> DataFrame:
    """Rows (doc_id, left, right, level, qmask, ref) of the nodes that satisfy a query node."""
    mask = _masks(pattern)
    ref = F.coalesce(F.col("ref"), F.col("left")) if "ref" in nodes.columns else F.col("left")
    tagged = nodes.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("left").cast("bigint").alias("left"), F.col("right").cast("bigint").alias("right"), F.col("level").cast("int").alias("level"), mask.alias("qmask"), ref.cast("bigint").alias("ref"))
    return tagged.where("qmask != 0")


def _fanouts(shape: Shape, options: dict) -> list[int | None]:
    """The page capacity of each query node's stream; None for a plain list."""
    per_list, fanout = options.get("index"), options.get("fanout")
    return [fanout if per_list is None or n in per_list else None for n in shape.names]


def answers_of(method: str, shape: Shape, lists: list[Elements], counters: Counters, options: dict) -> Iterator[tuple]:
    """Index tuples of one document by the method named."""
    fanout = options.get("fanout")
    order = {"leaf_to_root": "leaf", "root_to_leaf": "root", None: "leaf"}[options.get("order")]
    if method == "path_sweep":
        return sweeps.path_sweep(shape, lists, counters, order, fanout)
    if method in ("path_mpm", "path_mpm_naive"):
        return rescans.path_mpm(shape, lists, counters, "multi" if method == "path_mpm" else "single")
    if method == "twig_sweep":
        return sweeps.twig_sweep(shape, lists, counters, _fanouts(shape, options))
    if method == "twig_by_paths":
        return sweeps.twig_by_paths(shape, lists, counters)
    if method in ("stack_desc", "stack_anc"):
        return sweeps.path_sweep(shape, lists, counters, "leaf" if method == "stack_desc" else "root")
    if method == "mpm_join":
        return rescans.path_mpm(shape, lists, counters)
    raise ValueError(f"no method {method}")


def _documents(batches, key_columns: int = 1):
    """(key, columns) of each run of rows with one key; columns are numpy arrays."""
    key, held = None, []
    for b in batches:
        if not b.num_rows:
            continue
        cols = [np.asarray(b.column(i)) for i in range(b.num_columns)]
        change = np.zeros(b.num_rows, bool)
        for c in cols[:key_columns]:
            change[1:] |= c[1:] != c[:-1]
        cuts = [0, *np.flatnonzero(change).tolist(), b.num_rows]
        for lo, hi in zip(cuts, cuts[1:]):
            k = tuple(c[lo].item() for c in cols[:key_columns])
            if key is not None and k != key:
                yield key, [np.concatenate(c) for c in zip(*held)]
                held = []
            key = k
            held.append([c[lo:hi] for c in cols[key_columns:]])
    if held:
        yield key, [np.concatenate(c) for c in zip(*held)]


def _lists(shape: Shape, left, right, level, mask, arrays: bool = False) -> tuple[list[Elements], list[np.ndarray]]:
    lists, at = [], []
    for q in range(len(shape.names)):
        i = np.flatnonzero(mask >> q & 1)
        at.append(i)
        columns = (left[i], right[i], level[i])
        lists.append(Elements(*columns) if arrays else Elements(*(c.tolist() for c in columns)))
    return lists, at


def _kernel(shape: Shape, method: str, output: str, options: dict, key_columns: int, lefts: bool):
    n = len(shape.names)
    answer = pa.schema([("doc_id", pa.int64()), *((f"p{q}", pa.int64()) for q in range(n * (1 + lefts)))])
    number = pa.schema([("doc_id", pa.int64()), ("n", pa.int64())])
    counter = pa.schema([("doc_id", pa.int64()), ("counter", pa.string()), ("value", pa.int64())])
    branch = pa.schema([("doc_id", pa.int64()), ("branch", pa.int32()), *((f"p{q}", pa.int64()) for q in range(n))])

    rescan = {"path_mpm": "multi", "path_mpm_naive": "single", "mpm_join": "multi"}.get(method)

    def answers(doc, lists, ref) -> Iterator[pa.RecordBatch]:
        counters, held = Counters(), []
        if rescan:
            for block in rescans.path_mpm_blocks(shape, lists, counters, rescan):
                for lo in range(0, len(block), _EMIT):
                    yield rows(doc, block[lo : lo + _EMIT], ref)
            return
        for t in answers_of(method, shape, lists, counters, options):
            held.append(t)
            if len(held) == _EMIT:
                yield rows(doc, held, ref)
                held = []
        if held:
            yield rows(doc, held, ref)

    def rows(doc, held, ref):
        a = np.array(held, np.int64).reshape(-1, n)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), doc)), *(pa.array(x[a[:, k % n]]) for k, x in enumerate(ref))], schema=answer)

    # Sweeps that give answers, not counters, drop on arrays what cannot be in one before any element is looked at.
    sift = output in ("tuples", "count", "exists") and method in ("path_sweep", "twig_sweep") and options.get("fanout") is None

    def run(batches):
        many = []
        for key, (left, right, level, mask, refs) in _documents(batches, key_columns):
            doc = key[0]
            if sift:
                if np.bitwise_or.reduce(mask) != (1 << n) - 1:  # a query node without any candidate
                    continue
                mask = reduced(shape, left, right, mask)
                keep = mask != 0
                left, right, level, mask, refs = left[keep], right[keep], level[keep], mask[keep], refs[keep]
                if not len(left):
                    continue
            lists, at = _lists(shape, left, right, level, mask, rescan is not None or (method == "twig_by_paths" and output in ("count", "stats")))
            ref = [refs[i] for i in at]
            if output == "tuples":
                yield from answers(doc, lists, ref + [left[i] for i in at] if lefts else ref)
            elif output in ("count", "exists"):
                if output == "count" and method == "path_sweep" and options.get("fanout") is None:
                    total = next(sweeps.path_sweep(shape, lists, Counters(), "count"))[0]
                elif output == "count" and method == "twig_by_paths":
                    total = sweeps.counted_paths(shape, lists, Counters())[0]
                elif output == "count" and method == "twig_sweep":
                    total = sweeps.counted_merge(shape, sweeps.twig_branches(shape, lists, Counters(), _fanouts(shape, options)), Counters())[0]
                elif output == "count" and rescan:
                    total = sum(map(len, rescans.path_mpm_blocks(shape, lists, Counters(), rescan)))
                else:
                    total = 0
                    for _ in answers_of(method, shape, lists, Counters(), options):
                        total += 1
                        if output == "exists":
                            break
                if total:
                    many.append((doc, total))
            elif output == "stats":
                c = Counters()
                if method == "twig_by_paths":
                    c["answers"], c["useless"] = sweeps.counted_paths(shape, lists, c)
                elif method == "twig_sweep":
                    c["answers"], c["useless"] = sweeps.counted_merge(shape, sweeps.twig_branches(shape, lists, c, _fanouts(shape, options)), c)
                elif rescan:
                    c["answers"] = sum(map(len, rescans.path_mpm_blocks(shape, lists, c, rescan)))
                else:
                    c["answers"] = sum(1 for _ in answers_of(method, shape, lists, c, options))
                c["input"] = sum(map(len, lists))
                many += [(doc, k, v) for k, v in sorted(c.items())]
            elif output == "branches":
                c = Counters()
                solved = sweeps.path_branches(shape, lists, c) if method == "twig_by_paths" else sweeps.twig_branches(shape, lists, c, _fanouts(shape, options))
                for b, path in enumerate(shape.branches):
                    for lo in range(0, len(solved[path[-1]]), _EMIT):
                        a = np.array(solved[path[-1]][lo : lo + _EMIT], np.int64).reshape(-1, len(path))
                        cols = [pa.array(ref[q][a[:, path.index(q)]]) if q in path else pa.nulls(len(a), pa.int64()) for q in range(n)]
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(a), doc)), pa.array(np.full(len(a), b, np.int32)), *cols], schema=branch)
            if len(many) > 10_000:
                yield packed(many)
                many = []
        if many:
            yield packed(many)

    def packed(many):
        s = counter if output == "stats" else number
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*many), s)], schema=s)

    schema = {"tuples": answer, "count": number, "exists": number, "stats": counter, "branches": branch}[output]
    names = {pa.int64(): "bigint", pa.int32(): "int", pa.string(): "string"}
    return run, ", ".join(f"{f.name} {names[f.type]}" for f in schema)


def run(tagged: DataFrame, shape: Shape, method: str, output: str = "tuples", keys: tuple[str, ...] = ("doc_id",), colocated: bool = False, lefts: bool = False, **options) -> DataFrame:
    """Kernel results over tagged rows: one exchange by ``keys`` unless the rows already lie together.  With ``lefts``
    tuples also have each node's left code, as <name>__l: refs need not be distinct, left codes are."""
    rows = tagged.select(*keys, "left", "right", "level", "qmask", "ref")
    if not colocated:
        rows = rows.repartition(*keys)
    body, ddl = _kernel(shape, method, output, options, len(keys), lefts)
    out = rows.sortWithinPartitions(*keys, "left").mapInArrow(body, ddl)
    if output in ("tuples", "branches"):
        names = [*shape.names, *(f"{name}__l" for name in shape.names if lefts)]
        out = out.select(*(c for c in out.columns if c[0] != "p"), *(F.col(f"p{q}").alias(name) for q, name in enumerate(names)))
    return out


def with_segments(tagged: DataFrame, segments: int) -> DataFrame:
    """Tagged rows with ``s0`` and ``s1``, the segments where a node starts and ends.

    A document's codes are cut into ``segments`` ranges of equal width, from its least left to its greatest right.  Codes
    are distinct, so a segment starts at most as many nodes as it is wide, whatever the labels.
    """
    ends = tagged.groupBy("doc_id").agg(F.min("left").alias("__lo"), F.max("right").alias("__hi"))
    met = tagged.join(ends, "doc_id")
    place = lambda c: F.floor((F.col(c) - F.col("__lo")) * segments / (F.col("__hi") - F.col("__lo") + 1)).cast("int")
    return met.withColumn("s0", place("left")).withColumn("s1", place("right")).drop("__lo", "__hi")


def segmented(tagged: DataFrame, shape: Shape, segments: int) -> DataFrame:
    """Tagged rows with a ``segment``.  A node goes to every segment that it overlaps, a node of the last query node only
    to the one where it starts, so a path's answer arises exactly once, where its leaf is and all its ancestors are.  At
    most as many nodes as the tree is deep overlap a cut."""
    leaf = 1 << (len(shape.names) - 1)
    wide = with_segments(tagged, segments)
    each = wide.withColumn("segment", F.explode(F.sequence("s0", F.when(F.col("qmask") == leaf, F.col("s0")).otherwise(F.col("s1")))))
    mask = F.when(F.col("segment") == F.col("s0"), F.col("qmask")).otherwise(F.col("qmask").bitwiseAND(F.lit(leaf - 1).cast("bigint")))
    return each.withColumn("qmask", mask).where("qmask != 0").select(*STREAM, "segment")


def segmented_paths(tagged: DataFrame, shape: Shape, segments: int, output: str = "tuples") -> DataFrame:
    """``path_sweep`` with large documents spread over several tasks; counts are of one segment each."""
    return run(segmented(tagged, shape, segments), shape, "path_sweep", output, ("doc_id", "segment"))
