"""SimHash near duplicates with pivot distance tables.

Fingerprint: 64 bits over the XXH64 values (seed 42) of all 3-word shingles, repeats included, A-Z lower-cased; a bit
is set when it is set in over half of them.  Documents of fewer than three words give one shingle, none at all the
fingerprint zero, which links like any other.  Two fingerprints link at 3 or fewer differing bits.

Rows are first folded to distinct fingerprints, so copies never meet each other.  Linked fingerprints differ in at most
3 bits, so of four disjoint groups of bits at least one agrees; that deals them into partitions without losing a link.
A partition of over ``LIMIT`` fingerprints is dealt again by four groups of its remaining bits; after five levels 15
bits remain and a partition cannot exceed 2**15 fingerprints.  Inside a partition the distances to ``PIVOTS`` reference
fingerprints are tabulated; by the triangle inequality a pair whose rows differ by more than 3 in any coordinate is
discarded, the first coordinate as a sliding window over the sorted table, and survivors are verified on the bits.
Each task emits a spanning forest of the links it verified, never all pairs; components are found distributedly.

Cases: null text counts as empty; a null doc_id is never the smallest unless its whole component has none; repeated
rows each get their row; extra columns are ignored by the query and carried by the filter.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from .common import ASCII_LOWER, connected_components, cut_lineage

BITS = 3
LIMIT = 4096
PIVOTS = 16
_BLOCK = 1 << 15


def _mix(i: int) -> int:
    z = (i * 0x9E3779B97F4A7C15) & (2**64 - 1)
    z = ((z ^ (z >> 30)) * 0xBF58476D1CE4E5B9) & (2**64 - 1)
    z = ((z ^ (z >> 27)) * 0x94D049BB133111EB) & (2**64 - 1)
    return z ^ (z >> 31)


_REFERENCES = np.array([_mix(i + 1) for i in range(PIVOTS)], np.uint64)


def simhash(text: str | None, width: int = 3) -> int:
    found = text.encode("utf-8", "surrogatepass").translate(ASCII_LOWER).split() if text else []
    if not found:
        return 0
    line, h = b" ".join(found), xxhash.xxh64_intdigest
    if len(found) <= width:
        return h(line, 42)
    ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    n = len(found) - width + 1
    counts = np.zeros(64, np.int64)
    for at in range(0, n, _BLOCK):
        a, b = starts[at : min(at + _BLOCK, n)].tolist(), ends[at + width - 1 : min(at + _BLOCK, n) + width - 1].tolist()
        values = np.array([h(line[i:j], 42) for i, j in zip(a, b)], np.uint64)
        counts += np.unpackbits(values.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > n, bitorder="little").view(np.uint64)[0])


def _fingerprints(text: pa.Array) -> pa.Array:
    return pa.array(np.array([simhash(x.as_py()) for x in text], np.uint64).view(np.int64))


def fingerprint(text: Column) -> Column:
    return arrow_udf(_fingerprints, "bigint")(text.cast("string"))


def _paths(levels: int) -> list[tuple[int, int]]:
    """(path number, mask of the bits that agree) of one level: 4**levels of them."""
    out = [(0, 0)]
    for _ in range(levels):
        deeper = []
        for path, mask in out:
            left = [b for b in range(64) if not mask >> b & 1]
            for k, part in enumerate(np.array_split(left, 4)):
                deeper.append((path * 4 + k, mask | sum(1 << int(b) for b in part)))
        out = deeper
    return out


def _deal(f: DataFrame, levels: int) -> DataFrame:
    signed = [(p, m - (1 << 64) if m >> 63 else m) for p, m in _paths(levels)]
    each = F.array(*(F.struct(F.lit(p).alias("path"), F.col("f").bitwiseAND(F.lit(m)).alias("key")) for p, m in signed))
    return f.select("f", F.explode(each).alias("x")).select("f", "x.path", "x.key")


_EDGE = pa.schema([("u", pa.int64()), ("v", pa.int64())])


def _links(path, key, f) -> pa.RecordBatch:
    """Spanning links of rows sorted by (path, key)."""
    f = f.view(np.uint64)
    first = np.bitwise_count(f ^ _REFERENCES[0]).astype(np.int16)
    order = np.lexsort((first, key, path))
    path, key, f, first = path[order], key[order], f[order], first[order]
    rows = np.bitwise_count(f[:, None] ^ _REFERENCES[None, 1:]).astype(np.int16)
    n, parent = len(f), {}

    def find(x):
        while parent.get(x, x) != x:
            parent[x] = parent.get(parent[x], parent[x])
            x = parent[x]
        return x

    us, vs = [], []
    i = np.arange(n)
    for lag in range(1, n):
        i = i[i + lag < n]
        j = i + lag
        i = i[(path[i] == path[j]) & (key[i] == key[j]) & (first[j] - first[i] <= BITS)]
        if not len(i):
            break
        a, b = i, i + lag
        for c in range(PIVOTS - 1):
            near = np.abs(rows[a, c] - rows[b, c]) <= BITS
            a, b = a[near], b[near]
            if not len(a):
                break
        near = np.bitwise_count(f[a] ^ f[b]) <= BITS
        for x, y in zip(a[near].tolist(), b[near].tolist()):
            p, q = find(x), find(y)
            if p != q:
                parent[q] = p
                us.append(x)
                vs.append(y)
    return pa.RecordBatch.from_arrays([pa.array(f[us].view(np.int64)), pa.array(f[vs].view(np.int64))], schema=_EDGE)


def _link_partitions(batches):
    held, rows = [], 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append([np.asarray(b.column(c)) for c in range(3)])
        rows += b.num_rows
        if rows >= 1 << 17:
            path, key, f = (np.concatenate(c) for c in zip(*held))
            last = (path == path[-1]) & (key == key[-1])
            cut = int(np.argmax(last)) if last.any() else rows
            if cut:
                yield _links(path[:cut], key[:cut], f[:cut])
            held, rows = [[path[cut:], key[cut:], f[cut:]]], rows - cut
    if rows:
        yield _links(*(np.concatenate(c) for c in zip(*held)))


def links(f: DataFrame, limit: int = LIMIT) -> DataFrame:
    """Edges (u, v) that connect every two of the distinct fingerprints ``f(f bigint)`` within three bits."""
    edges, todo = None, f
    for level in range(1, 6):
        dealt = _deal(todo, level)
        if level < 5:
            hot = cut_lineage(dealt.groupBy("path", "key").count().where(F.col("count") > limit).select("path", "key"))
            ready = dealt.join(hot, ["path", "key"], "left_anti")
            more = not hot.isEmpty()
        else:
            ready, more = dealt, False
        found = ready.select("path", "key", "f").repartition("path", "key").sortWithinPartitions("path", "key").mapInArrow(_link_partitions, "u bigint, v bigint")
        edges = found if edges is None else edges.union(found)
        if not more:
            return edges
        todo = dealt.join(hot, ["path", "key"], "left_semi").select("f").distinct()
    return edges


def components(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Every row as doc_id, text_hash (xxhash64 of the text), f, component_id (smallest doc_id reachable)."""
    own = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(F.col(text).cast("string")).alias("text_hash"), fingerprint(F.col(text)).alias("f"))
    own = cut_lineage(own)
    least = own.groupBy("f").agg(F.min("doc_id").alias("least"))
    groups = cut_lineage(connected_components(links(least.select("f"))).withColumnRenamed("id", "f"))
    named = least.join(groups, "f", "left").withColumn("component", F.coalesce("component", "f"))
    smallest = named.groupBy("component").agg(F.min("least").alias("component_id"))
    of = named.join(smallest, "component").select("f", "component_id")
    return own.join(of, "f").select("doc_id", "text_hash", "f", "component_id")


def classify(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    return components(docs, text, doc_id).select("doc_id", F.lower(F.lpad(F.hex("f"), 16, "0")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The rows of ``docs``, all columns, but one row of each component: that of the smallest doc_id; of rows that repeat
    this id, one with the smallest hash of the text."""
    stay = components(docs, text, doc_id).where(F.col("doc_id").eqNullSafe(F.col("component_id")))
    stay = stay.groupBy("component_id").agg(F.min("text_hash").alias("stay_hash"))
    stay = stay.select(F.coalesce("component_id", F.lit(0)).alias("stay_id"), F.col("component_id").isNull().alias("stay_null"), "stay_hash").distinct()
    id_ = F.col(doc_id).cast("bigint")
    keyed = docs.select(F.struct("*").alias("row"), F.coalesce(id_, F.lit(0)).alias("id"), id_.isNull().alias("no_id"), F.xxhash64(F.col(text).cast("string")).alias("hash"))
    on = (F.col("id") == F.col("stay_id")) & (F.col("no_id") == F.col("stay_null")) & (F.col("hash") == F.col("stay_hash"))
    return keyed.join(stay, on, "left_semi").dropDuplicates(["id", "no_id", "hash"]).select("row.*")
