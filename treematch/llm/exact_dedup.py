"""Exact duplicates by Patricia tries over partitions of (length, content hash).

Two texts are equal when they agree after deleting every character of ``[\\x20\\x09-\\x0D]``.  Of equal texts the row
with the most code points in its original text stays, then the one with the smallest doc_id.

Each scan task inserts its normalised texts into a compressed radix trie, so copies inside one task leave it once
(a text that a third of all rows share costs one row a task); the survivors are dealt by (length, hash), met in key
order, and inserted again.  A terminal node stores the best (code points, id) and how many rows ended there.  When a
trie outgrows its budget, its heaviest subtree is spilled: its terminals leave as partial owners and a final native
aggregate merges them.  Two different byte strings under one (length, SHA-256) would be told apart by the trie and
stop the job with an error.

Cases: null text counts as empty; a null doc_id never owns a group that has another id; rows repeated with the same
doc_id and the same length keep exactly one; extra columns are ignored by the query and carried by the filter.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from .common import BLANK_BYTES, cut_lineage

BUDGET = 48 << 20
_NODE_COST = 200


class _Node:
    __slots__ = ("edge", "kids", "best")

    def __init__(self, edge: bytes, kids=None, best=None):
        self.edge, self.kids, self.best = edge, kids, best


def _shared(a: bytes, b: bytes) -> int:
    """Length of the common prefix, by halving."""
    low, high = 0, min(len(a), len(b))
    while low < high:
        mid = (low + high + 1) // 2
        if a[low:mid] == b[low:mid]:
            low = mid
        else:
            high = mid - 1
    return low


class PatriciaTrie:
    """Compressed radix trie of byte strings; ``add`` merges into the terminal, ``spill`` drops the heaviest subtree."""

    def __init__(self):
        self.root, self.weight, self.by_first = _Node(b"", {}), 0, {}

    def add(self, key: bytes, best: tuple, rows: int) -> None:
        node, at, size = self.root, 0, len(key)
        while True:
            if at == size:
                node.best = (best, rows) if node.best is None else (min(node.best[0], best), node.best[1] + rows)
                return
            kid = node.kids.get(key[at]) if node.kids else None
            if kid is None:
                if node.kids is None:
                    node.kids = {}
                node.kids[key[at]] = _Node(key[at:], None, (best, rows))
                self._grow(key[0], size - at + _NODE_COST)
                return
            if not key.startswith(kid.edge, at):
                n = _shared(kid.edge, key[at : at + len(kid.edge)])
                fork = _Node(kid.edge[:n], {kid.edge[n]: kid})
                kid.edge = kid.edge[n:]
                node.kids[key[at]] = fork
                self._grow(key[0], _NODE_COST)
                kid = fork
            node, at = kid, at + len(kid.edge)

    def _grow(self, first: int, cost: int) -> None:
        self.weight += cost
        self.by_first[first] = self.by_first.get(first, 0) + cost

    def spill(self):
        """Terminals (key, best, rows) of the heaviest subtree under the root, which leaves the trie."""
        first = max(self.by_first, key=self.by_first.get)
        self.weight -= self.by_first.pop(first)
        return self._walk(self.root.kids.pop(first), b"")

    def drain(self):
        out = self._walk(self.root, b"")
        self.__init__()
        return out

    @staticmethod
    def _walk(node: _Node, above: bytes):
        todo = [(node, above)]
        while todo:
            n, prefix = todo.pop()
            prefix += n.edge
            if n.best is not None:
                yield prefix, n.best[0], n.best[1]
            if n.kids:
                todo.extend((k, prefix) for k in n.kids.values())


_KEYED = pa.schema([("len", pa.int64()), ("sha", pa.binary()), ("body", pa.binary()), ("chars", pa.int64()), ("id", pa.int64()), ("rows", pa.int64())])
_KEYED_DDL = "len bigint, sha binary, body binary, chars bigint, id bigint, rows bigint"
_OWNER = pa.schema([f for f in _KEYED if f.name != "body"])
_OWNER_DDL = "len bigint, sha binary, chars bigint, id bigint, rows bigint"


def _rank(chars: int, doc_id: int | None) -> tuple:
    return (-chars, doc_id is None, doc_id or 0)


def _unrank(best: tuple) -> tuple:
    return -best[0], None if best[1] else best[2]


def _combine(budget: int):
    def run(batches):
        trie, packer = PatriciaTrie(), zstandard.ZstdCompressor(level=1)

        def rows(found):
            out = [[] for _ in _KEYED]
            held = 0
            for key, best, n in found:
                chars, doc_id = _unrank(best)
                for column, value in zip(out, (len(key), hashlib.sha256(key).digest(), packer.compress(key), chars, doc_id, n)):
                    column.append(value)
                held += len(key)
                if held > 8 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, _KEYED)], schema=_KEYED)
                    out, held = [[] for _ in _KEYED], 0
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, _KEYED)], schema=_KEYED)

        for b in batches:
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1)):
                t = text.as_py() or ""
                trie.add(t.encode("utf-8", "surrogatepass").translate(None, BLANK_BYTES), _rank(len(t), doc_id), 1)
                while trie.weight > budget:
                    yield from rows(trie.spill())
        yield from rows(trie.drain())

    return run


def _own(budget: int):
    def run(batches):
        trie, unpacker, length = PatriciaTrie(), zstandard.ZstdDecompressor(), None

        def rows(found):
            out, seen = [[] for _ in _OWNER], {}
            for key, best, n in found:
                sha = hashlib.sha256(key).digest()
                if seen.setdefault((len(key), sha), key) != key:
                    raise ValueError("two different texts have one length and one SHA-256")
                for column, value in zip(out, (len(key), sha, *_unrank(best), n)):
                    column.append(value)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, _OWNER)], schema=_OWNER)

        for b in batches:
            for size, body, chars, doc_id, n in zip(*(b.column(i).to_pylist() for i in (0, 2, 3, 4, 5))):
                if size != length:
                    yield from rows(trie.drain())
                    length = size
                trie.add(unpacker.decompress(body, max_output_size=max(size, 1)) if size else b"", _rank(chars, doc_id), n)
                while trie.weight > budget:
                    yield from rows(trie.spill())
        yield from rows(trie.drain())

    return run


def owners(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", budget: int = BUDGET) -> DataFrame:
    """One row per distinct normalised text: len, sha, keep_id, keep_chars, group_size."""
    combined = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(_combine(budget), _KEYED_DDL)
    dealt = combined.repartition("len", "sha").sortWithinPartitions("len", "sha")
    found = dealt.mapInArrow(_own(budget), _OWNER_DDL)
    best = F.min(F.struct((-F.col("chars")).alias("c"), F.col("id").isNull().alias("x"), F.col("id")))
    merged = found.groupBy("len", "sha").agg(best.alias("best"), F.sum("rows").alias("group_size"))
    return merged.select("len", "sha", F.col("best.id").alias("keep_id"), (-F.col("best.c")).alias("keep_chars"), "group_size")


def _text_key(text: pa.Array) -> pa.Array:
    sizes, shas, chars = [], [], []
    for x in text:
        t = x.as_py() or ""
        key = t.encode("utf-8", "surrogatepass").translate(None, BLANK_BYTES)
        sizes.append(len(key))
        shas.append(hashlib.sha256(key).digest())
        chars.append(len(t))
    return pa.StructArray.from_arrays([pa.array(sizes, pa.int64()), pa.array(shas, pa.binary()), pa.array(chars, pa.int64())], ["len", "sha", "chars"])


def text_key(text: Column) -> Column:
    """struct(len, sha, chars) of a text column."""
    return arrow_udf(_text_key, "len bigint, sha binary, chars bigint")(text.cast("string"))


def classify(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """Every row with its owner: doc_id, keep_id, group_size, kept, text_sha256.  Rows that repeat a doc_id and its
    text are counted together before the join, and unfolded after it with one of them kept.  Owners are checkpointed, so
    the join deals both sides itself and the adaptive planner can split the rows of a large group."""
    own = cut_lineage(owners(docs, text, doc_id))
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), text_key(F.col(text)).alias("k")).select("doc_id", "k.len", "k.sha", "k.chars")
    rows = rows.groupBy("doc_id", "len", "sha", "chars").agg(F.count("*").alias("m"))
    met = rows.join(own, ["len", "sha"])
    best = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("chars") == F.col("keep_chars"))
    each = met.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("m").cast("int"))))
    return each.select("doc_id", "keep_id", "group_size", (best & (F.col("copy") == 1)).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def keep_owners(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The rows of ``docs``, all columns, that own their group; repeated rows stay once.  Rows meet their owner on
    (length, hash, id), which deals a large group out by its ids, and are folded on the same key without another
    exchange."""
    id_ = F.coalesce(F.col(doc_id).cast("bigint"), F.lit(0))
    own = owners(docs, text, doc_id).select(F.col("len").alias("own_len"), F.col("sha").alias("own_sha"), F.coalesce("keep_id", F.lit(0)).alias("own_id"), F.col("keep_id").isNull().alias("own_null"), F.col("keep_chars"))
    keyed = docs.select(F.struct("*").alias("row"), text_key(F.col(text)).alias("k"), id_.alias("id"), F.col(doc_id).cast("bigint").isNull().alias("no_id"))
    keyed = keyed.select("row", F.col("k.len").alias("len"), F.col("k.sha").alias("sha"), F.col("k.chars").alias("chars"), "id", "no_id")
    on = (F.col("len") == F.col("own_len")) & (F.col("sha") == F.col("own_sha")) & (F.col("id") == F.col("own_id")) & (F.col("no_id") == F.col("own_null"))
    best = keyed.join(own, on).where(F.col("chars") == F.col("keep_chars"))
    return best.dropDuplicates(["len", "sha", "id", "no_id"]).select("row.*")
