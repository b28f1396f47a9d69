"""Removal of word passages that an earlier document already has, by suffix automata of reference shards.

A word is removed when some window of ``WINDOW`` words that covers it also starts in a document of smaller doc_id.

1. *Candidates.*  Every window selects one of its ``GRAM``-word grams, the one of least hash, as its anchor; the choice
   depends on the window's words alone, so equal windows meet under equal anchors.  Anchors that only one document has
   are dropped.  Around an anchor lies its context: all words of windows that hold the anchor there.
2. *References.*  Of all occurrences of a repeated window only the one in the smallest document can decide, so a
   document's reference text is what it has first and others have too: whole contexts where an anchor has only one,
   single windows, told apart by their hashes, where contexts differ.
3. *Shards.*  A document's reference text, cut at every ``CHUNK`` words, is a shard: at most ``CHUNK`` words and a context,
   whatever the corpus holds.  A passage goes only to the shards that own a window of its context, at most one for each
   window that holds the anchor.
4. *Streaming.*  A document's candidate passages run through the automaton of each such shard.  Where the matching
   statistic reaches the window, the maximal span is removed.

Hashes choose candidates and references; that words are removed is decided by the automaton, on the words themselves.
Shards are sent to their readers instead of being broadcast to all documents, because every document is reference and
target here and the sum of all shards grows with the corpus.  An anchor or a shard that over a thousandth of all
rows share (so there are under a thousand) has its rows dealt over ``SALTS`` keys and its other side copied to each.

Cases: null text has no words; rows with a null doc_id are no reference and lose nothing; rows that share a doc_id do
not remove from each other; texts of under ``WINDOW`` words stay whole; an empty table gives no rows; other columns are
ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from .common import discard, shared_folder, words_of, written

WINDOW, GRAM, CHUNK = 50, 25, 20_000
SALTS, CROWD = 64, 1000
_KEPT_WORDS = 300_000
_BASE = 0x9E3779B97F4A7C15
_POWERS = [np.array([1], np.uint64), np.array([1], np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        size = max(n, 1 << 15)
        for k, b in enumerate((_BASE, pow(_BASE, -1, 1 << 64))):
            steps = np.full(size, b, np.uint64)
            steps[0] = 1
            _POWERS[k] = np.cumprod(steps, dtype=np.uint64)
    return _POWERS[0], _POWERS[1]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Hasher:
    """Word hashes of texts, with a bounded table of known words."""

    def __init__(self):
        self.known: dict[bytes, int] = {}

    def __call__(self, words: list[bytes]) -> np.ndarray:
        known, h = self.known, xxhash.xxh64_intdigest
        if len(known) > _KEPT_WORDS:
            known.clear()
        try:
            return np.array([known[w] for w in words], np.uint64)
        except KeyError:
            for w in words:
                if w not in known:
                    known[w] = h(w)
            return np.array([known[w] for w in words], np.uint64)


_hasher = _Hasher()


def _sums(h: np.ndarray) -> np.ndarray:
    up, _ = _powers(len(h) + 1)
    return np.concatenate((np.zeros(1, np.uint64), np.cumsum(h * up[: len(h)], dtype=np.uint64)))


def _span_hash(sums: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Hash of the words in each [lo, hi), the same wherever they stand."""
    _, down = _powers(len(sums))
    return _mix((sums[hi] - sums[lo]) * down[lo])


def anchors(words: list[bytes], window: int = WINDOW, gram: int = GRAM):
    """(anchor hash, context hash, first word of the context, words in the context) of each anchor."""
    n = len(words)
    if n < window:
        return None
    sums = _sums(_hasher(words))
    at = np.arange(n - gram + 1)
    g = _span_hash(sums, at, at + gram)
    views = np.lib.stride_tricks.sliding_window_view(g, window - gram + 1)
    least = np.argmin(views, axis=1) + np.arange(len(views))
    p = np.unique(least)
    lo, hi = np.maximum(p - (window - gram), 0), np.minimum(p + window, n)
    context = _span_hash(sums, lo, hi) ^ _mix((p - lo).astype(np.uint64) * np.uint64(1 << 20) + (hi - lo).astype(np.uint64))
    return g[p].view(np.int64), context.view(np.int64), lo, hi - lo


_MEMBER = pa.schema([("doc_id", pa.int64()), ("uid", pa.int64()), ("anchor", pa.int64()), ("context", pa.int64()), ("lo", pa.int32()), ("size", pa.int32())])
_MEMBER_DDL = "doc_id bigint, uid bigint, anchor bigint, context bigint, lo int, size int"


def _members(window: int, gram: int):
    def run(batches):
        for b in batches:
            parts, held = [], 0
            for doc_id, uid, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                found = anchors(words_of(text.as_py()), window, gram)
                if found is None:
                    continue
                n = len(found[0])
                parts.append((np.full(n, doc_id), np.full(n, uid), *found))
                held += n
                if held > 200_000:
                    yield _pack(parts)
                    parts, held = [], 0
            if parts:
                yield _pack(parts)

    return run


def _pack(parts):
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(f.type.to_pandas_dtype())) for c, f in zip(zip(*parts), _MEMBER)], schema=_MEMBER)


class SuffixAutomaton:
    """Of several word sequences, none of which is taken to follow another."""

    def __init__(self):
        self.next, self.link, self.length = [{}], [-1], [0]

    def add(self, words) -> None:
        last = 0
        for w in words:
            last = self._extend(last, w)

    def _new(self, length, following, link) -> int:
        self.next.append(following)
        self.link.append(link)
        self.length.append(length)
        return len(self.link) - 1

    def _extend(self, last: int, w) -> int:
        nxt, link, length = self.next, self.link, self.length
        q = nxt[last].get(w)
        if q is not None:
            return q if length[q] == length[last] + 1 else self._split(last, q, w)
        new = self._new(length[last] + 1, {}, 0)
        p = last
        while p != -1 and w not in nxt[p]:
            nxt[p][w] = new
            p = link[p]
        if p != -1:
            q = nxt[p][w]
            link[new] = q if length[q] == length[p] + 1 else self._split(p, q, w)
        return new

    def _split(self, p: int, q: int, w) -> int:
        nxt, link, length = self.next, self.link, self.length
        clone = self._new(length[p] + 1, dict(nxt[q]), link[q])
        link[q] = clone
        while p != -1 and nxt[p].get(w) == q:
            nxt[p][w] = clone
            p = link[p]
        return clone

    def spans(self, words, least: int) -> list[tuple[int, int]]:
        """The maximal ranges of ``words`` covered by matches of at least ``least`` words, from the matching statistics."""
        nxt, link, length, out = self.next, self.link, self.length, []
        state, matched = 0, 0
        for i, w in enumerate(words, 1):
            following = nxt[state].get(w)
            while following is None and state:
                state = link[state]
                matched = length[state]
                following = nxt[state].get(w)
            if following is not None:
                state, matched = following, matched + 1
                if matched >= least:
                    if out and i - matched <= out[-1][1]:
                        out[-1] = (min(out[-1][0], i - matched), i)
                    else:
                        out.append((i - matched, i))
        return out


def _merged(spans) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], hi))
        else:
            out.append((lo, hi))
    return out


def _cut(text: pa.Array, wanted: pa.Array) -> pa.Array:
    """For each request the words of its merged spans: a line for every span, its first place before its words."""
    out = []
    for x, requests in zip(text, wanted):
        words = words_of(x.as_py())
        pieces = []
        for r in requests.as_py() or ():
            spans = _merged((s["lo"], s["hi"]) for s in r["spans"])
            pieces.append(b"\n".join(b" ".join((b"%d" % lo, *words[lo:hi])) for lo, hi in spans))
        out.append(pieces)
    return pa.array(out, pa.list_(pa.binary()))


_REMOVED = pa.schema([("doc_id", pa.int64()), ("uid", pa.int64()), ("spans", pa.list_(pa.struct([("lo", pa.int32()), ("hi", pa.int32())])))])
_REMOVED_DDL = "doc_id bigint, uid bigint, spans array<struct<lo: int, hi: int>>"


def _streamed(window: int):
    """Rows by shard, its reference text first: build the automaton, then stream the passages of its readers."""

    def run(batches):
        shard, automaton = None, None
        for b in batches:
            out = []
            for *key, kind, doc_id, uid, pieces in zip(*(b.column(i).to_pylist() for i in range(9))):
                if key != shard:
                    shard, automaton = key, SuffixAutomaton()
                for piece in pieces.split(b"\n"):
                    lo, *words = piece.split()
                    if not kind:
                        automaton.add(words)
                    elif found := automaton.spans(words, window):
                        out.append((doc_id, uid, [{"lo": int(lo) + x, "hi": int(lo) + y} for x, y in found]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _REMOVED)], schema=_REMOVED)

    return run


def _window_hashes(window: int):
    """For each wanted context of a text the hashes of its windows."""

    def run(text: pa.Array, wanted: pa.Array) -> pa.Array:
        out = []
        for x, requests in zip(text, wanted):
            words = words_of(x.as_py())
            found = []
            for r in requests.as_py() or ():
                own = words[r["lo"] : r["lo"] + r["size"]]
                at = np.arange(len(own) - window + 1)
                found.append(_span_hash(_sums(_hasher(own)), at, at + window).view(np.int64))
            out.append(found)
        return pa.array(out, pa.list_(pa.list_(pa.int64())))

    return run


def _identified(docs: DataFrame, text: str, doc_id: str) -> DataFrame:
    return docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text")).withColumn("uid", F.xxhash64("text"))


def _hot(rows: DataFrame, key: str, crowd: int) -> Column:
    """Whether ``key`` holds over ``crowd`` rows and a thousandth of all; fewer than a thousand keys do."""
    limit = max(crowd, rows.count() // 1000)
    keys = [r[0] for r in rows.groupBy(key).count().where(F.col("count") > limit).select(key).collect()]
    return F.col(key).isin(keys) if keys else F.lit(False)


def _one_of(hot: Column, *by: str) -> Column:
    return F.when(hot, F.pmod(F.xxhash64(*by), F.lit(SALTS))).otherwise(0).cast("int")


def _every(hot: Column) -> Column:
    return F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0))))


def _owners(d: DataFrame, found: DataFrame, window: int, crowd: int, base: str) -> DataFrame:
    """anchor, context, owner, owner_uid, lo, hi: for each context the reference words that decide its windows."""
    contexts = found.groupBy("anchor", "context", "several").agg(F.min(F.struct("doc_id", "uid", "lo", "size")).alias("o"), F.max("doc_id").alias("most"))
    contexts = written(contexts.select("anchor", "context", "several", "o.*", "most"), f"{base}/contexts")
    whole = contexts.where("not several").select("anchor", "context", F.col("doc_id").alias("owner"), F.col("uid").alias("owner_uid"), "lo", (F.col("lo") + F.col("size")).alias("hi"))

    wanted = contexts.where("several").groupBy("doc_id", "uid").agg(F.collect_list(F.struct("lo", "size", "anchor", "context", "most")).alias("wanted"))
    hashes = arrow_udf(_window_hashes(window), "array<array<bigint>>")
    met = d.join(wanted, ["doc_id", "uid"]).select("doc_id", "uid", "wanted", hashes("text", "wanted").alias("h"))
    each = met.select("doc_id", "uid", F.explode(F.arrays_zip("wanted", "h")).alias("x"))
    each = written(each.select("doc_id", "uid", "x.wanted.anchor", "x.wanted.context", "x.wanted.lo", "x.wanted.most", "x.h"), f"{base}/windows")
    each = each.select("doc_id", "uid", "anchor", "context", "lo", "most", F.posexplode("h").alias("i", "h"))
    hot = _hot(each, "h", crowd)
    first = each.groupBy("anchor", "h").agg(F.min(F.struct("doc_id", "uid", (F.col("lo") + F.col("i")).alias("lo"))).alias("o"), F.max("most").alias("most"))
    first = first.where("o.doc_id < most").select("anchor", "h", F.col("o.doc_id").alias("owner"), F.col("o.uid").alias("owner_uid"), "o.lo", _every(hot).alias("salt"))
    asking = each.select("anchor", "context", "h", _one_of(hot, "context").alias("salt"))
    single = asking.join(first, ["anchor", "h", "salt"]).select("anchor", "context", "owner", "owner_uid", "lo", (F.col("lo") + window).alias("hi"))
    return whole.union(single)


def removals(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", window: int = WINDOW, gram: int = GRAM, chunk: int = CHUNK, crowd: int = CROWD) -> DataFrame:
    """doc_id, uid (xxhash64 of the text), spans: array of (lo, hi) word ranges to remove, which may overlap."""
    base = shared_folder(docs.sparkSession, "passages")
    d = _identified(docs, text, doc_id).where("doc_id is not null")
    members = written(d.select("doc_id", "uid", "text").mapInArrow(_members(window, gram), _MEMBER_DDL), f"{base}/members")
    hot = _hot(members, "anchor", crowd)
    shared = members.groupBy("anchor").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), (F.min("context") != F.max("context")).alias("several"))
    shared = shared.where("least < most").select("anchor", "several", _every(hot).alias("salt"))
    found = members.withColumn("salt", _one_of(hot, "doc_id", "uid", "lo")).join(shared, ["anchor", "salt"]).drop("salt")
    found = written(found, f"{base}/found")
    discard(docs.sparkSession, f"{base}/members")

    owners = written(_owners(d, found, window, crowd, base), f"{base}/owners").withColumn("chunk", F.floor(F.col("lo") / chunk).cast("int"))
    hot = _hot(found, "context", crowd)
    routes = owners.select("anchor", "context", "owner", "owner_uid", "chunk").distinct().withColumn("salt", _every(hot))
    span = F.struct("lo", (F.col("lo") + F.col("size")).alias("hi"))
    readers = found.withColumn("salt", _one_of(hot, "doc_id", "uid", "lo")).join(routes, ["anchor", "context", "salt"]).where("owner < doc_id")
    readers = readers.groupBy("doc_id", "uid", "owner", "owner_uid", "chunk").agg(F.collect_list(span).alias("spans"))
    readers = written(readers.withColumn("shard", F.xxhash64("owner", "owner_uid", "chunk")), f"{base}/readers")
    crowded = _hot(readers, "shard", crowd)

    key = ["shard", "owner", "owner_uid", "chunk"]
    asked = readers.select("doc_id", "uid", F.struct(*key, F.lit(1).alias("kind"), "spans").alias("r"))
    own = owners.select("owner", "owner_uid", "chunk", "lo", "hi").distinct().groupBy("owner", "owner_uid", "chunk").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    own = own.select(F.col("owner").alias("doc_id"), F.col("owner_uid").alias("uid"), F.xxhash64("owner", "owner_uid", "chunk").alias("shard"), "owner", "owner_uid", "chunk", "spans")
    given = own.select("doc_id", "uid", F.struct(*key, F.lit(0).alias("kind"), "spans").alias("r"))
    wanted = asked.union(given).groupBy("doc_id", "uid").agg(F.collect_list("r").alias("wanted"))

    cut = arrow_udf(_cut, "array<binary>")
    met = d.join(wanted, ["doc_id", "uid"]).select("doc_id", "uid", "wanted", cut("text", "wanted").alias("pieces"))
    each = met.select("doc_id", "uid", F.explode(F.arrays_zip("wanted", "pieces")).alias("x"))
    each = each.select(*(f"x.wanted.{c}" for c in (*key, "kind")), "doc_id", "uid", "x.pieces")
    ways = F.when(F.col("kind") == 0, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(_one_of(F.lit(True), "doc_id", "uid")))
    dealt = each.withColumn("way", F.explode(F.when(crowded, ways).otherwise(F.array(F.lit(0)))))
    shards = dealt.repartition(*key, "way").sortWithinPartitions(*key, "way", "kind")
    return shards.select(*key, "way", "kind", "doc_id", "uid", "pieces").mapInArrow(_streamed(window), _REMOVED_DDL).groupBy("doc_id", "uid").agg(F.flatten(F.collect_list("spans")).alias("spans"))


def _strip(text: pa.Array, spans: pa.Array) -> pa.Array:
    n_words, n_removed, kept = [], [], []
    for x, y in zip(text, spans):
        words = words_of(x.as_py())
        n_words.append(len(words))
        if y.is_valid:
            ranges = y.values
            edge = np.zeros(len(words) + 1, np.int32)
            np.add.at(edge, np.asarray(ranges.field("lo")), 1)
            np.add.at(edge, np.asarray(ranges.field("hi")), -1)
            stay = np.cumsum(edge[:-1]) == 0
            words = [words[i] for i in np.flatnonzero(stay)]
        n_removed.append(n_words[-1] - len(words))
        kept.append(b" ".join(words))
    return pa.StructArray.from_arrays([pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(kept, pa.binary())], ["n_words", "n_removed", "kept"])


def _strip_digest(text: pa.Array, spans: pa.Array) -> pa.Array:
    s = _strip(text, spans)
    digests = [hashlib.sha256(x.as_py()).hexdigest() for x in s.field("kept")]
    return pa.StructArray.from_arrays([s.field("n_words"), s.field("n_removed"), pa.array(digests, pa.string())], ["n_words", "n_removed", "kept_sha256"])


def _met(docs: DataFrame, text: str, doc_id: str, **options) -> DataFrame:
    gone = removals(docs, text, doc_id, **options).select(F.col("doc_id").alias("__id"), F.col("uid").alias("__uid"), F.col("spans").alias("__spans"))
    return docs.join(gone, (F.col(doc_id).cast("bigint") == F.col("__id")) & (F.xxhash64(F.col(text).cast("string")) == F.col("__uid")), "left")


def classify(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", **options) -> DataFrame:
    d = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text"))
    done = arrow_udf(_strip_digest, "n_words bigint, n_removed bigint, kept_sha256 string")
    return _met(d, "text", "doc_id", **options).select("doc_id", done("text", "__spans").alias("s")).select("doc_id", "s.*")


def strip(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", **options) -> DataFrame:
    """``docs`` with repeated passages removed from the text; the words kept are joined by one space.  Texts that lose
    nothing are unchanged."""
    done = arrow_udf(_strip, "n_words bigint, n_removed bigint, kept binary")(F.col(text).cast("string"), F.col("__spans"))
    met = _met(docs, text, doc_id, **options).withColumn("__s", done)
    new = F.when(F.col("__s.n_removed") > 0, F.decode(F.col("__s.kept"), "UTF-8")).otherwise(F.col(text))
    return met.select(*(new.alias(c) if c == text else F.col(c) for c in docs.columns))
