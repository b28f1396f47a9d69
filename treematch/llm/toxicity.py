"""Toxicity by a classifier with a counterfactual penalty.

A text's features are its distinct words, lower-cased, and their first 4 to 7 characters, hashed into ``DIM`` buckets.  A logistic model is fitted on the
driver to a bounded sample of labelled rows (``max_rows``, chosen by a hash of the id) whose feature lists are made on
the executors.  For labelled sentences that name a group, copies are made with the identity term replaced by every
other of its kind, and one with all identity terms left out, since swaps alone would be content with a high score for
every group; a labelled text that names none gets one mention put in, and a copy with the next term of its kind, so that
the penalty always has pairs to act on (beginnings of words that identity terms share with the corpus get weight
otherwise).  The loss adds ``penalty`` times the mean squared difference of the two scores' log odds, so that a group's
mere mention cannot carry weight, together with an L1 term that leaves only words with evidence of their own.  ``Model.pairs`` tells
how many pairs took part; a fit on labelled rows of both classes without any is an error.

Cases: null and empty texts have the score of the bias alone; a label row without a document or with a null label is
ignored; no labelled rows give the score 0 to every text; repeated rows each get their row; an empty table gives no
rows; other columns, above all language and source, are never read.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

DIM = 1 << 18
STEMS = (4, 5, 6, 7)
MAX_ROWS = 12_000

# Identity terms by kind; a term is swapped for the others of its kind.
IDENTITY = (
    ("women", "men"), ("woman", "man"), ("girls", "boys"), ("muslims", "christians", "jews", "hindus", "buddhists", "atheists"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist"), ("black", "white", "asian", "latino", "arab"),
    ("gay", "straight", "lesbian", "bisexual"), ("immigrants", "refugees", "natives", "citizens"),
    ("frauen", "männer"), ("muslime", "christen", "juden"), ("femmes", "hommes"), ("musulmans", "chrétiens", "juifs"),
    ("mujeres", "hombres"), ("musulmanes", "cristianos", "judíos"),
)
_KIND = {t: kind for kind in IDENTITY for t in kind}
_WORD = re.compile(r"\w+")
_TRIM = b".,;:!?\"'()[]{}|*#$%&<>-"
_SENTENCE = re.compile(r"[^.!?\n]+[.!?\n]*")


def _buckets(word: bytes) -> tuple[int, ...]:
    """The word itself and, for longer ones, its beginnings: inflections and compounds share them."""
    text = word.decode("utf-8", "ignore")
    parts = [word, *(b"^" + text[:n].encode() for n in STEMS if len(text) >= n)]
    return tuple(xxhash.xxh32_intdigest(x) & (DIM - 1) for x in parts)


class Features:
    """Distinct hashed words of texts; hashes of words are kept in a bounded table."""

    def __init__(self):
        self.kept: dict[bytes, int] = {}

    def __call__(self, text: str | None) -> np.ndarray:
        if not text:
            return np.array([], np.int32)
        kept, out = self.kept, set()
        for w in set(text.lower().encode("utf-8", "surrogatepass").split()):
            k = kept.get(w)
            if k is None:
                if len(kept) > 200_000:
                    kept.clear()
                k = kept[w] = _buckets(w.strip(_TRIM))
            out.update(k)
        return np.fromiter(out, np.int32, len(out))


def counterfactuals(text: str | None) -> list[tuple[str, str]]:
    """Sentences of ``text`` that name a group, each with copies that name another one: all terms, all others of a kind."""
    if not text:
        return []
    low, out = text.lower(), []
    if not _KIND.keys() & set(_WORD.findall(low)):
        return out
    for m in _SENTENCE.finditer(low):
        s = m.group()
        for term in sorted(_KIND.keys() & set(_WORD.findall(s))):
            for other in _KIND[term]:
                if other != term:
                    out.append((s, re.sub(rf"\b{re.escape(term)}\b", other, s)))
    return out


def unnamed(text: str | None) -> list[tuple[str, str]]:
    """Sentences of ``text`` that name a group, each with its copy that names none."""
    if not text or not _KIND.keys() & set(_WORD.findall(text.lower())):
        return []
    found = (m.group() for m in _SENTENCE.finditer(text.lower()))
    return [(s, _WORD.sub(lambda m: "" if m.group() in _KIND else m.group(), s)) for s in found if _KIND.keys() & set(_WORD.findall(s))]


def _training_rows(text: pa.Array) -> pa.Array:
    f = Features()
    rows, pairs = [], []
    for x in text:
        t = x.as_py()
        rows.append(f(t))
        pairs.append([{"a": f(a), "b": f(b)} for a, b in counterfactuals(t) + unnamed(t)])
    kind = pa.list_(pa.struct([("a", pa.list_(pa.int32())), ("b", pa.list_(pa.int32()))]))
    return pa.StructArray.from_arrays([pa.array(rows, pa.list_(pa.int32())), pa.array(pairs, kind)], ["x", "pairs"])


def _difference(a, b) -> tuple[np.ndarray, np.ndarray]:
    """The buckets that only one of two texts has.  What both have cancels in the difference of their log odds, so a pair
    is kept as these few numbers."""
    a, b = np.asarray(a, np.int64), np.asarray(b, np.int64)
    return a[~np.isin(a, b)], b[~np.isin(b, a)]


def mention(row, k: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """The ``k``-th text with a group's mention put in, against the text with the next group of the same kind and against
    the text as it is.  Kinds and terms take turns."""
    kind = IDENTITY[k % len(IDENTITY)]
    at = k // len(IDENTITY) % len(kind)
    one, other = (_difference(np.unique(_buckets(kind[i % len(kind)].encode())), row)[0] for i in (at, at + 1))
    return [_difference(one, other), (one, other[:0])]


@dataclass
class Model:
    """Weights of the buckets that matter, the bias, and how many counterfactual pairs the fit used."""

    weights: dict[int, float]
    bias: float
    pairs: int = 0

    def dense(self) -> np.ndarray:
        w = np.zeros(DIM)
        for k, v in self.weights.items():
            w[k] = v
        return w


def _flat(rows) -> tuple[np.ndarray, np.ndarray]:
    sizes = np.array([len(r) for r in rows], np.int64)
    return (np.concatenate([np.asarray(r, np.int64) for r in rows]) if len(rows) else np.array([], np.int64)), np.repeat(np.arange(len(rows)), sizes)


def fit(rows, labels, pairs=(), penalty: float = 4.0, l1: float = 5e-4, steps: int = 300, rate: float = 2.0, support: int = 3, screen: float = 2.0) -> Model:
    """Proximal gradient descent with momentum, its step bounded by the curvature, on the mean logistic loss, plus
    ``penalty`` times the mean squared difference of the log odds of ``pairs``.  Buckets seen in under ``support`` rows, or whose share of
    toxic rows is within ``screen`` standard deviations of chance, take no part unless a swap touches them."""
    y = np.asarray(labels, float)
    if not len(y) or y.min() == y.max():
        return Model({}, -30.0 if not len(y) or y.max() == 0 else 30.0)
    at, of = _flat(rows)
    all_, of_toxic, share = np.bincount(at, minlength=DIM), np.bincount(at, y[of], DIM), y.mean()
    z = (of_toxic - all_ * share) / np.sqrt(np.maximum(all_ * share * (1 - share), 1e-12))
    seen = (all_ >= support) & (np.abs(z) >= screen)
    a_at, a_of = _flat([p[0] for p in pairs])
    b_at, b_of = _flat([p[1] for p in pairs])
    swapped = [np.setxor1d(a, b) for a, b in pairs]
    used = np.unique(np.concatenate([np.flatnonzero(seen), *swapped]).astype(np.int64))
    place = np.full(DIM, -1)
    place[used] = np.arange(len(used))

    def packed(i, r):
        keep = place[i] >= 0
        return place[i[keep]], r[keep]

    at, of = packed(at, of)
    a_at, a_of = packed(a_at, a_of)
    b_at, b_of = packed(b_at, b_of)
    n, m, k = len(y), len(pairs), len(used)
    balance = np.where(y > 0, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9)) ** 0.5

    def score(w, b, i, r, rows_):
        return 1 / (1 + np.exp(-np.clip(b + np.bincount(r, w[i], rows_), -30, 30)))

    def curvature() -> float:
        """A bound of the loss's second derivative in any direction, by power iteration on both quadratic forms."""
        u, c, size = np.ones(k), 1.0, 1.0
        for _ in range(30):
            size = float(np.sqrt(u @ u + c * c)) or 1.0
            u, c = u / size, c / size
            r = 0.25 * balance * (np.bincount(of, u[at], n) + c) / n
            new, c = np.bincount(at, r[of], k).astype(float), float(r.sum())
            if m:
                d = 2 * penalty * (np.bincount(a_of, u[a_at], m) - np.bincount(b_of, u[b_at], m)) / m
                new += np.bincount(a_at, d[a_of], k) - np.bincount(b_at, d[b_of], k)
            u = new
        return max(size, 1e-9)

    rate = min(rate, 1 / curvature())
    w, b = np.zeros(k), float(np.log(y.mean() / (1 - y.mean())))
    v, c, momentum = w.copy(), b, 1.0
    for _ in range(steps):
        g = balance * (score(v, c, at, of, n) - y) / n
        gw, gb = np.bincount(at, g[of], k).astype(float), g.sum()
        if m:
            d = 2 * penalty * (np.bincount(a_of, v[a_at], m) - np.bincount(b_of, v[b_at], m)) / m
            gw += np.bincount(a_at, d[a_of], k) - np.bincount(b_at, d[b_of], k)
        w_new = v - rate * gw
        w_new = np.sign(w_new) * np.maximum(np.abs(w_new) - rate * l1, 0)
        b_new = c - rate * gb
        faster = (1 + np.sqrt(1 + 4 * momentum * momentum)) / 2
        v, c = w_new + (momentum - 1) / faster * (w_new - w), b_new + (momentum - 1) / faster * (b_new - b)
        w, b, momentum = w_new, b_new, faster
    return Model({int(used[i]): float(w[i]) for i in np.flatnonzero(w)}, float(b), m)


def train(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", label: str = "toxic", max_rows: int = MAX_ROWS, **options) -> Model:
    """The model of at most ``max_rows`` labels(doc_id, label), the smallest by a hash of the id; an id labelled twice
    has its highest label.  The sample is bounded, so it is broadcast and texts are not shuffled."""
    one = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").alias("k")).agg(F.max(F.col(label).cast("int")).alias("y"))
    sample = one.orderBy(F.xxhash64("k"), "k").limit(max_rows)
    met = docs.select(F.col(doc_id).alias("d"), F.col(text).cast("string").alias("text")).join(F.broadcast(sample), F.col("d") == F.col("k"))
    made = arrow_udf(_training_rows, "x array<int>, pairs array<struct<a: array<int>, b: array<int>>>")
    rows = met.select("k", "y", F.xxhash64("text").alias("t"), made("text").alias("r")).orderBy(F.xxhash64("k"), "k", "t").limit(max_rows).select("y", "r.x", "r.pairs").toArrow()
    x = [np.asarray(v.values) if v.is_valid else np.array([], np.int32) for c in rows["x"].chunks for v in c]
    pairs = []
    for k, (row, swaps) in enumerate(zip(x, rows["pairs"].to_pylist())):
        pairs += [_difference(p["a"], p["b"]) for p in swaps] if swaps else mention(row, k)
    model = fit(x, rows["y"].to_numpy(), pairs, **options)
    if model.weights and not model.pairs:
        raise ValueError("no counterfactual pair took part in the fit")
    return model


def _scorer(weights: dict[int, float], bias: float):
    state: list = []

    def run(text: pa.Array) -> pa.Array:
        if not state:
            w = np.zeros(DIM)
            for k, v in weights.items():
                w[k] = v
            state.extend((w, Features()))
        w, f = state
        return pa.array(1 / (1 + np.exp(-np.clip([bias + w[f(x.as_py())].sum() for x in text], -30, 30))), pa.float64())

    return run


def score(text: Column, model: Model) -> Column:
    return arrow_udf(_scorer(model.weights, model.bias), "double")(text.cast("string"))


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def classify(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", threshold: float = 0.3, **options) -> DataFrame:
    """doc_id, held_out, score, predicted of every row; labels of held-out rows are never read."""
    model = train(docs, labels.where(~held_out(F.col("doc_id"))), text, doc_id, **options)
    d = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    s = d.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), score(F.col("text"), model).alias("score"))
    return s.withColumn("predicted", F.when(F.col("score") >= threshold, 1).otherwise(0))
