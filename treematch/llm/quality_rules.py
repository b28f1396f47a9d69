"""Document quality by weak supervision.

Nine rules look at a whole text and vote good, bad or abstain.  The votes of all documents that pass the base check fold into a histogram of
vote patterns, which has at most 3**9 rows whatever the size of the corpus; expectation-maximisation over it estimates
how often each rule is right about good and about bad documents, without labels.  The posterior probability of good is
then a logistic sum of vote weights, evaluated inside the plan.  A document is kept when it passes the base check and
its posterior reaches ``threshold``.

Cases: null and empty texts have no words and fail the base check; very long texts are measured whole in memory
proportional to the one text; repeated rows count as often as they occur; an empty table gives no rows; other columns,
whatever their names, are carried unread.  ``keep_good`` measures every text once: rows and their vote patterns are
written to the shared folder, the histogram reads the patterns alone, and the verdict filters what was written.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from .common import BLANKS, cut_lineage, stored

# Frequent function words of the four languages of the corpus, lower case.
_FUNCTION_WORDS = (
    "the of and to a in is that for it was on are as with at be this have from or by not but what all were when we there can an "
    "der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach wird bei "
    "de la le et les des en un du une que est pour qui dans a par plus pas au sur ne se ce il sont avec son "
    "el los y del se las por con no una su para es al lo como más pero sus o este"
)
FUNCTION_WORDS = frozenset(w.encode() for w in _FUNCTION_WORDS.split())
SYMBOLS = "#*$%&|<>"
RULES = ("symbols", "repetition", "line_copies", "capitals", "exclamation", "function_words", "line_ends", "length", "word_length")
BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
_LINE_ENDS = tuple(".!?…\"”»:;)")


def repeated_words(ids: np.ndarray, width: int = 8) -> int:
    """Words that lie in a window of ``width`` (a power of two) found at least twice.

    Window identities by doubling: a window of 2w words is the pair of identities of its halves, so the count is exact.
    """
    n = len(ids)
    if n <= width:
        return 0
    code, w = ids, 1
    while w < width:
        code = np.unique(code[: len(code) - w] * np.int64(n) + code[w:], return_inverse=True)[1]
        w *= 2
        if len(code) < 2 or code.max() + 1 == len(code):
            return 0
    twice = np.bincount(code)[code] > 1
    edge = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + width, -1)
    return int(np.count_nonzero(np.cumsum(edge[:n])))


def measure(text: str | None) -> tuple[list[int], int]:
    """The base statistics and the vote pattern, a base-3 number with digit 0 abstain, 1 good, 2 bad for each rule."""
    text = text or ""
    words = text.encode("utf-8", "surrogatepass").split()
    n = len(words)
    if not n:
        return [0, 0, sum(map(text.count, SYMBOLS)), 0, 0], 0
    chars = len(text) - sum(map(text.count, BLANKS))
    symbols = sum(map(text.count, SYMBOLS))
    lines = [x for x in text.split("\n") if x.strip(BLANKS)]
    copies = len(lines) - len(set(lines))
    known: dict[bytes, int] = {}
    ids = np.fromiter((known.setdefault(w, len(known)) for w in words), np.int64, n)
    repeats = repeated_words(ids)
    capitals = sum(w.isupper() for w in words if len(w) > 1) / n
    function = sum(w in FUNCTION_WORDS for w in words) / n
    ends = sum(x.rstrip(BLANKS).endswith(_LINE_ENDS) for x in lines) / len(lines)
    shout, mean = text.count("!") / n, chars / n

    def vote(value, good, bad):
        return 1 if good(value) else 2 if bad(value) else 0

    votes = (
        vote(symbols / n, lambda x: x < 0.02, lambda x: x > 0.2),
        vote(repeats / n, lambda x: x < 0.05, lambda x: x > 0.2),
        vote(copies / len(lines), lambda x: x == 0 and len(lines) > 1, lambda x: x > 0.3),
        vote(capitals, lambda x: x < 0.15, lambda x: x > 0.4),
        vote(shout, lambda x: x < 0.05, lambda x: x > 0.3),
        vote(function, lambda x: x > 0.05, lambda x: x < 0.005 and n >= 20),
        vote(ends, lambda x: x > 0.5, lambda x: x < 0.2 and len(lines) > 3),
        vote(n, lambda x: x >= 50, lambda x: x < 20),
        vote(mean, lambda x: 2.5 <= x <= 9.5, lambda x: x < 2 or x > 14),
    )
    return [n, chars, symbols, copies, repeats], sum(v * 3**k for k, v in enumerate(votes))


def _measures(text: pa.Array) -> pa.Array:
    columns: list[list[int]] = [[] for _ in range(6)]
    for x in text:
        base, pattern = measure(x.as_py())
        for c, v in zip(columns, (*base, pattern)):
            c.append(v)
    return pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in columns], [*BASE, "pattern"])


def measures(text: Column) -> Column:
    """struct of the base statistics and the vote pattern."""
    return arrow_udf(_measures, ", ".join(f"{c} bigint" for c in (*BASE, "pattern")))(text.cast("string"))


@dataclass
class LabelModel:
    """prior: P(good); good[j], bad[j]: how often rule j, when it votes, is right about good and about bad documents."""

    prior: float
    good: np.ndarray
    bad: np.ndarray

    def weights(self) -> np.ndarray:
        """Log odds that a vote adds: [rule, (abstain, good, bad)]."""
        return np.stack([np.zeros(len(self.good)), np.log(self.good / (1 - self.bad)), np.log((1 - self.good) / self.bad)], axis=1)

    def bias(self) -> float:
        return float(np.log(self.prior / (1 - self.prior)))

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        w = self.weights()
        return 1 / (1 + np.exp(-(self.bias() + sum(w[j][votes[:, j]] for j in range(len(w))))))

    def column(self, pattern: Column) -> Column:
        total = F.lit(self.bias())
        for j, (_, g, b) in enumerate(self.weights().tolist()):
            digit = F.floor(pattern / 3**j) % 3
            total = total + F.when(digit == 1, g).when(digit == 2, b).otherwise(0.0)
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def fit(votes: np.ndarray, counts: np.ndarray, rounds: int = 200, tol: float = 1e-7) -> LabelModel:
    """EM, started from documents that any rule calls bad against the rest: junk is rare and most rules see only one
    kind of it, so a majority vote would call all documents good.  Pseudo-votes in favour of every rule keep estimates
    inside (0, 1) and the classes the right way round."""
    rules = votes.shape[1]
    if not len(votes) or not counts.sum():
        return LabelModel(0.5, np.full(rules, 0.7), np.full(rules, 0.7))
    w = counts.astype(float)
    q = 1 / (1 + np.exp(4.0 * (votes == 2).sum(1) - 2))
    model = None
    for _ in range(rounds):
        prior = (q @ w + 1) / (w.sum() + 2)
        good = np.array([(q * w)[votes[:, j] == 1].sum() + 8 for j in range(rules)]) / np.array([(q * w)[votes[:, j] > 0].sum() + 10 for j in range(rules)])
        bad = np.array([((1 - q) * w)[votes[:, j] == 2].sum() + 8 for j in range(rules)]) / np.array([((1 - q) * w)[votes[:, j] > 0].sum() + 10 for j in range(rules)])
        model = LabelModel(float(prior), np.clip(good, 1e-4, 1 - 1e-4), np.clip(bad, 1e-4, 1 - 1e-4))
        new = model.posterior(votes)
        if np.abs(new - q).max() < tol:
            break
        q = new
    return model


def fit_patterns(patterns: DataFrame) -> LabelModel:
    """The model of all rows of ``patterns(pattern)``; only the histogram of at most 3**9 patterns reaches the driver."""
    rows = patterns.groupBy("pattern").count().collect()
    codes = np.array([r["pattern"] for r in rows], np.int64)
    votes = codes[:, None] // 3 ** np.arange(len(RULES)) % 3 if len(rows) else np.zeros((0, len(RULES)), np.int64)
    return fit(votes, np.array([r["count"] for r in rows]))


def base_failed(n_words: Column, n_repeat_words: Column) -> Column:
    return (n_words < 20) | (n_repeat_words * 100 > n_words * 30)


def classify(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", threshold: float = 0.5) -> DataFrame:
    m = cut_lineage(docs.select(F.col(doc_id).alias("doc_id"), measures(F.col(text)).alias("m")).select("doc_id", "m.*"))
    failed = base_failed(F.col("n_words"), F.col("n_repeat_words"))
    model = fit_patterns(m.where(~failed))
    p = model.column(F.col("pattern"))
    return m.select("doc_id", *BASE, failed.alias("base_failed"), (~failed & (p >= threshold)).alias("kept"), p.alias("quality"))


def keep_good(docs: DataFrame, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all columns, that pass the base check and the posterior threshold."""
    seen = stored(docs.select(F.struct("*").alias("row"), measures(F.col(text)).alias("m")), "quality")
    passed = ~base_failed(F.col("m.n_words"), F.col("m.n_repeat_words"))
    model = fit_patterns(seen.where(passed).select(F.col("m.pattern").alias("pattern")))
    return seen.where(passed & (model.column(F.col("m.pattern")) >= threshold)).select("row.*")
