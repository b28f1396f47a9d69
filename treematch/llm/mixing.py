"""Mixing sources to target weights by hierarchical budgeting.

Leaves are (domain, language, source).  The token budget runs down the tree: at each node it is divided by the
children's weights, a child never gets more than its subtree can give (its tokens times ``max_epochs``), and what one
child cannot take goes to its siblings in proportion to their weights; only what a whole subtree cannot take reaches
the siblings of its ancestors.  A token is a word (maximal run outside ``[\\x20\\x09-\\x0D]``).

A leaf with budget b and t tokens gives every document b // t times, then the prefix of b % t tokens of one more
epoch, in the order of a hash of (seed, epoch, doc_id).  The prefix is found without sorting a leaf: tokens are summed
in 4,096 hash ranges, the range that holds the border is sorted alone, and the border's hash becomes a threshold, so the
selection itself is a filter and texts are never shuffled.  What reaches the driver is one row per leaf, checked against
``MAX_LEAVES``.

Cases: null text has no tokens; a null language or source is the leaf ``unknown``; sources without a domain belong to
``other``; rows that repeat a doc_id lie at the same place of an epoch and are in or out together; a document that
crosses the border stays out; an empty table gives no rows; other columns are carried unread.
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut_lineage

MAX_LEAVES = 100_000
_RANGES = 12  # bits


@dataclass(frozen=True)
class Plan:
    """Target weights.  domain_of maps a source to its domain; missing weights count as ``default``."""

    domain_of: Mapping[str, str]
    domains: Mapping[str, float]
    langs: Mapping[str, float] = field(default_factory=dict)
    sources: Mapping[str, float] = field(default_factory=dict)
    share: float = 0.8
    max_epochs: int = 1
    seed: int = 17
    default: float = 1.0


def divide(budget: int, weights: list[float], capacity: list[int]) -> list[int]:
    """Whole shares of ``budget`` by weight, none above its capacity; what is left over goes to the others by weight.
    Rounding favours the largest remainder, then the earliest child.  Children of weight zero get nothing."""
    share = [0] * len(weights)
    left = min(budget, sum(c for c, w in zip(capacity, weights) if w > 0))
    live = [i for i, w in enumerate(weights) if w > 0 and capacity[i] > 0]
    while left > 0 and live:
        total = sum(weights[i] for i in live)
        full = [i for i in live if capacity[i] <= left * weights[i] / total]
        if full:
            for i in full:
                share[i] = capacity[i]
            left -= sum(capacity[i] for i in full)
            live = [i for i in live if i not in set(full)]
            continue
        exact = [left * weights[i] / total for i in live]
        for i, x in zip(live, exact):
            share[i] = int(x)
        rest = left - sum(share[i] for i in live)
        for k in sorted(range(len(live)), key=lambda k: (-(exact[k] - int(exact[k])), k))[:rest]:
            share[live[k]] += 1
        break
    return share


def budgets(tokens: Mapping[tuple[str, str, str], int], plan: Plan) -> dict[tuple[str, str, str], int]:
    """The token budget of every leaf (domain, lang, source), given how many tokens it has."""
    total = int(sum(tokens.values()) * plan.share)

    def down(leaves: list[tuple], level: int, budget: int) -> dict:
        if level == 3:
            return {leaves[0]: budget}
        table = (plan.domains, plan.langs, plan.sources)[level]
        names = sorted({x[level] for x in leaves})
        groups = [[x for x in leaves if x[level] == n] for n in names]
        shares = divide(budget, [table.get(n, plan.default) for n in names], [sum(tokens[x] for x in g) * plan.max_epochs for g in groups])
        return {k: v for g, s in zip(groups, shares) for k, v in down(g, level + 1, s).items()}

    return down(sorted(tokens), 0, total) if tokens else {}


def _leaf(plan: Plan, lang: str, source: str) -> list[Column]:
    src = F.coalesce(F.col(source).cast("string"), F.lit("unknown"))
    domain = F.lit("other")
    for name in sorted(set(plan.domain_of.values())):
        domain = F.when(src.isin([s for s, d in plan.domain_of.items() if d == name]), name).otherwise(domain)
    return [domain.alias("__domain"), F.coalesce(F.col(lang).cast("string"), F.lit("unknown")).alias("__lang"), src.alias("__source")]


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("bigint")


_KEY = ["__domain", "__lang", "__source"]


def _place(epoch: Column, seed: int) -> Column:
    return F.xxhash64(F.lit(seed), epoch, F.col("__id"))


def _range(place: Column) -> Column:
    """High bits of a hash, in the order of the signed value."""
    return F.shiftright(place, 64 - _RANGES)


def _selected(docs: DataFrame, plan: Plan, text: str = "text", doc_id: str = "doc_id", lang: str = "lang", source: str = "source") -> DataFrame:
    """row (struct of all columns), the leaf and ``__epoch``.

    A leaf's border is a pair: the hash range that holds it, and the last hash inside that range that still fits, null
    where not even the first does.  Ranges before it are in as a whole, so no arithmetic is done on hashes.
    """
    spark = docs.sparkSession
    keyed = docs.select(F.struct("*").alias("row"), *_leaf(plan, lang, source), F.col(doc_id).cast("bigint").alias("__doc"), F.col(text).cast("string").alias("__text"))
    keyed = keyed.select("row", *(F.col(k) for k in _KEY), F.col("__doc").alias("__id"), "__text")
    slim = cut_lineage(keyed.select(*_KEY, "__id", word_count(F.col("__text")).alias("__tokens")))
    rows = slim.groupBy(*_KEY).agg(F.sum("__tokens").alias("t")).limit(MAX_LEAVES + 1).collect()
    if len(rows) > MAX_LEAVES:
        raise ValueError(f"over {MAX_LEAVES} leaves; give coarser sources")
    tokens = {tuple(r[k] for k in _KEY): r["t"] for r in rows}
    budget = budgets(tokens, plan)
    shape = "__domain string, __lang string, __source string, __full bigint, __rest bigint"
    goal = spark.createDataFrame([(*k, b // tokens[k], b % tokens[k]) for k, b in budget.items() if tokens[k]], shape)

    placed = slim.join(F.broadcast(goal), _KEY).where("__rest > 0").withColumn("__at", _place(F.col("__full"), plan.seed))
    ranges = placed.groupBy(*_KEY, _range(F.col("__at")).alias("r")).agg(F.sum("__tokens").alias("t"), F.first("__rest").alias("__rest"))
    upto = ranges.withColumn("before", F.sum("t").over(Window.partitionBy(*_KEY).orderBy("r")) - F.col("t"))
    border = upto.where("before <= __rest and before + t > __rest").groupBy(*_KEY).agg(F.min(F.struct("r", "before")).alias("b"))
    border = border.select(*_KEY, "b.r", "b.before")
    inside = placed.join(F.broadcast(border), _KEY).where(_range(F.col("__at")) == F.col("r"))
    inside = inside.groupBy(*_KEY, "__at", "__rest", "r", "before").agg(F.sum("__tokens").alias("__tokens"))
    run = F.sum("__tokens").over(Window.partitionBy(*_KEY, "r").orderBy("__at")) + F.col("before")
    limit = inside.withColumn("run", run).groupBy(*_KEY, F.col("r").alias("__range")).agg(F.max(F.when(F.col("run") <= F.col("__rest"), F.col("__at"))).alias("__last"))
    goal = spark.createDataFrame(goal.join(F.broadcast(limit), _KEY, "left").collect(), shape + ", __range bigint, __last bigint")

    met = keyed.drop("__text").join(F.broadcast(goal), _KEY).withColumn("__at", _place(F.col("__full"), plan.seed))
    inside = (_range(F.col("__at")) < F.col("__range")) | ((_range(F.col("__at")) == F.col("__range")) & (F.col("__at") <= F.col("__last")))
    more = (F.col("__rest") > 0) & F.coalesce(inside, F.lit(False))
    times = F.col("__full") + F.when(more, 1).otherwise(0)
    epochs = F.when(times > 0, F.sequence(F.lit(0).cast("bigint"), times - 1)).otherwise(F.array().cast("array<bigint>"))
    return met.select("row", *_KEY, F.explode(epochs).alias("__epoch"))


def select(docs: DataFrame, plan: Plan, **columns) -> DataFrame:
    """The rows of ``docs``, all columns, plus ``__domain``, ``__lang``, ``__source`` and ``__epoch``; a document is
    repeated once for each epoch that selects it."""
    return _selected(docs, plan, **columns).select("row.*", *_KEY, "__epoch")


def keep_mixed(docs: DataFrame, plan: Plan, **columns) -> DataFrame:
    """The rows of ``docs``, their own columns only, whatever their names."""
    return _selected(docs, plan, **columns).select("row.*")


#: Production weights of the given corpus: twenty sources in three domains, languages as they are wanted in training.
PRODUCTION = Plan(
    domain_of={"src0": "crawl"} | {f"src{i}": "reference" for i in range(1, 10)} | {f"src{i}": "community" for i in range(10, 20)},
    domains={"crawl": 0.30, "reference": 0.40, "community": 0.28, "other": 0.02},
    langs={"en": 0.60, "de": 0.15, "fr": 0.15, "es": 0.10, "unknown": 0.01},
)

#: The same weights for a budget of as many tokens as the corpus has, small leaves given up to eight times.
REPEATED = replace(PRODUCTION, share=1.0, max_epochs=8)
