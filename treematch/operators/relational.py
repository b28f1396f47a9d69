"""Relational companions of answers: ranks, set operations, sampling-free tops, structural semi, anti and outer joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.pattern import Edge
from .binary_plan import structural_join


def with_rank(answers: DataFrame, by: str, tie: str, name: str = "place") -> DataFrame:
    """Global rank by a number, descending, without one task for all rows: distinct values are few, so their counts are
    ranked and joined back."""
    values = answers.groupBy(by).agg(F.count("*").alias("__m"))
    before = F.sum("__m").over(Window.orderBy(F.desc(by)).rowsBetween(Window.unboundedPreceding, -1))
    ranks = values.select(by, (F.coalesce(before, F.lit(0)) + 1).alias(name))
    return answers.join(ranks, by).select(*answers.columns, name)


def top_per_document(answers: DataFrame, k: int, *order: str) -> DataFrame:
    place = F.row_number().over(Window.partitionBy("doc_id").orderBy(*order))
    return answers.withColumn("__place", place).where(F.col("__place") <= k).drop("__place")


def setops(kind: str, a: DataFrame, b: DataFrame, all_rows: bool = False) -> DataFrame:
    """union, intersect or except of answers with the same columns; sets unless ``all_rows``."""
    if kind == "union":
        return a.union(b) if all_rows else a.union(b).distinct()
    if kind == "intersect":
        return a.intersectAll(b) if all_rows else a.intersect(b)
    return a.exceptAll(b) if all_rows else a.subtract(b)


def structural_semi(outer: DataFrame, inner: DataFrame, edge: Edge, how: str = "left_semi") -> DataFrame:
    """Rows of ``outer`` that have (left_semi) or lack (left_anti) a node of ``inner`` below them; ``left`` keeps all and
    adds the inner node's ref as ``d``."""
    pairs = structural_join(outer, inner, edge).withColumnRenamed("a", "ref")
    if how != "left":
        pairs = pairs.select("doc_id", "ref").distinct()
    return outer.join(pairs, ["doc_id", "ref"], how)
