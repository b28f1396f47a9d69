"""The clustered node store and its synopsis of pages.

The store is Parquet, partitioned by a bucket of the label and sorted by (label, doc_id, left) inside files, so a query
node's stream is a partition plus row groups pruned by their statistics.  A page is a run of ``rows_per_page`` rows of
one label in one file; the synopsis has one row for every (label, page, document) with the least left and the greatest
right, and higher levels bound runs of pages in the same way.  Pages that cannot take part in an answer are dropped
before the nodes are read, by semi-joins between synopsis tables; the synopsis is a table and is never collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.pattern import TwigPattern

BUCKETS = 16


def _bucket(label):
    return F.pmod(F.xxhash64(label), F.lit(BUCKETS)).cast("int")


def write_store(nodes: DataFrame, where: str, rows_per_page: int = 100_000, mode: str = "errorifexists") -> None:
    """Range partitions by (bucket, label, doc_id, left) keep one task's rows contiguous; pages are numbered in them."""
    keyed = nodes.withColumn("bucket", _bucket(F.col("label")))
    dealt = keyed.repartitionByRange("bucket", "label", "doc_id", "left").sortWithinPartitions("bucket", "label", "doc_id", "left")
    numbered = dealt.withColumn("part", F.spark_partition_id()).withColumn("seq", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    paged = numbered.withColumn("page", F.concat_ws("-", F.col("part"), F.floor(F.col("seq") / rows_per_page))).drop("part", "seq")
    paged.write.mode(mode).partitionBy("bucket").parquet(where)


def read_labels(spark: SparkSession, where: str, labels: list[str]) -> DataFrame:
    """The nodes of some labels: partitions are pruned by bucket, row groups by label."""
    buckets = spark.createDataFrame([(x,) for x in labels], "label string").select(_bucket(F.col("label")).alias("b")).distinct().collect()
    return spark.read.parquet(where).where(F.col("bucket").isin([r.b for r in buckets]) & F.col("label").isin(labels))


def synopsis(store: DataFrame) -> DataFrame:
    """(label, page, doc_id, low, high, n)."""
    return store.groupBy("label", "page", "doc_id").agg(F.min("left").alias("low"), F.max("right").alias("high"), F.count("*").alias("n"))


def upper_level(level: DataFrame, fanout: int = 32) -> DataFrame:
    """Bounds of runs of ``fanout`` slots of one label and document: the next level of the index."""
    place = F.floor((F.row_number().over(Window.partitionBy("label", "doc_id").orderBy("low")) - 1) / fanout)
    return level.withColumn("run", place).groupBy("label", "doc_id", "run").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.sum("n").alias("n"))


def prune_pages(pages: DataFrame, pattern: TwigPattern, label_of: dict[str, str] | None = None) -> DataFrame:
    """(label, page) that may hold a node of an answer: for every edge, a page of the parent must overlap, in one
    document, a page of the child; bottom up, then top down."""
    shape = pattern.shape()
    label = lambda q: (label_of or {}).get(shape.names[q], shape.names[q])
    alive = [pages.where(F.col("label") == label(q)) for q in range(len(shape.names))]

    def meet(keep: DataFrame, other: DataFrame) -> DataFrame:
        o = other.select(F.col("doc_id").alias("__d"), F.col("low").alias("__low"), F.col("high").alias("__high"))
        inside = (F.col("low") < F.col("__high")) & (F.col("__low") < F.col("high"))
        return keep.join(o, (F.col("doc_id") == F.col("__d")) & inside, "left_semi")

    for q in reversed(range(1, len(alive))):
        alive[shape.parent[q]] = meet(alive[shape.parent[q]], alive[q])
    for q in range(1, len(alive)):
        alive[q] = meet(alive[q], alive[shape.parent[q]])
    out = alive[0]
    for a in alive[1:]:
        out = out.union(a)
    return out.select("label", "page").distinct()


def read_pages(store: DataFrame, surviving: DataFrame) -> DataFrame:
    """The nodes of surviving pages; the planner broadcasts the list only while it is small."""
    return store.join(surviving, ["label", "page"], "left_semi")


def serialize(nodes: DataFrame, answers: DataFrame, column: str) -> DataFrame:
    """(doc_id, left, xml): the markup of the subtree of each answer node in ``column`` (given by ref)."""
    top = answers.select("doc_id", F.col(column).alias("ref")).distinct().join(nodes.select("doc_id", "ref", F.col("left").alias("__l"), F.col("right").alias("__r")), ["doc_id", "ref"]).drop("ref")
    inside = nodes.where("kind in ('element', 'word')").join(top, "doc_id").where((F.col("left") >= F.col("__l")) & (F.col("right") <= F.col("__r")))
    opening = F.when(F.col("kind") == "word", F.col("value")).otherwise(F.concat(F.lit("<"), "label", F.lit(">")))
    ticks = F.when(F.col("kind") == "word", F.array(F.struct(F.col("left").alias("at"), opening.alias("s")))).otherwise(F.array(F.struct(F.col("left").alias("at"), opening.alias("s")), F.struct(F.col("right").alias("at"), F.concat(F.lit("</"), "label", F.lit(">")).alias("s"))))
    each = inside.select("doc_id", "__l", F.explode(ticks).alias("t"))
    made = each.groupBy("doc_id", "__l").agg(F.sort_array(F.collect_list("t")).alias("t"))
    return made.select("doc_id", F.col("__l").alias("left"), F.array_join(F.transform("t", lambda x: x.s), " ").alias("xml"))
