"""The node table: a row per tree node, with its region code (doc, left:right, level)."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType, MapType, StringType, StructField, StructType
from pyspark.sql.window import Window

NODE_SCHEMA = StructType(
    [
        StructField("doc_id", LongType(), False),
        StructField("left", LongType(), False),
        StructField("right", LongType(), False),
        StructField("level", IntegerType(), False),
        StructField("label", StringType(), False),
        StructField("kind", StringType()),
        StructField("value", StringType()),
        StructField("attrs", MapType(StringType(), StringType())),
        StructField("parent_left", LongType()),
        StructField("ordinal", IntegerType()),
        StructField("ref", LongType()),
        StructField("anc", ArrayType(LongType())),
    ]
)


def as_nodes(df: DataFrame) -> DataFrame:
    """``df`` with every column of NODE_SCHEMA; what it lacks is null, and ``ref``, the node's name in answers, is its
    left code unless given."""
    have = set(df.columns)
    out = []
    for f in NODE_SCHEMA:
        if f.name in have:
            c = F.col(f.name).cast(f.dataType)
        elif f.name == "ref":
            c = F.col("left").cast("bigint")
        elif f.name == "kind":
            c = F.lit("element")
        else:
            c = F.lit(None).cast(f.dataType)
        out.append(c.alias(f.name))
    return df.select(*out)


def cut_lineage(df: DataFrame) -> DataFrame:
    """Checkpoint in the folder that spark.checkpoint.dir names; a temporary one only in local mode without it."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        named = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if named is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="treematch-checkpoint-"))
    return df.checkpoint(eager=True)


def validate_nodes(nodes: DataFrame) -> DataFrame:
    """Violations, one row each: (doc_id, left, problem).  Empty for a valid table.

    One window in document order sees everything: a node must end before the innermost open node does, which the running
    maximum of ends cannot show alone, so nesting is checked as 'the number of enclosing nodes is level - 1', counted as
    starts before minus ends before.
    """
    ticks = nodes.select("doc_id", F.explode(F.array(F.struct(F.col("left").alias("at"), F.lit(1).alias("d")), F.struct(F.col("right").alias("at"), F.lit(-1).alias("d")))).alias("t"), "left", "right", "level")
    order = Window.partitionBy("doc_id").orderBy("t.at", F.col("t.d").desc())
    depth = F.sum("t.d").over(order.rowsBetween(Window.unboundedPreceding, 0))
    seen = ticks.withColumn("depth", depth).where("t.d = 1")
    w = Window.partitionBy("doc_id").orderBy("left")
    bad = (
        F.when(F.col("left") > F.col("right"), "left after right")
        .when(F.col("left") == F.lag("left").over(w), "left repeated")
        .when(F.col("depth") != F.col("level"), "level is not the nesting depth")
    )
    return seen.withColumn("problem", bad).where("problem is not null").select("doc_id", "left", "problem")
