"""What several operators share: words, Arrow helpers, lineage cuts and connected components.

A *word* is a maximal run of characters outside ``[\\x20\\x09-\\x0D]``.  ``bytes.split()`` splits on exactly these six
ASCII characters, so words are taken from the UTF-8 bytes.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BLANKS = " \t\n\x0b\x0c\r"
BLANK_BYTES = BLANKS.encode()
ASCII_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").split() if text else []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def batch_of(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) if not isinstance(c, pa.Array) else c for c, f in zip(columns, schema)], schema=schema)


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The folder that the cluster names in spark.checkpoint.dir; a temporary one only in local mode without it."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named is None and not context.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if named is None:
        named = tempfile.mkdtemp(prefix="treematch-checkpoint-")
        atexit.register(shutil.rmtree, named, True)
    context.setCheckpointDir(named)


def shared_folder(spark: SparkSession, kind: str) -> str:
    """A new folder name beside the checkpoints; it lives as long as they do."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{kind}-{uuid.uuid4().hex}"


def stored(df: DataFrame, kind: str = "stored") -> DataFrame:
    """``df`` written once as Parquet in the shared folder and read back: for wide or many rows, of which later steps
    read single columns.  Column names must differ."""
    where = shared_folder(df.sparkSession, kind)
    df.write.parquet(where)
    return df.sparkSession.read.schema(df.schema).parquet(where)


def written(df: DataFrame, where: str) -> DataFrame:
    """``stored`` at a folder of the caller's, packed more tightly."""
    df.write.option("compression", "zstd").parquet(where)
    return df.sparkSession.read.schema(df.schema).parquet(where)


def discard(spark: SparkSession, where: str) -> None:
    """Delete a folder that no later step reads."""
    path = spark._jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def cut_lineage(df: DataFrame) -> DataFrame:
    """Checkpoint in the shared folder, so that a lost executor costs no recomputation of all earlier rounds."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(id, component) of every id in ``edges(u, v)`` (bigint); component is the smallest id reachable.

    Alternating star contraction: the large star hangs every larger neighbour on the smallest one, the small star
    every smaller-or-equal neighbour.  A star's centre is found by a min() that combines before the shuffle, and met
    again by an equi-join that the adaptive planner splits when one centre is hot; no neighbour list is ever built.
    Null endpoints and loops are ignored.  Each round is cut by checkpoint().
    """
    e = edges.where(F.col("u") != F.col("v")).select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    e = cut_lineage(e.distinct())
    mark = _mark(e)
    if mark[0] == 0:
        return e.select(F.col("u").alias("id"), F.col("v").alias("component"))
    for _ in range(max_rounds):
        both = e.union(e.select("v", "u"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        e = both.join(least, "u").where("v > u and v > m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = e.distinct()
        least = e.groupBy("u").agg(F.min("v").alias("m"))
        e = e.join(least, "u").select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("x"))
        e = cut_lineage(e.select(F.col("x.v").alias("u"), F.col("x.m").alias("v")).where("u != v").distinct())
        new = _mark(e)
        if new == mark:
            stars = e.select(F.col("u").alias("id"), F.col("v").alias("component"))
            return stars.union(e.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
        mark = new
    raise RuntimeError("components did not settle")


def _mark(e: DataFrame) -> tuple:
    r = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    return r["n"], r["s"]
