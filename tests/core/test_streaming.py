from pyspark.sql import functions as F

from treematch import streaming
from treematch import workloads as w
from treematch.plans.pattern import parse_twig
from treematch.plans.planner import match
from treematch.sources import shred

SMALL = "/root/testdata/sf0.001"


def streamed(spark, df, tmp_path, name):
    where = str(tmp_path / name)
    df.repartition(2).write.parquet(where)
    return spark.readStream.schema(df.schema).parquet(where)


def result(spark, out, tmp_path, name, mode="append"):
    q = out.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp-{name}")).trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    return spark.table(name)


def events(spark):
    e = w.table(spark, SMALL, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    return e.where("user_id < 6")


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_windows_of_streams_equal_the_batch(spark, tmp_path):
    e = events(spark)
    s = streamed(spark, e, tmp_path, "in")
    for name, made, plain in (
        ("tumbling", streaming.windowed_counts(s), e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))),
        ("sliding", streaming.windowed_counts(s, "1 day", "6 hours"), e.groupBy(F.window("ts", "1 day", "6 hours").alias("w"), "event_type").agg(F.count("*").alias("n"))),
        ("sessions", streaming.session_counts(s), e.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"))),
    ):
        assert rows(result(spark, made, tmp_path, name, "complete")) == rows(plain), name


def test_joins_and_replays_of_streams(spark, tmp_path):
    e = events(spark)
    s = streamed(spark, e.union(e), tmp_path, "twice")
    assert rows(result(spark, streaming.without_replays(s, delay="400 days"), tmp_path, "once")) == rows(e)
    t = streamed(spark, e, tmp_path, "one")
    a, b = t.where("event_type = 'signup'"), t.where("event_type = 'view'")
    got = rows(result(spark, streaming.paired_within(a, b, within="12 hours"), tmp_path, "pairs"))
    x, y = e.where("event_type = 'signup'").alias("x"), e.where("event_type = 'view'").alias("y")
    near = (F.col("x.user_id") == F.col("y.user_id")) & (F.col("y.ts") > F.col("x.ts")) & (F.col("y.ts") <= F.col("x.ts") + F.expr("INTERVAL 12 hours"))
    assert got == rows(x.join(y, near).select("x.user_id", "x.event_id", "y.event_id")) and got
    names = spark.createDataFrame([(i, f"u{i}") for i in range(3)], "user_id bigint, name string")
    assert result(spark, streaming.with_static(t, names, "user_id"), tmp_path, "static").count() == e.join(names, "user_id").count()


def test_arriving_documents_are_matched_whole(spark, tmp_path):
    pages = w.table(spark, SMALL, "pages").select("page_id", "html")
    s, out = streamed(spark, pages, tmp_path, "pages"), str(tmp_path / "answers")
    q = streaming.match_arriving_documents(s, shred.html_nodes, parse_twig("//article//p"), lambda found, _: found.write.mode("append").parquet(out), str(tmp_path / "cp"))
    q = q.trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    assert rows(spark.read.parquet(out).select("doc_id", "article", "p")) == rows(match(shred.html_nodes(pages), parse_twig("//article//p")).select("doc_id", "article", "p"))
