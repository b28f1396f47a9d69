import re

import duckdb
import pytest
from pyspark.sql import functions as F

from treematch import workloads as w
from treematch.functions import following_sibling, follows, interval_case, is_child, is_desc, udfs
from treematch.model import validate_nodes
from treematch.operators import native
from treematch.operators.run import segmented, streams
from treematch.operators.segments import branch_solutions
from treematch.plans.pattern import CHILD, parse_twig, path
from treematch.plans.planner import CAN, choose, match, order_edges, statistics
from treematch.sources import shred
from treematch.streaming import match_event_chains

SMALL, MIDDLE = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def rows(df):
    cols = sorted(df.columns)
    return sorted(map(tuple, df.select(*cols).collect()), key=repr)


def test_shredded_tables_are_valid(spark):
    t = w.tables(spark, SMALL)
    for nodes in (w.heap(spark, SMALL), w.heap(spark, SMALL, 3), shred.conversation_chains(w.table(spark, SMALL, "conversations")), shred.section_nodes(t["documents"].limit(40)), shred.html_nodes(w.table(spark, SMALL, "pages").limit(30)), shred.html_nodes(w.table(spark, SMALL, "pages").limit(30), "html_repair"), shred.star(t)):
        assert validate_nodes(nodes).count() == 0
    bad = spark.createDataFrame([(1, 1, 10, 1), (1, 2, 12, 3)], "doc_id bigint, left bigint, right bigint, level int")
    assert validate_nodes(bad).count() > 0


def test_edge_tree_gives_the_same_codes_as_the_heap(spark):
    o = w.table(spark, SMALL, "orders").where("o_orderkey < 200")
    e = o.select(F.lit(0).alias("doc_id"), F.col("o_orderkey").alias("id"), F.when(F.col("o_orderkey") > 0, F.floor((F.col("o_orderkey") - 1) / 2)).alias("parent"), F.col("o_orderkey").alias("ord"), F.lit("x").alias("label"))
    pick = ("ref", "left", "right", "level")
    assert rows(shred.edge_tree(e).select(*pick)) == rows(shred.heap_tree(o, "o_orderkey", 2, F.lit("x")).select(*pick))


def test_every_method_agrees_on_a_path(spark):
    nodes = w.heap(spark, SMALL, anc=True)
    p = w.labels_path(3)
    want = rows(match(nodes, p, "brute"))
    assert len(want) == 227
    for method, options in (("path_sweep", {}), ("path_sweep", {"fanout": 4}), ("path_sweep", {"segments": 5}), ("path_mpm", {}), ("path_mpm_naive", {}), ("twig_sweep", {}), ("twig_by_paths", {}), ("native", {}), ("binary", {}), ("binary", {"impl": "range"})):
        assert rows(match(nodes, p, method, **options)) == want, (method, options)


@pytest.mark.parametrize("fraction,answers,partials", [(0.24, 60, (830, 407)), (0.08, 0, (825, 383))])
def test_two_branch_twig(spark, fraction, answers, partials):
    nodes = w.three_subtrees(spark, MIDDLE, "a", fraction)
    assert match(nodes, w.TWIG_A, "twig_sweep").count() == answers
    got = {r.branch: r.n for r in match(nodes, w.TWIG_A, "twig_by_paths", "branches").groupBy("branch").agg(F.count("*").alias("n")).collect()}
    assert (got[0], got[1]) == partials
    stats = {r.counter: r.value for r in match(nodes, w.TWIG_A, "twig_sweep", "stats").collect()}
    assert stats["useless"] == 0 and stats["answers"] == answers and stats["branch_solutions"] < sum(partials) / 5 and stats["elements_read"] <= stats["input"]


def test_three_branch_twig_has_no_partial_answers(spark):
    nodes = w.three_subtrees(spark, MIDDLE, "b")
    stats = {r.counter: r.value for r in match(nodes, w.TWIG_B, "twig_sweep", "stats").collect()}
    assert stats["answers"] == 0 and stats["branch_solutions"] == 0
    paths = {r.counter: r.value for r in match(nodes, w.TWIG_B, "twig_by_paths", "stats").collect()}
    assert paths["branch_solutions"] == 1909 + 1514 + 2360 and paths["merged_rows"] == 405_090


def test_reads_order(spark):
    nodes = w.heap(spark, MIDDLE, 2, 10)
    reads = {m: {r.counter: r.value for r in match(nodes, w.labels_path(5), m, "stats").collect()} for m in ("path_sweep", "path_mpm", "path_mpm_naive")}
    assert reads["path_sweep"]["elements_read"] <= reads["path_sweep"]["input"]
    assert reads["path_mpm_naive"]["elements_read"] > reads["path_mpm"]["elements_read"] > reads["path_sweep"]["elements_read"]


def test_reduction_leaves_exactly_the_nodes_of_answers(spark):
    nodes = w.heap(spark, SMALL, anc=True)
    p = w.labels_path(3)
    want = {(q, r[0]) for q, name in enumerate(p.names) for r in match(nodes, p, "brute").select(name).distinct().collect()}
    left = native.window_reduce(nodes, p).select("ref", "qmask").collect()
    assert {(q, r.ref) for r in left for q in range(3) if r.qmask >> q & 1} == want


def test_one_exchange_and_no_nested_loop(spark):
    plan = match(w.heap(spark, SMALL), w.labels_path(4), "path_sweep")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "NestedLoop" not in plan and "Cartesian" not in plan
    reduced = native.window_reduce(w.heap(spark, SMALL), w.labels_path(4))._jdf.queryExecution().executedPlan().toString()
    assert reduced.count("Exchange") == 1 and reduced.count("Sort [") == 2


def test_segments_replicate_only_spine_nodes(spark):
    tagged = streams(w.heap(spark, MIDDLE), w.labels_path(4))
    cut = segmented(tagged, w.labels_path(4).shape(), 8)
    assert tagged.count() <= cut.count() <= tagged.count() + 7 * 14


def test_predicates_and_cases(spark):
    n = spark.createDataFrame([(1, 1, 10, 1, None), (1, 2, 5, 2, 1), (1, 3, 4, 3, 2), (1, 6, 9, 2, 1), (2, 2, 5, 2, 1)], "doc_id bigint, left bigint, right bigint, level int, parent_left bigint")
    both = n.alias("x").crossJoin(n.alias("y"))
    count = lambda c: both.where(c).count()
    assert (count(is_desc("x", "y")), count(is_child("x", "y")), count(follows("x", "y")), count(following_sibling("x", "y"))) == (4, 3, 2, 1)
    cases = both.where("y.left = 3 and y.doc_id = 1").orderBy("x.left").select(interval_case("x", "y").alias("c")).where("c is not null").collect()
    assert [r.c for r in cases] == [2, 2, 4]


def test_markup_counts(spark):
    pages = w.table(spark, MIDDLE, "pages")
    nodes = shred.html_nodes(pages)
    assert nodes.where("kind = 'element'").count() == 8832
    assert match(nodes, path("p", w.node("p2", test=lambda: F.col("label") == "p")), "path_sweep").count() == 4047


def test_chain_and_star_counts(spark):
    q, _ = w.registry()
    assert q["conv_uau_path_sweep"](spark, MIDDLE).count() == 444 and q["conv_uau_pc_path_sweep"](spark, MIDDLE).count() == 179
    assert q["events_svp_count"](spark, MIDDLE).agg(F.sum("n")).first()[0] == 57_617
    assert q["star_path_path_sweep"](spark, MIDDLE).agg(F.sum("n")).first()[0] == 135
    assert q["star_twig_twig_sweep"](spark, MIDDLE).count() == 195


def test_catalog_and_coauthor_counts(spark):
    q, _ = w.registry()
    assert [q[f"catalog_word_{i}"](spark, MIDDLE).count() for i in (0, 1)] == [289, 158]
    assert [q[f"catalog_twig_{i}"](spark, MIDDLE).count() for i in (0, 3)] == [61, 5]
    assert [q[f"coauthor_d{k}"](spark, MIDDLE).count() for k in (0, 1, 2)] == [0, 1126, 2915]


def test_planner_rules():
    assert choose(w.labels_path(3)) == "path_sweep" and choose(w.TWIG_A) == "twig_sweep" and choose(w.TWIG_A, None, True, 5.0) == "native"
    tree = order_edges(w.labels_path(4), {"A1": 9, "A2": 1, "A3": 5, "A4": 2})
    assert tree.nodes() == frozenset(range(4))
    assert len(w.bp.all_join_orders(w.labels_path(6))) == 42
    assert path("A", "B", edge=CHILD).shape().hi == (1 << 20, 1)


def test_streaming_counts_equal_the_batch(spark, tmp_path):
    events = w.table(spark, SMALL, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")
    src = tmp_path / "in"
    events.repartition(1).write.parquet(str(src))
    stream = spark.readStream.schema(events.schema).parquet(str(src))
    out = match_event_chains(stream, ["signup", "view", "purchase"]).writeStream.format("memory").queryName("svp").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    assert out.awaitTermination(120)
    got = {r.key: r.n for r in spark.sql("select key, sum(n) as n from svp group by key").collect()}
    q, _ = w.registry()
    assert got == {r.doc_id: r.n for r in q["events_svp_count"](spark, SMALL).collect()}


def test_every_word_of_a_long_line_is_a_node(spark):
    text = " ".join(["other"] * 1500 + ["the"]) + "\nthe end " + "so " * 30 + "the"
    docs = spark.createDataFrame([(1, text)], "doc_id bigint, text string")
    nodes = shred.section_nodes(docs)
    words = nodes.where("kind = 'word'").select("ref", "value").collect()
    assert len(words) == 1501 + 33 and nodes.select("ref").distinct().count() == nodes.count() and validate_nodes(nodes).count() == 0
    want = [2002, 2034, (1 << 42) + 1000 + 502]
    assert sorted(r.w for r in match(nodes, w.anywhere("the"), "path_sweep").collect()) == want == sorted(r.ref for r in words if r.value == "the")


def test_navigation_and_edge_trees_have_no_depth_limit(spark):
    e = spark.range(67).select(F.lit(0).alias("doc_id"), "id", F.when(F.col("id") > 0, F.col("id") - 1).alias("parent"), F.lit(0).alias("ord"), F.lit("b").alias("label"))
    assert shred.edge_tree(e).agg(F.count("*"), F.max("level"), F.max("right")).first()[:] == (67, 67, 134)
    c = shred.chain(e.where("id < 20"), ["doc_id"], ["id"], F.when(F.col("id").isin(0, 19), "a").otherwise("b"), F.col("id"))
    assert rows(match(c, path("a", w.node("a2", test=lambda: F.col("label") == "a")), "navigate")) == [(0, 19, 0)]
    assert w.registry()[0]["heap_path_4_navigate"](spark, SMALL).count() == 86


def test_streaming_takes_events_out_of_order_across_batches(spark, tmp_path):
    at = lambda i, hour, name: (i, f"2024-01-01 {hour:02}:00:00", 1, name)
    batches = [[at(1, 1, "signup"), at(4, 10, "purchase")], [at(3, 8, "view"), at(5, 12, "purchase")], [at(2, 2, "signup")], [(6, "2024-01-09 00:00:00", 1, "view")], [at(7, 3, "view"), (8, "2024-01-10 00:00:00", 1, "purchase")], [at(9, 4, "view"), (10, "2024-01-10 01:00:00", 1, "purchase")]]
    src, schema = tmp_path / "in", "event_id long, ts timestamp, user_id long, event_type string"
    src.mkdir()
    stream = spark.readStream.schema(schema).parquet(str(src))
    q = match_event_chains(stream, ["signup", "view", "purchase"]).writeStream.format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "cp")).start()
    for i, b in enumerate(batches):
        made = spark.createDataFrame(b, "event_id long, ts string, user_id long, event_type string").withColumn("ts", F.col("ts").cast("timestamp"))
        made.coalesce(1).write.parquet(str(tmp_path / f"b{i}"))
        part = next((tmp_path / f"b{i}").glob("part-*"))
        part.rename(src / f"{i}.parquet")
        q.processAllAvailable()
    q.stop()
    got = {str(r.t): (r.n, r.late) for r in spark.sql("select t, sum(n) as n, max(late) as late from late group by t").collect()}
    assert got == {"2024-01-01 10:00:00": (2, 0), "2024-01-01 12:00:00": (2, 0), "2024-01-10 00:00:00": (4, 1), "2024-01-10 01:00:00": (4, 2)}


def test_segmented_twigs_equal_the_kernel_and_hold_no_whole_document(spark):
    for kind, pattern, fraction in (("a", w.TWIG_A, 0.24), ("b", w.TWIG_B, None)):
        nodes = w.three_subtrees(spark, MIDDLE, kind, fraction)
        for p in (pattern, pattern.with_gaps(1, 3)):
            for n in (3, 16):
                assert rows(match(nodes, p, "twig_sweep", segments=n)) == rows(match(nodes, p, "twig_sweep"))
    nodes = w.heap(spark, SMALL, first=300)
    for text in ("//A1[.//A2][.//A3]//A4", "//A1[A2][.//A3//A4]", "//A1[.//A1]//A2", "//A1//A2"):
        p = parse_twig(text)
        assert rows(match(nodes, p, "twig_sweep", segments=5)) == rows(match(nodes, p, "twig_sweep"))
    keys = [x for x in plan_of(branch_solutions(nodes, w.TWIG_A, 8)) if "Exchange hashpartitioning(" in x]
    by_document = [x for x in keys if re.search(r"hashpartitioning\(doc_id#\d+L, \d+\)", x)]
    assert len(by_document) <= 2  # partial bounds of a document, and its spine
    assert not any("Window" in x for x in plan_of(branch_solutions(nodes, w.TWIG_A, 8)))


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString().splitlines()


def test_match_gives_or_refuses_every_output(spark):
    nodes = w.heap(spark, SMALL, anc=True).cache()
    p, t = w.labels_path(3), parse_twig("//A1[.//A2]//A3")
    for pattern in (p, t):
        want = match(nodes, pattern, "brute").count()
        for method, outputs in CAN.items():
            if method.startswith("path") and pattern is t:
                continue
            for output in ("tuples", "count", "exists", "stats", "branches", "reduced"):
                if output not in outputs and not (method, output) == ("window_reduce", "tuples"):
                    with pytest.raises(ValueError):
                        match(nodes, pattern, method, output)
                elif output == "tuples" and method != "window_reduce":
                    assert match(nodes, pattern, method, output).count() == want
                elif output in ("count", "exists"):
                    assert [r.n for r in match(nodes, pattern, method, output).collect()] == [want if output == "count" else 1]
    for output, n in (("count", match(nodes, p, "brute").count()), ("exists", 1)):
        assert [r.n for r in match(nodes, p, "path_sweep", output, segments=4).collect()] == [n]
        assert [r.n for r in match(nodes, p, "auto", output, statistics=statistics(nodes), rows_per_task=100).collect()] == [n]
    for method, options in (("path_mpm", {"segments": 4}), ("path_sweep", {"segments": 4, "order": "root_to_leaf"}), ("brute", {"fanout": 4}), ("binary", {"fanout": 4})):
        with pytest.raises(ValueError):
            match(nodes, p, method, **options)
    with pytest.raises(ValueError):
        match(nodes, p, "path_sweep", "stats", segments=4)
    special = parse_twig("//A1[optional(.//A2)]//A3")
    tuples = match(nodes, special)
    assert [r.n for r in match(nodes, special, output="count").collect()] == [tuples.count()]
    assert match(nodes, special, output="nodes:A1").count() == tuples.select("A1").distinct().count()
    assert rows(match(nodes, p, "binary", impl="stack_anc")) == rows(match(nodes, p, "brute")) == rows(match(nodes, p, "binary", statistics=statistics(nodes)))
    mixed = {r.counter: r.value for r in match(nodes, t, "twig_sweep", "stats", fanout=4, index=["A1"]).collect()}
    every = {r.counter: r.value for r in match(nodes, t, "twig_sweep", "stats", fanout=4).collect()}
    assert mixed["answers"] == every["answers"] and mixed.get("inner_slots", 0) < every["inner_slots"]
    nodes.unpersist()


def test_binary_plans_tell_nodes_of_one_ref_apart(spark):
    codes = [(1, 20, 1, "A", 9), (2, 5, 2, "B", 7), (3, 4, 3, "C", 1), (6, 9, 2, "B", 7), (7, 8, 3, "C", 2), (10, 13, 2, "B", 7), (11, 12, 3, "C", 2)]
    nodes = shred.as_nodes(spark.createDataFrame([(1, *c) for c in codes], "doc_id bigint, left bigint, right bigint, level int, label string, ref bigint"))
    want = [(9, 7, 1, 1), (9, 7, 2, 1), (9, 7, 2, 1)]
    for impl in ("stack", "stack_anc", "mpm", "range", "cogroup"):
        assert rows(match(nodes, path("A", "B", "C"), "binary", impl=impl)) == want, impl


def test_containment_joins_have_no_document_as_key(spark):
    n = 400_000  # A over n / 2 B, each over one C: joined by document alone, n * n / 4 pairs of B and C would be tried
    b = spark.range(n // 2).select((F.col("id") * 4 + 2).alias("left"), (F.col("id") * 4 + 5).alias("right"), F.lit(2).alias("level"), F.lit("B").alias("label"))
    nodes = b.union(b.select(F.col("left") + 1, F.col("right") - 1, F.lit(3), F.lit("C"))).union(spark.createDataFrame([(1, 2 * n + 2, 1, "A")], b.schema))
    nodes = shred.as_nodes(nodes.withColumn("doc_id", F.lit(0)))
    for method, options in (("brute", {}), ("binary", {"impl": "range"})):
        for p in (path("B", "C"), path("A", "C")):
            found = match(nodes, p, method, **options)
            assert found.count() == found.distinct().count() == n // 2
        assert any("__bin" in x for x in plan_of(match(nodes, path("B", "C"), method, **options)))


def against_sql(spark, folder, name):
    """Rows of a query and of its SQL over the parquet files of a folder."""
    q, o = w.registry()
    con = duckdb.connect()
    for f in folder.glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}{'/*.parquet' if f.is_dir() else ''}'")
    df, cur = q[name](spark, str(folder)), con.execute(o[name])
    names = [c[0] for c in cur.description]
    assert df.columns == names
    return sorted(map(tuple, df.collect()), key=repr), sorted(cur.fetchall(), key=repr)


def test_words_beyond_the_slice_of_the_sql(spark, tmp_path):
    texts = ["a b c\n" + " ".join(["word"] * 40), "", None, " ".join(["x"] * 25) + "\n" + " ".join(["y"] * 26)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got, want = against_sql(spark, tmp_path, "nodes_text")
    assert got == want and (0, "#word", 28, 4) in got
    got, want = against_sql(spark, tmp_path, "nodes_text_whole")
    assert got == want and (0, "#word", 43, 4) in got


def test_entities_without_a_semicolon(spark, tmp_path):
    html = ["a &amp; b &amp c", "&copy;&lt;&quot;&middot;", "&ampx; &am; &", None, "&amp;lt; &amp;amp;"]
    spark.createDataFrame(list(enumerate(html)), "page_id bigint, html string").write.parquet(f"{tmp_path}/pages.parquet")
    got, want = against_sql(spark, tmp_path, "udf_entities")
    assert got == want
    bare = spark.createDataFrame([("&amp &lt; &#65; &#x42 &nosuch;",)], "t string")
    assert bare.select(udfs.decode_entities(F.col("t"))).first()[0] == "& < A B &nosuch;"
    assert bare.select(udfs.decode_entities(F.col("t"), closed=True)).first()[0] == "&amp < A &#x42 &nosuch;"


def test_worked_queries_read_the_parts(spark, tmp_path):
    parts = [(7, "hot bolt", "LARGE", 20), (8, "large ring", "SMALL", 20), (9, "large bolt", "LARGE", 3), (10, None, "LARGE", None), (11, "hot", None, 20), (12, "hot bolt", "ECONOMY", 20)]
    spark.createDataFrame(parts, "p_partkey bigint, p_name string, p_type string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    found = {"title_path": [(7, 1), (9, 1), (10, 1)], "title_anywhere": [(10, 1), (7, 1), (8, 1), (9, 2)], "title_year": [(7, 1)], "title_author": [(7, 1)]}
    for name, rows_ in found.items():
        got, want = against_sql(spark, tmp_path, f"worked_{name}")
        assert sorted(got) == sorted(want) == sorted(rows_), name


def test_path_codes_of_the_orders(spark, tmp_path):
    spark.createDataFrame([(0,), (12,), (900_000,)], "o_orderkey bigint").write.parquet(f"{tmp_path}/orders.parquet")
    got, want = against_sql(spark, tmp_path, "udf_dewey")
    assert got == want == [(0, 3, 0), (12, 3, 12), (900000, 3, 900000)]


def test_native_twigs_reduce_once_and_spread_hot_keys(spark, monkeypatch):
    monkeypatch.setattr(native, "PAIRS", 4)  # nearly every A1 is hot then
    nodes = w.heap(spark, SMALL, anc=True)
    for text in ("//A1[.//A2]//A3", "//A1[.//A2[.//A3]//A4]//A5"):
        p = parse_twig(text)
        found = match(nodes, p, "native")
        assert rows(found) == rows(match(nodes, p, "twig_sweep")) and found.count() > 0
        assert not any("Window" in x or "Python" in x or "ArrowEval" in x for x in plan_of(found))


def test_attribute_steps(spark):
    pages = spark.createDataFrame([(1, '<html lang="en"><p id="a">x</p><p>y</p></html>'), (2, '<html lang="de"><p>x</p></html>'), (3, "<html><p>z</p></html>")], "page_id bigint, html string")
    nodes = shred.html_nodes(pages)
    count = lambda t: match(nodes, parse_twig(t)).count()
    assert (count("//html[@lang='en']//p"), count("//html[@lang]//p"), count("//p[@id='a']"), count("//p/@id")) == (2, 3, 1, 1)


def test_labels_are_computed_once_a_use(spark):
    """A pattern of labels is one look-up, so the label's expression stands in the filter and in the mask, not in each test."""
    from treematch.operators import run

    nodes = w.heap(spark, "/root/testdata/sf0.001", 2, 10)
    for pattern in (w.labels_path(8), parse_twig("//A1[.//A2]//A1")):
        tagged = streams(nodes, pattern)
        plan = tagged._jdf.queryExecution().optimizedPlan().toString()
        assert len(re.findall(r"element_at\(\[A1", plan)) <= 2
        bare = parse_twig("//A1").nodes()[0].test
        tests = [n.test() for n in pattern.nodes()]
        want = sum((F.when(t, 1 << q).otherwise(0) for q, t in enumerate(tests)), F.lit(0))
        assert bare.label == "A1" and nodes.where(want != run._masks(pattern)).count() == 0
    odd = spark.createDataFrame([("A1",), (None,), ("",), ("B",)], "label string").select(run._masks(parse_twig("//A1[.//A2]//A1")).alias("m"))
    assert [r.m for r in odd.collect()] == [5, 0, 0, 0]
    values = spark.createDataFrame([(v,) for v in (0, 9, 10, -3, None)], "v bigint").select(shred.modulo_label("v", 10).alias("l"))
    assert [r.l for r in values.collect()] == ["A1", "A10", "A1", "A-2", None]


def test_subtrees_of_large_ids(spark):
    def climb(x):
        while x > 3:
            x = (x - 1) // 3
        return x

    ids = [*range(200), *((3**h - 1) // 2 + d for h in range(2, 40) for d in (-1, 0, 1)), (1 << 63) - 1]
    got = spark.createDataFrame([(i,) for i in ids], "i bigint").select(w._top("i").alias("t")).collect()
    assert [r.t for r in got] == [climb(i) for i in ids]
