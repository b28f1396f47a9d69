from pyspark.sql import functions as F

from treematch import workloads as w
from treematch.functions import sql
from treematch.plans.pattern import parse_twig, path
from treematch.plans.planner import match
from treematch.sources import shred, store

SMALL = "/root/testdata/sf0.001"


def test_store_pages_and_pruning(spark, tmp_path):
    nodes = shred.event_chains(w.table(spark, SMALL, "events"))
    where = str(tmp_path / "store")
    store.write_store(nodes, where, rows_per_page=16)
    p = path("signup", "view", "purchase")
    kept = store.read_labels(spark, where, p.names)
    assert kept.select("label").distinct().count() == 3
    pages = store.synopsis(kept)
    alive = store.prune_pages(pages, p)
    assert alive.count() <= pages.select("label", "page").distinct().count()
    read = store.read_pages(kept, alive)
    assert match(read, p, "twig_sweep").count() == match(nodes, p, "path_sweep").count()
    assert store.upper_level(pages, 4).agg(F.sum("n")).first()[0] == kept.count()


def test_matching_from_sql(spark):
    sql.register(spark)
    w.heap(spark, SMALL).createOrReplaceTempView("heap_nodes")
    got = spark.sql("SELECT * FROM twig_match(TABLE(SELECT * FROM heap_nodes) PARTITION BY doc_id ORDER BY (left), '//A1//A2[.//A3]//A4')")
    assert got.count() == match(w.heap(spark, SMALL), parse_twig("//A1//A2[.//A3]//A4"), "twig_sweep").count()
    assert [tuple(r) for r in spark.sql("SELECT a.* FROM range(13, 14), LATERAL ancestors(id, 2) a").collect()] == [(6, 1), (2, 2), (0, 3)]


def test_serialized_answers(spark):
    pages = spark.createDataFrame([(1, "<div><p>one <b>two</b></p><p>three</p></div>")], "page_id bigint, html string")
    nodes = shred.html_nodes(pages)
    out = store.serialize(nodes, match(nodes, parse_twig("//p[b]")), "p").collect()
    assert [r.xml for r in out] == ["<p> one <b> two </b> </p>"]


def test_folded_values_give_the_same_elements(spark):
    rows = [(1, 1, 12, 1, "a", "element", "x y"), (1, 2, 5, 2, "c", "element", "x"), (1, 3, 3, 3, "#word", "word", "x"), (1, 6, 9, 2, "c", "element", "z"), (1, 7, 7, 3, "#word", "word", "z")]
    from treematch.model import as_nodes

    nodes = as_nodes(spark.createDataFrame(rows, "doc_id bigint, left bigint, right bigint, level int, label string, kind string, value string"))
    p = parse_twig("//a[c='x']")
    pick = lambda q: sorted(tuple(r) for r in match(nodes, q).select("a", "c").collect())
    assert pick(p) == pick(p.fold_values()) == [(1, 2)]


def test_generated_source_equals_its_codes(spark):
    from treematch.model import as_nodes, validate_nodes
    from treematch.sources import random_source

    random_source.register(spark)
    t = spark.read.format("tree_random").options(nodes=500, fanout=3, partitions=3).load()
    assert t.count() == 500 and validate_nodes(as_nodes(t)).count() == 0
    want = shred.heap_tree(spark.range(500), "id", 3, F.lit("x")).select("ref", "left", "right", "level")
    assert t.select("ref", "left", "right", "level").exceptAll(want).count() == 0
