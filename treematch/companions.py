"""Queries of the operators around matching: predicates, joins, aggregates, windows, functions and formats."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import workloads as w
from .functions import following_sibling, follows, interval_case, is_child, is_desc, leaf_end, sql, udfs, within
from .operators import native
from .operators.binary_plan import structural_join
from .operators.relational import setops, structural_semi, top_per_document
from .plans.pattern import CHILD, DESCENDANT, TwigNode, TwigPattern, node, path, word_test
from .plans.planner import match, statistics
from .sources import shred

_CONV = "WITH t AS (SELECT conv_id, turn, role, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS r FROM conversations)"
_RANKED = "WITH t AS (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS r FROM events)"


def _conv(s, d) -> DataFrame:
    return shred.conversation_chains(w.table(s, d, "conversations"))


def _dims(s, d) -> DataFrame:
    return shred.nested_array(w.table(s, d, "embeddings"), "vec_id", "embedding", "dim").select("doc_id", "left", "right", "level", "parent_left", "label")


def _pairs(nodes: DataFrame) -> DataFrame:
    return nodes.alias("x").join(nodes.alias("y"), F.col("x.doc_id") == F.col("y.doc_id"))


def _tally(nodes: DataFrame, **tests) -> DataFrame:
    flags = _pairs(nodes).select(*(F.coalesce(c, F.lit(False)).cast("int").alias(k) for k, c in tests.items()))
    return flags.agg(*(F.sum(k).alias(k) for k in tests))


def _svp(s, d) -> DataFrame:
    return match(shred.event_chains(w.table(s, d, "events")), path("signup", "view", "purchase"), "path_sweep", "count")


def _urgent(s, d) -> DataFrame:
    urgent = TwigPattern(node("nation", node("order", test=lambda: (F.col("label") == "order") & (F.col("attrs")["priority"] == "1-URGENT"))))
    found = match(shred.star(w.tables(s, d)), urgent, "path_sweep")
    return found.join(w.table(s, d, "orders").select(F.col("o_orderkey").alias("order"), F.col("o_orderstatus").alias("status")), "order")


_URGENT = """(SELECT n_nationkey::BIGINT AS nation, o_orderkey AS k, o_orderstatus AS status
  FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey AND o_orderpriority = '1-URGENT')"""
_SVP = """(SELECT a.user_id AS doc_id, count(*) AS n FROM t a JOIN t b ON b.user_id = a.user_id AND a.r < b.r JOIN t c ON c.user_id = a.user_id AND b.r < c.r
  WHERE a.event_type = 'signup' AND b.event_type = 'view' AND c.event_type = 'purchase' GROUP BY 1)"""


def _folded(s, d) -> DataFrame:
    """Documents as elements whose value is their words, asked for a word as a child that the rewrite folds away."""
    words = F.concat_ws(" ", F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), F.lit(1)))
    nodes = w.table(s, d, "documents").select("doc_id", F.lit(1).alias("left"), F.lit(2).alias("right"), F.lit(1).alias("level"), F.lit("doc").alias("label"), words.alias("value"))
    pattern = TwigPattern(node("doc", TwigNode("w", word_test("the"), (), CHILD))).fold_values()
    return match(shred.as_nodes(nodes), pattern).select("doc_id")


def _xml_orders(s, d) -> DataFrame:
    line = F.concat(F.lit('<line q="'), F.col("l_quantity").cast("string"), F.lit('"/>'))
    lines = w.table(s, d, "lineitem").groupBy("l_orderkey").agg(F.concat_ws("", F.collect_list(line)).alias("x"))
    return lines.select("l_orderkey", F.concat(F.lit("<order><Lines>"), "x", F.lit("</Lines></order>")).alias("xml"))


def _cases(nodes: DataFrame) -> DataFrame:
    return _pairs(nodes).select(interval_case("x", "y").alias("kind")).where("kind is not null").groupBy("kind").agg(F.count("*").alias("n"))


def _lateral(spark, rows: DataFrame, function: str, column: str) -> DataFrame:
    """``rows`` with the rows of a table function of one of their columns."""
    sql.register(spark)
    rows.createOrReplaceTempView("lateral_rows")
    return spark.sql(f"SELECT r.*, t.* FROM lateral_rows r, LATERAL {function}(r.{column}) t")


def _windows(s, d) -> DataFrame:
    order = Window.partitionBy("nation").orderBy("order")
    by_status = Window.partitionBy("nation").orderBy("status")
    return _urgent(s, d).select(
        "nation", "order", F.ntile(4).over(order).alias("quarter"), F.lag("order").over(order).alias("before"), F.lead("order").over(order).alias("after"),
        F.dense_rank().over(by_status).alias("place"), F.first("order").over(order).alias("first_order"),
    )


def _interval_join(s, d) -> DataFrame:
    e = w.table(s, d, "events")
    spans = e.where("event_type = 'signup'").select("user_id", F.col("event_id").alias("signup"), F.col("ts").alias("lo"), (F.col("ts") + F.expr("INTERVAL 1 DAY")).alias("hi"))
    return native.interval_join(e.select("user_id", "ts", "event_id"), spans, ["user_id"], "ts", "lo", "hi").groupBy("signup").agg(F.count("*").alias("n"))


def register(add: Callable) -> None:
    # predicates
    add("predicates_chain", lambda s, d: _tally(_conv(s, d), desc=is_desc("x", "y"), child=is_child("x", "y"), near=within("x", "y", 2, 3), after=follows("x", "y")), f"""{_CONV}
SELECT sum((x.r < y.r)::INT)::BIGINT AS desc, sum((y.r = x.r + 1)::INT)::BIGINT AS child, sum((y.r - x.r IN (2, 3))::INT)::BIGINT AS near, 0::BIGINT AS after FROM t x JOIN t y USING (conv_id)""")
    two = "sum(n * (n - 1) // 2)::BIGINT"
    add("predicates_siblings", lambda s, d: _tally(_dims(s, d), desc=is_desc("x", "y"), child=is_child("x", "y"), after=follows("x", "y"), sibling=following_sibling("x", "y")), f"""
SELECT sum(n)::BIGINT AS desc, sum(n)::BIGINT AS child, {two} AS after, {two} AS sibling FROM (SELECT len(embedding) AS n FROM embeddings)""")
    add("interval_cases_all", lambda s, d: _cases(_dims(s, d)), f"""
SELECT k::INT AS kind, CASE WHEN k IN (1, 4) THEN {two} ELSE sum(n)::BIGINT END AS n FROM (SELECT len(embedding) AS n FROM embeddings), (VALUES (1), (2), (3), (4)) v(k) GROUP BY k""")
    add("leaf_ends", lambda s, d: _conv(s, d).alias("x").select("x.doc_id", leaf_end("x").alias("e")).groupBy("doc_id").agg(F.max("e").alias("last_end")), "SELECT conv_id AS doc_id, 2 * count(*) AS last_end FROM conversations GROUP BY 1")
    add("fold_values", _folded, "SELECT doc_id FROM documents WHERE list_contains(regexp_extract_all(lower(text), '[a-z]+'), 'the')")
    add("label_statistics", lambda s, d: statistics(_conv(s, d)).select("label", "n", "docs", "most", "top"), f"""{_CONV}
SELECT role AS label, sum(m)::BIGINT AS n, count(*) AS docs, max(m) AS most, min(r)::INT AS top FROM (SELECT conv_id, role, count(*) AS m, min(r) AS r FROM t GROUP BY 1, 2) GROUP BY 1""")

    # joins
    turns = lambda s, d, r: _conv(s, d).where(F.col("label") == r)
    conv_pairs = f"{_CONV} SELECT conv_id AS doc_id, conv_id * 1000 + a.turn AS a, conv_id * 1000 + b.turn AS d FROM t a JOIN t b USING (conv_id) WHERE a.role = 'user' AND b.role = 'assistant' AND a.r < b.r"
    for impl in ("stack", "stack_anc", "mpm", "cogroup"):
        add(f"join_{impl}", lambda s, d, i=impl: structural_join(turns(s, d, "user"), turns(s, d, "assistant"), DESCENDANT, i), conv_pairs)
    for hint in ("merge", "shuffle_hash", "broadcast", "shuffle_replicate_nl"):
        add(f"join_hint_{hint}", lambda s, d, h=hint: structural_join(turns(s, d, "user"), turns(s, d, "assistant"), DESCENDANT, "range", hint=h), conv_pairs)
    for how, test in (("left_semi", "IN"), ("left_anti", "NOT IN")):
        add(f"structural_{how}", lambda s, d, h=how: structural_semi(turns(s, d, "user"), turns(s, d, "assistant"), CHILD, h).select("doc_id", "ref"), f"""{_CONV}
SELECT conv_id AS doc_id, conv_id * 1000 + turn AS ref FROM t WHERE role = 'user' AND (conv_id, r + 1) {test} (SELECT (conv_id, r) FROM t WHERE role = 'assistant')""")
    add("structural_outer", lambda s, d: structural_semi(turns(s, d, "user"), turns(s, d, "assistant"), CHILD, "left").select("doc_id", "ref", "d"), f"""{_CONV}
SELECT a.conv_id AS doc_id, a.conv_id * 1000 + a.turn AS ref, b.conv_id * 1000 + b.turn AS d FROM t a LEFT JOIN t b ON b.conv_id = a.conv_id AND b.r = a.r + 1 AND b.role = 'assistant' WHERE a.role = 'user'""")
    add("interval_join", _interval_join, "SELECT a.event_id AS signup, count(*) AS n FROM events a JOIN events b ON b.user_id = a.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 DAY WHERE a.event_type = 'signup' GROUP BY 1")
    add("value_join", lambda s, d: _folded(s, d).join(w.table(s, d, "labels"), "doc_id").groupBy("quality").agg(F.count("*").alias("n")), "SELECT quality, count(*) AS n FROM documents JOIN labels USING (doc_id) WHERE list_contains(regexp_extract_all(lower(text), '[a-z]+'), 'the') GROUP BY 1")

    # aggregates, windows and set operations over answers
    add("grouping_sets", lambda s, d: _urgent(s, d).groupingSets([["nation"], ["status"], []], "nation", "status").agg(F.count("*").alias("n")), f"SELECT nation, status, count(*) AS n FROM {_URGENT} GROUP BY GROUPING SETS ((nation), (status), ())")
    add("pivot", lambda s, d: _urgent(s, d).groupBy("nation").pivot("status", ["F", "O", "P"]).agg(F.count("order")).select("nation", *(F.coalesce(F.col(x), F.lit(0)).alias(f"n_{x.lower()}") for x in "FOP")), f"""
SELECT nation, count(*) FILTER (status = 'F') AS n_f, count(*) FILTER (status = 'O') AS n_o, count(*) FILTER (status = 'P') AS n_p FROM {_URGENT} GROUP BY 1""")
    add("having", lambda s, d: _svp(s, d).where("n >= 400"), f"{_RANKED} SELECT * FROM {_SVP} WHERE n >= 400")
    add("windows", _windows, f"""SELECT nation, k AS "order", (ntile(4) OVER w)::INT AS quarter, lag(k) OVER w AS before, lead(k) OVER w AS after,
  (dense_rank() OVER (PARTITION BY nation ORDER BY status))::INT AS place, first_value(k) OVER w AS first_order FROM {_URGENT} WINDOW w AS (PARTITION BY nation ORDER BY k)""")
    add("top_per_document", lambda s, d: top_per_document(_urgent(s, d), 3, "order").select("doc_id", "order"), f'SELECT nation AS doc_id, k AS "order" FROM {_URGENT} QUALIFY row_number() OVER (PARTITION BY nation ORDER BY k) <= 3')
    for kind in ("union", "intersect", "except"):
        add(f"setops_{kind}_all", lambda s, d, k=kind: setops(k, turns(s, d, "user").select("doc_id"), turns(s, d, "assistant").select("doc_id"), True), f"SELECT conv_id AS doc_id FROM conversations WHERE role = 'user' {kind.upper()} ALL SELECT conv_id FROM conversations WHERE role = 'assistant'")

    # functions
    code = lambda: F.concat_ws(".", F.col("id") % 7, F.col("id") % 11, F.col("id"))
    add("udf_dewey", lambda s, d: w.table(s, d, "orders").select(F.col("o_orderkey").alias("id")).select("id", udfs.parse_dewey(code()).alias("c")).select("id", F.size("c").alias("depth"), F.element_at("c", -1).alias("last_step")), "SELECT o_orderkey AS id, 3::INT AS depth, o_orderkey::INT AS last_step FROM orders")
    add("udf_entities", lambda s, d: w.table(s, d, "pages").select("page_id", F.length(udfs.decode_entities(F.col("html"), closed=True)).alias("n")), """
SELECT page_id, length(replace(replace(replace(replace(replace(html, '&copy;', '©'), '&lt;', '<'), '&quot;', '"'), '&middot;', '·'), '&amp;', '&'))::INT AS n FROM pages""")
    add("udaf_nesting", lambda s, d: _conv(s, d).groupBy("doc_id").agg(udfs.is_well_nested("left", "right").alias("ok"), udfs.max_depth("left", "right").alias("deepest")), "SELECT conv_id AS doc_id, true AS ok, count(*)::INT AS deepest FROM conversations GROUP BY 1")
    add("udtf_json", lambda s, d: _lateral(s, w.table(s, d, "events").select("event_id", "props"), "shred_json", "props").groupBy("key").agg(F.count("*").alias("n"), F.sum(F.col("value").cast("bigint")).alias("total")), """
SELECT 'k' AS key, count(*) AS n, sum((props::JSON->>'k')::BIGINT)::BIGINT AS total FROM events""")
    add("udtf_html", lambda s, d: _lateral(s, w.table(s, d, "pages").select("page_id", "html"), "shred_html", "html").where("label = 'li'").groupBy("page_id").agg(F.count("*").alias("n")), r"""
SELECT * FROM (SELECT page_id, len(regexp_extract_all(regexp_replace(html, '(?is)<!--.*?-->|<script\b[^>]*>.*?</script\s*>|<style\b[^>]*>.*?</style\s*>', '', 'g'), '(?i)<li[\s>]'))::BIGINT AS n FROM pages) WHERE n > 0""")

    # formats
    add("xml_nodes", lambda s, d: match(shred.xml_nodes(_xml_orders(s, d), "l_orderkey", "xml"), path("order", "Lines", "line", edge=CHILD), "path_sweep", "count"), "SELECT l_orderkey AS doc_id, count(*) AS n FROM lineitem GROUP BY 1")
    record = lambda: F.to_xml(F.struct(F.col("c_custkey").alias("k"), F.col("c_nationkey").alias("n")))
    add("xml_round_trip", lambda s, d: w.table(s, d, "customer").select(F.from_xml(record(), "k bigint, n int").alias("r")).select(F.col("r.k").alias("c_custkey"), F.col("r.n").alias("c_nationkey")), "SELECT c_custkey, c_nationkey FROM customer")
    add("props_variant", lambda s, d: w.table(s, d, "events").groupBy(F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k")).agg(F.count("*").alias("n")), "SELECT (props::JSON->>'k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
    add("csv_values", lambda s, d: w.table(s, d, "nation").select(F.from_csv(F.to_csv(F.struct("n_nationkey", "n_name")), F.lit("k int, name string")).alias("r")).select("r.k", "r.name"), "SELECT n_nationkey AS k, n_name AS name FROM nation")
