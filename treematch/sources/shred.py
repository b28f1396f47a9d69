"""Shredders.  A node with preorder rank ``pre`` (from 1), level (from 1) and subtree size ``size`` gets
``left = 2 * pre - level`` and ``right = left + 2 * size - 1``; words are points with ``right = left``."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf
from pyspark.sql.window import Window

from ..model import as_nodes, cut_lineage

# ---------------------------------------------------------------- complete k-ary trees


def _heap_codes(n: int, k: int, with_anc: bool):
    starts = [0]  # the first id of every level; starts[h] is also how many nodes h whole levels of a subtree have
    while starts[-1] * k + 1 < n:
        starts.append(starts[-1] * k + 1)
    last, first = len(starts) - 1, np.array(starts, np.int64)
    width = np.array([k**h for h in range(len(starts))], np.int64)

    def size(ids: np.ndarray, level: np.ndarray, trees=1) -> np.ndarray:
        """Nodes below and in ``trees`` subtrees side by side, of which the first has its root at ``ids``: whole levels, and
        what the tree's last level has of them."""
        whole, wide = first[last - level], width[last - level]
        return trees * whole + np.clip(n - (ids * wide + whole), 0, trees * wide)

    def place(ids: np.ndarray):
        """Preorder places follow from those of the parents, of which every one is placed once."""
        level = np.searchsorted(first, ids, "right") - 1
        chain, at, deep = [], ids, level
        while deep.any():
            up, one, back = np.unique((np.maximum(at, 1) - 1) // k, return_index=True, return_inverse=True)
            chain.append((at, deep, up, back))
            at, deep = up, np.maximum(deep[one] - 1, 0)
        pre = np.ones(len(at), np.int64)
        for at, deep, up, back in reversed(chain):
            eldest = up[back] * k + 1
            pre = np.where(at > 0, pre[back] + 1 + size(eldest, np.maximum(deep, 1), np.maximum(at - eldest, 0)), 1)
        return 2 * pre - level - 1, level + 1

    def run(ids: pa.Array) -> pa.Array:
        i = np.asarray(ids).astype(np.int64)
        left, level = place(i)
        right = left + 2 * size(i, level - 1) - 1
        before = size((i - 1) // k * k + 1, np.maximum(level - 1, 1), (i - 1) % k)  # siblings to the left, with all below them
        parent = pa.array(left - 1 - 2 * before, mask=i == 0)
        anc = pa.ListArray.from_arrays(np.zeros(len(i) + 1, np.int32), pa.array([], pa.int64()))
        if with_anc:
            chains, at, chain = [[] for _ in i], i.copy(), []
            while (at > 0).any():
                live, at = at > 0, np.where(at > 0, (at - 1) // k, 0)
                chain.append((live, place(at)[0]))
            for live, lefts in reversed(chain):
                for j in np.flatnonzero(live):
                    chains[j].append(lefts[j])
            anc = pa.array(chains, pa.list_(pa.int64()))
        fields = [pa.array(left), pa.array(right), pa.array(level.astype(np.int32)), parent, anc]
        return pa.StructArray.from_arrays(fields, ["left", "right", "level", "parent_left", "anc"])

    return run


def heap_tree(rows: DataFrame, node_id: str, k: int, label: Column, with_anc: bool = False, keep: Column | None = None) -> DataFrame:
    """One complete k-ary tree: dense ids from 0, parent (id - 1) // k.  ``keep`` drops nodes after numbering, so codes
    have gaps; it should keep a node's parent wherever it keeps the node."""
    n = rows.agg(F.max(node_id)).first()[0]
    codes = arrow_udf(_heap_codes(0 if n is None else n + 1, k, with_anc), "left bigint, right bigint, level int, parent_left bigint, anc array<bigint>")
    src = rows if keep is None else rows.where(keep)
    out = src.select(F.lit(0).cast("bigint").alias("doc_id"), label.alias("label"), F.col(node_id).cast("bigint").alias("ref"), codes(F.col(node_id).cast("bigint")).alias("c"))
    out = out.select("doc_id", "label", "ref", "c.*")
    return as_nodes(out if with_anc else out.drop("anc"))


def modulo_label(value: str, m: int) -> Column:
    """A1..A<m>, looked up where the remainder is one; what a negative value gives is written out."""
    rest = F.col(value) % m
    known = F.element_at(F.array(*(F.lit(f"A{i}") for i in range(1, m + 1))), (rest + 1).cast("int"))
    return F.when(F.col(value) >= 0, known).otherwise(F.concat(F.lit("A"), (F.lit(1) + rest).cast("string")))


def random_tree(spark: SparkSession, n: int, k: int = 2, labels: int = 6, skew: float = 1.0, seed: int = 7, with_anc: bool = False) -> DataFrame:
    """A generated complete k-ary tree of n nodes; labels by an integer mix, with ``skew`` over 1 favouring A1."""
    u = F.pmod(F.xxhash64(F.lit(seed), F.col("id")), F.lit(1 << 20)) / float(1 << 20)
    label = F.concat(F.lit("A"), (F.floor(F.pow(u, skew) * labels) + 1).cast("string"))
    return heap_tree(spark.range(n), "id", k, label, with_anc)


# ---------------------------------------------------------------- chains


def chain(rows: DataFrame, doc: list[str], order: list[str], label: Column, ref: Column, value: Column | None = None, doc_id: Column | None = None) -> DataFrame:
    """Every row nested in the row before it, per document.  Codes are closed forms of the rank and the count."""
    by = Window.partitionBy(*doc)
    t = F.row_number().over(by.orderBy(*order)).cast("bigint")
    n = F.count("*").over(by)
    out = rows.select((doc_id if doc_id is not None else F.col(doc[0])).cast("bigint").alias("doc_id"), label.alias("label"), ref.cast("bigint").alias("ref"), (value if value is not None else F.lit(None).cast("string")).alias("value"), t.alias("t"), n.alias("n"))
    return as_nodes(
        out.select("doc_id", "label", "ref", "value", F.col("t").alias("left"), (2 * F.col("n") - F.col("t") + 1).alias("right"), F.col("t").cast("int").alias("level"), F.when(F.col("t") > 1, F.col("t") - 1).alias("parent_left"), F.when(F.col("t") > 1, F.sequence(F.lit(1).cast("bigint"), F.col("t") - 1)).otherwise(F.array().cast("array<bigint>")).alias("anc"))
    )


def conversation_chains(conversations: DataFrame) -> DataFrame:
    """label = role; ref = conv_id * 1000 + turn."""
    return chain(conversations, ["conv_id"], ["turn"], F.col("role"), F.col("conv_id") * 1000 + F.col("turn"), F.col("text"))


def event_chains(events: DataFrame, gap_hours: int | None = None) -> DataFrame:
    """label = event_type; a user's events, or the sessions that a gap of over ``gap_hours`` divides them into."""
    if gap_hours is None:
        return chain(events, ["user_id"], ["ts", "event_id"], F.col("event_type"), F.col("event_id"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    new = F.when(F.unix_micros(F.col("ts").cast("timestamp")) - F.lag(F.unix_micros(F.col("ts").cast("timestamp"))).over(w) > gap_hours * 3_600_000_000, 1).otherwise(0)
    session = F.sum("__new").over(w)
    cut = events.withColumn("__new", new).withColumn("__session", session)
    return chain(cut, ["user_id", "__session"], ["ts", "event_id"], F.col("event_type"), F.col("event_id"), doc_id=F.col("user_id") * 100_000 + F.col("__session"))


# ---------------------------------------------------------------- the star


def star(tables: dict[str, DataFrame]) -> DataFrame:
    """nation > {supplier, customer > order > lineitem}; a document is a nation, and its region stands as the root's
    attribute.  Refs are keys of the tables; a lineitem's is its rank over all columns, since its keys repeat."""
    nation = tables["nation"].join(tables["region"], F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    li = tables["lineitem"]
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", *[c for c in li.columns if c not in ("l_orderkey", "l_linenumber")]))
    li = li.withColumn("__r", rank)
    orders = tables["orders"].join(tables["customer"].select("c_custkey", F.col("c_nationkey").alias("__n")), F.col("o_custkey") == F.col("c_custkey"))
    deep = li.join(orders.select("o_orderkey", "o_custkey", "__n"), F.col("l_orderkey") == F.col("o_orderkey"))
    none = F.lit(-1).cast("bigint")

    def rows(df, label, doc, side, k1, k2, k3, level, ref, attrs):
        pairs = [x for name, c in attrs.items() for x in (F.lit(name), c.cast("string"))]
        return df.select(doc.cast("bigint").alias("doc_id"), F.lit(label).alias("label"), F.lit(side).alias("side"), k1.cast("bigint").alias("k1"), k2.cast("bigint").alias("k2"), k3.cast("bigint").alias("k3"), F.lit(level).alias("level"), ref.cast("bigint").alias("ref"), F.create_map(*pairs).alias("attrs"))

    c = F.col
    parts = [
        rows(nation, "nation", c("n_nationkey"), -1, none, none, none, 1, c("n_nationkey"), {"name": c("n_name"), "region": c("r_name")}),
        rows(tables["supplier"], "supplier", c("s_nationkey"), 0, c("s_suppkey"), none, none, 2, c("s_suppkey"), {"acctbal": c("s_acctbal")}),
        rows(tables["customer"], "customer", c("c_nationkey"), 1, c("c_custkey"), none, none, 2, c("c_custkey"), {"segment": c("c_mktsegment"), "acctbal": c("c_acctbal")}),
        rows(orders, "order", c("__n"), 1, c("o_custkey"), c("o_orderkey"), none, 3, c("o_orderkey"), {"priority": c("o_orderpriority"), "totalprice": c("o_totalprice"), "status": c("o_orderstatus")}),
        rows(deep, "lineitem", c("__n"), 1, c("o_custkey"), c("o_orderkey"), c("__r"), 4, c("l_orderkey") * 1000 + c("__r"), {"returnflag": c("l_returnflag"), "quantity": c("l_quantity")}),
    ]
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    pre = F.row_number().over(Window.partitionBy("doc_id").orderBy("side", "k1", "k2", "k3")).cast("bigint")
    ranked = every.withColumn("pre", pre)
    sizes = (
        F.when(c("level") == 1, F.count("*").over(Window.partitionBy("doc_id")))
        .when(c("level") == 2, F.count("*").over(Window.partitionBy("doc_id", "side", "k1")))
        .when(c("level") == 3, F.count("*").over(Window.partitionBy("doc_id", "side", "k1", "k2")))
        .otherwise(1)
    )
    coded = ranked.withColumn("size", sizes).withColumn("left", 2 * c("pre") - c("level"))
    first = lambda *by: F.min("left").over(Window.partitionBy(*by))
    chain_ = [first("doc_id"), first("doc_id", "side", "k1"), first("doc_id", "side", "k1", "k2")]
    coded = coded.withColumn("anc", F.slice(F.array(*chain_), 1, c("level") - 1))
    coded = coded.withColumn("right", c("left") + 2 * c("size") - 1).withColumn("parent_left", F.try_element_at("anc", F.lit(-1)))
    return as_nodes(coded)


# ---------------------------------------------------------------- texts as section trees


def text_lines(documents: DataFrame, pattern: str = "[a-z]+", per_line: int | None = None) -> DataFrame:
    """(doc_id, j, words): the words of every line, lines counted from 1; with ``per_line`` only the first ones."""
    lines = documents.select("doc_id", F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("p", "line"))
    words = F.regexp_extract_all(F.lower("line"), F.lit(f"({pattern})"), F.lit(1))
    return lines.select("doc_id", (F.col("p") + 1).cast("bigint").alias("j"), (words if per_line is None else F.slice(words, 1, per_line)).alias("words"))


def word_ref(j: Column, place: Column) -> Column:
    """j * 1000 + place while place is below 1000; a longer line's thousands lie over bit 42, above every line number
    that a text can have."""
    place = place.cast("bigint")
    return F.shiftleft(F.floor(place / 1000).cast("bigint"), 42) + j * 1000 + place % 1000


def text_sections(documents: DataFrame, pattern: str = "[a-z]+", per_line: int | None = None, in_head: int = 5) -> DataFrame:
    """Line j is a section under line j // 2; a section holds a head with its first words, then the other words, then its
    sub-sections.  The binary numeral of j orders sections as a preorder walk does.  Refs: j * 1000, plus 1 for the head,
    plus 1 + place for words (see ``word_ref``)."""
    lines = text_lines(documents, pattern, per_line).withColumn("key", F.bin("j"))
    own = F.size("words") + 2
    up = lines.select("doc_id", own.alias("own"), F.explode(F.transform(F.sequence(F.lit(1), F.length("key")), lambda i: F.conv(F.substring(F.col("key"), F.lit(1), i), 2, 10).cast("bigint"))).alias("a"))
    sizes = up.groupBy("doc_id", F.col("a").alias("j")).agg(F.sum("own").alias("size"))
    met = lines.join(sizes, ["doc_id", "j"])
    depth = F.length("key")
    head_n = F.least(F.size("words"), F.lit(in_head))
    empty = F.lit(None).cast("string")
    section = F.array(F.struct(F.lit(0).alias("k"), F.lit("section").alias("label"), F.lit("element").alias("kind"), empty.alias("value"), depth.alias("level"), F.col("size").alias("size"), (F.col("j") * 1000).alias("ref")))
    head = F.array(F.struct(F.lit(1).alias("k"), F.lit("head").alias("label"), F.lit("element").alias("kind"), empty.alias("value"), (depth + 1).alias("level"), (head_n + 1).cast("bigint").alias("size"), (F.col("j") * 1000 + 1).alias("ref")))
    word = F.transform("words", lambda w, i: F.struct((i + 2).alias("k"), F.lit("#word").alias("label"), F.lit("word").alias("kind"), w.alias("value"), (depth + F.when(i < in_head, 2).otherwise(1)).alias("level"), F.lit(1).cast("bigint").alias("size"), word_ref(F.col("j"), i + 2).alias("ref")))
    flat = met.select("doc_id", "key", F.explode(F.concat(section, head, word)).alias("x")).select("doc_id", "key", "x.*")
    pre = F.row_number().over(Window.partitionBy("doc_id").orderBy("key", "k")).cast("bigint")
    coded = flat.withColumn("left", 2 * pre - F.col("level"))
    return coded.withColumn("right", F.when(F.col("kind") == "word", F.col("left")).otherwise(F.col("left") + 2 * F.col("size") - 1))


def section_nodes(documents: DataFrame, **options) -> DataFrame:
    return as_nodes(text_sections(documents, **options))


def catalog(tables: dict[str, DataFrame]) -> DataFrame:
    """region > item > description > sections.  An item is a distinct part of the line items, in the region of its
    smallest supplier; its description is the sections of document (part mod number of documents).  A document is an
    item with its own region node above it: no query node branches above an item."""
    n = tables["documents"].count()
    item = tables["lineitem"].groupBy("l_partkey").agg(F.min("l_suppkey").alias("s_suppkey")).join(tables["supplier"].select("s_suppkey", "s_nationkey"), "s_suppkey")
    item = item.join(tables["nation"], F.col("s_nationkey") == F.col("n_nationkey")).join(tables["region"], F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("l_partkey").alias("part"), "r_regionkey", "r_name", (F.col("l_partkey") % n).alias("text_id"))
    s = text_sections(tables["documents"])
    body = item.join(s.select(F.col("doc_id").alias("text_id"), "label", "kind", "value", "level", "left", "right", "ref"), "text_id")
    body = body.select(F.col("part").alias("doc_id"), "label", "kind", "value", (F.col("level") + 3).cast("int").alias("level"), (F.col("left") + 3).alias("left"), (F.col("right") + 3).alias("right"), "ref")
    ends = s.groupBy(F.col("doc_id").alias("text_id")).agg(F.max("right").alias("last"))
    top = item.join(ends, "text_id")
    frame = F.array(*(F.struct(F.lit(label).alias("label"), F.lit("element").alias("kind"), value.alias("value"), F.lit(k).alias("level"), F.lit(k).cast("bigint").alias("left"), (F.col("last") + 7 - k).alias("right"), ref.cast("bigint").alias("ref")) for k, label, value, ref in ((1, "region", F.col("r_name"), F.col("r_regionkey")), (2, "item", F.lit(None).cast("string"), F.col("part")), (3, "description", F.lit(None).cast("string"), F.col("text_id")))))
    heads = top.select(F.col("part").alias("doc_id"), F.explode(frame).alias("x")).select("doc_id", "x.*")
    return as_nodes(body.unionByName(heads))


# ---------------------------------------------------------------- markup

_VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


def _shred_markup(policy: str):
    import html as entities
    import re

    piece = re.compile(r"<!--.*?-->|<!doctype[^>]*>|<(script|style)\b[^>]*>.*?</\1\s*>|<(/?)([a-zA-Z][a-zA-Z0-9]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|([^<]+)|<", re.DOTALL | re.IGNORECASE)
    attribute = re.compile(r"([a-zA-Z][\w:-]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
    schema = pa.schema([("doc_id", pa.int64()), ("left", pa.int64()), ("right", pa.int64()), ("level", pa.int32()), ("label", pa.string()), ("kind", pa.string()), ("value", pa.string()), ("attrs", pa.map_(pa.string(), pa.string())), ("parent_left", pa.int64()), ("anc", pa.list_(pa.int64()))])

    case = (lambda x: x) if policy == "xml" else str.lower
    void = frozenset() if policy == "xml" else _VOID

    def nodes(doc_id, text):
        tick, open_, out = 0, [], []

        def close(k):
            nonlocal tick
            while len(open_) > k:
                tick += 1
                out[open_.pop()[1]][2] = tick

        def add(label, kind, value, attrs):
            nonlocal tick
            tick += 1
            anc = [out[i][1] for _, i in open_]
            out.append([doc_id, tick, tick, len(open_) + 1, label, kind, value, attrs, anc[-1] if anc else None, anc])

        for m in piece.finditer(text):
            if m[5] is not None:
                for w in entities.unescape(m[5]).split():
                    add("#word", "word", w, None)
            elif m[3] is not None:
                tag = case(m[3])
                if m[2]:
                    for k in reversed(range(len(open_))):
                        if open_[k][0] == tag:
                            close(k)
                            break
                    continue
                if policy == "html_repair" and tag in ("p", "li") and open_ and any(t == tag for t, _ in open_):
                    k = max(i for i, (t, _) in enumerate(open_) if t == tag)
                    if not any(t in ("ul", "ol", "article", "div", "nav", "body") for t, _ in open_[k + 1 :]):
                        close(k)
                pairs = [(case(a), entities.unescape(x or y or z or "")) for a, x, y, z in attribute.findall(m[4] or "")]
                add(tag, "element", None, dict(pairs) or None)
                me = len(out) - 1
                open_.append((tag, me))
                for a, v in pairs:
                    add(f"@{a}", "attribute", v, None)
                if tag in void or (m[4] or "").rstrip().endswith("/"):
                    close(len(open_) - 1)
        close(0)
        return out

    def run(batches):
        for b in batches:
            rows = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                rows += nodes(doc_id, text or "")
                if len(rows) > 50_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), schema)], schema=schema)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array([list(x.items()) if isinstance(x, dict) else x for x in c], f.type) for c, f in zip(zip(*rows), schema)], schema=schema)

    return run


def html_nodes(pages: DataFrame, policy: str = "keep_open") -> DataFrame:
    """Tags, attributes and words of markup in order.  keep_open: an unclosed tag stays open until an enclosing close;
    html_repair: a new p or li closes an open one.  Void tags never open, a close without an open match is dropped, a
    close pops to its match, the end closes all; comments, doctype, script and style are skipped."""
    ddl = "doc_id bigint, left bigint, right bigint, level int, label string, kind string, value string, attrs map<string,string>, parent_left bigint, anc array<bigint>"
    return as_nodes(pages.select(F.col("page_id").cast("bigint"), F.col("html").cast("string")).mapInArrow(_shred_markup(policy), ddl))


def xml_nodes(rows: DataFrame, key: str, text: str) -> DataFrame:
    """Elements, attributes and words of XML text in order; names keep their case and no tag is void."""
    return html_nodes(rows.select(F.col(key).alias("page_id"), F.col(text).alias("html")), "xml")


# ---------------------------------------------------------------- edges, nested values, unfolding


def edge_tree(edges: DataFrame) -> DataFrame:
    """(doc_id, id, parent, ord, label) with a null parent at roots: codes by level-wise descent, until a level is empty.
    The path of sibling ranks is the sort key; a level is one join, cut by a checkpoint.  Rows that make a cycle below a
    root are an error."""
    rank = F.lpad(F.row_number().over(Window.partitionBy("doc_id", "parent").orderBy("ord", "id")).cast("string"), 8, "0")
    e = cut_lineage(edges.withColumn("rank", rank))
    level = e.where("parent is null").select("doc_id", "id", "label", F.col("rank").alias("key"), F.lit(1).alias("level"))
    found, d, most = level, 1, e.count()
    while True:
        d += 1
        up = level.select("doc_id", F.col("id").alias("parent"), F.col("key").alias("above"))
        level = cut_lineage(e.join(up, ["doc_id", "parent"]).select("doc_id", "id", "label", F.concat_ws(".", "above", "rank").alias("key"), F.lit(d).alias("level")))
        if level.isEmpty():
            break
        if d > most:
            raise ValueError("the edges are no tree")
        found = found.union(level)
    pre = F.row_number().over(Window.partitionBy("doc_id").orderBy("key")).cast("bigint")
    ranked = found.withColumn("pre", pre)
    parts = F.transform(F.sequence(F.lit(1), F.size(F.split("key", "\\."))), lambda i: F.array_join(F.slice(F.split("key", "\\."), F.lit(1), i), "."))
    sizes = found.select("doc_id", F.explode(parts).alias("key")).groupBy("doc_id", "key").count()
    coded = ranked.join(sizes, ["doc_id", "key"]).withColumn("left", 2 * F.col("pre") - F.col("level"))
    return as_nodes(coded.withColumn("right", F.col("left") + 2 * F.col("count") - 1).withColumn("ref", F.col("id").cast("bigint")))


def nested_array(rows: DataFrame, key: str, array: str, item: str) -> DataFrame:
    """A root for every row with one ``item`` child for every element of an array column."""
    n = F.size(array).cast("bigint")
    each = rows.select(F.col(key).cast("bigint").alias("doc_id"), n.alias("n"), F.posexplode(array).alias("p", "v"))
    kids = each.select("doc_id", F.lit(item).alias("label"), F.col("v").cast("string").alias("value"), F.lit(2).alias("level"), (2 * F.col("p") + 2).cast("bigint").alias("left"), (2 * F.col("p") + 3).cast("bigint").alias("right"), F.lit(1).cast("bigint").alias("parent_left"))
    roots = rows.select(F.col(key).cast("bigint").alias("doc_id"), F.lit(array).alias("label"), F.lit(None).cast("string").alias("value"), F.lit(1).alias("level"), F.lit(1).cast("bigint").alias("left"), (2 * n + 2).alias("right"), F.lit(None).cast("bigint").alias("parent_left"))
    return as_nodes(roots.union(kids))


def nested_json(rows: DataFrame, key: str, text: str) -> DataFrame:
    """A root for every row with one child for every member of a flat JSON object, in order of name."""
    m = F.from_json(text, "map<string,string>")
    names = rows.select(F.col(key).cast("bigint").alias("doc_id"), F.array_sort(F.map_entries(F.coalesce(m, F.create_map().cast("map<string,string>")))).alias("m"))
    n = F.size("m").cast("bigint")
    kids = names.select("doc_id", F.posexplode("m").alias("p", "e")).select("doc_id", F.col("e.key").alias("label"), F.col("e.value").alias("value"), F.lit(2).alias("level"), (2 * F.col("p") + 2).cast("bigint").alias("left"), (2 * F.col("p") + 3).cast("bigint").alias("right"), F.lit(1).cast("bigint").alias("parent_left"))
    roots = names.select("doc_id", F.lit("object").alias("label"), F.lit(None).cast("string").alias("value"), F.lit(1).alias("level"), F.lit(1).cast("bigint").alias("left"), (2 * n + 2).alias("right"), F.lit(None).cast("bigint").alias("parent_left"))
    return as_nodes(roots.union(kids))


def unfold(lineitem: DataFrame, orders: DataFrame, root: int = 0, k: int = 3, max_depth: int = 5) -> DataFrame:
    """supplier > its first k orders (year) > the order's other suppliers > ..., until a supplier repeats on the path or
    ``max_depth`` suppliers lie on it.  Supplier refs are supplier keys, order refs order keys; ``value`` is the year.
    A level is two joins, cut by a checkpoint; the path of ranks is the sort key."""
    made = lineitem.select("l_suppkey", "l_orderkey").distinct()
    mine = made.withColumn("r", F.row_number().over(Window.partitionBy("l_suppkey").orderBy("l_orderkey"))).where(F.col("r") <= k)
    mine = mine.join(orders.select("o_orderkey", F.year("o_orderdate").alias("year")), F.col("l_orderkey") == F.col("o_orderkey"))
    mine = cut_lineage(mine.select(F.col("l_suppkey").alias("s"), F.col("l_orderkey").alias("o"), "r", "year"))
    mates = made.select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").alias("t"))
    spark = lineitem.sparkSession
    pad = lambda c: F.lpad(c.cast("string"), 10, "0")
    level = spark.createDataFrame([(root, [root], "0")], "s bigint, seen array<bigint>, key string")
    parts = [level.select(F.lit("supplier").alias("label"), F.col("s").alias("ref"), F.lit(None).cast("string").alias("value"), "key", F.lit(1).alias("level"))]
    for d in range(1, max_depth + 1):
        o = cut_lineage(level).join(mine, "s").withColumn("okey", F.concat_ws(".", "key", pad(F.col("r"))))
        parts.append(o.select(F.lit("order").alias("label"), F.col("o").alias("ref"), F.col("year").cast("string").alias("value"), F.col("okey").alias("key"), F.lit(2 * d).alias("level")))
        if d == max_depth:
            break
        level = o.join(mates, "o").where(~F.array_contains("seen", F.col("t"))).select(F.col("t").alias("s"), F.array_append("seen", F.col("t")).alias("seen"), F.concat_ws(".", "okey", pad(F.col("t"))).alias("key"))
        parts.append(level.select(F.lit("supplier").alias("label"), F.col("s").alias("ref"), F.lit(None).cast("string").alias("value"), "key", F.lit(2 * d + 1).alias("level")))
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    every = cut_lineage(every)
    pieces = F.split("key", "\\.")
    ups = F.transform(F.sequence(F.lit(1), F.size(pieces)), lambda i: F.array_join(F.slice(pieces, F.lit(1), i), "."))
    sizes = every.select(F.explode(ups).alias("key")).groupBy("key").agg(F.count("*").alias("size"))
    pre = F.row_number().over(Window.partitionBy("doc_id").orderBy("key")).cast("bigint")
    coded = every.withColumn("doc_id", F.lit(root).cast("bigint")).withColumn("pre", pre).join(sizes, "key").withColumn("left", 2 * F.col("pre") - F.col("level"))
    return as_nodes(coded.withColumn("right", F.col("left") + 2 * F.col("size") - 1))
