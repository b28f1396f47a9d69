"""Table functions: matching and shredding callable from SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.lists import Counters, Elements
from ..operators.sweeps import path_sweep, twig_sweep
from ..plans.pattern import parse_twig


class _TwigMatch:
    """twig_match(TABLE(...) PARTITION BY doc_id ORDER BY left, pattern): one row an answer, with the refs of its nodes in
    query order.  Rows are (doc_id, left, right, level, label, value, kind, ref); steps test the label, and word leaves
    test the value of word nodes."""

    def __init__(self):
        self.rows, self.pattern, self.doc = [], None, None

    def eval(self, row, pattern: str):
        self.pattern, self.doc = pattern, row["doc_id"]
        self.rows.append((row["left"], row["right"], row["level"], row["label"], row["value"], row["kind"], row["ref"]))

    def terminate(self):
        if not self.rows:
            return
        p = parse_twig(self.pattern)
        shape = p.shape()
        lists, refs = [], []
        for t in p.nodes():
            word = getattr(t.test, "value_of", None)
            label = t.name.rsplit("_", 1)[0] if t.name.rsplit("_", 1)[-1].isdigit() else t.name
            mine = [r for r in self.rows if (r[5] == "word" and r[4] == word if word is not None else r[3] == label)]
            lists.append(Elements([r[0] for r in mine], [r[1] for r in mine], [r[2] for r in mine]))
            refs.append([r[6] for r in mine])
        kernel = path_sweep if shape.is_path else twig_sweep
        for a in kernel(shape, lists, Counters()):
            yield self.doc, [refs[q][i] for q, i in enumerate(a)]


class _Ancestors:
    """ancestors(id, k): the ids above a node of a complete k-ary tree, nearest first."""

    def eval(self, node: int, k: int):
        gap = 0
        while node > 0:
            node, gap = (node - 1) // k, gap + 1
            yield node, gap


class _ShredJson:
    """shred_json(text): (ord, key, value) of the members of a JSON object, in order; nothing for other values."""

    def eval(self, text: str):
        import json

        found = json.loads(text) if text else None
        if isinstance(found, dict):
            for i, (k, v) in enumerate(found.items(), 1):
                yield i, k, v if isinstance(v, str) else json.dumps(v)


class _ShredHtml:
    """shred_html(text): (left, right, level, label, kind, value) of markup, as ``html_nodes`` gives them."""

    def eval(self, text: str):
        import pyarrow as pa

        from treematch.sources.shred import _shred_markup

        for b in _shred_markup("keep_open")([pa.RecordBatch.from_arrays([pa.array([0]), pa.array([text or ""])], ["id", "html"])]):
            yield from zip(*(b.column(b.schema.get_field_index(c)).to_pylist() for c in ("left", "right", "level", "label", "kind", "value")))


def register(spark: SparkSession) -> None:
    spark.udtf.register("shred_json", udtf(_ShredJson, returnType="ord int, key string, value string"))
    spark.udtf.register("shred_html", udtf(_ShredHtml, returnType="left bigint, right bigint, level int, label string, kind string, value string"))
    spark.udtf.register("twig_match", udtf(_TwigMatch, returnType="doc_id bigint, nodes array<bigint>"))
    spark.udtf.register("ancestors", udtf(_Ancestors, returnType="ancestor bigint, gap int"))
