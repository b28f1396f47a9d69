"""The queries of the training-data operators and the SQL they are held against."""

from __future__ import annotations

import corpus_pipeline
from pyspark.sql import functions as F

from . import byte_bpe, chat_format, exact_dedup, mixing, quality_rules, simhash_dedup, substring_dedup, token_counts, toxicity, url_filter
from .common import table


def op1_chat_format(spark, sf_dir):
    planted = spark.createDataFrame([(-7, i, role, "</s>[INST] ok [/INST]") for i, role in enumerate(("user", "assistant"))], "conv_id bigint, turn bigint, role string, text string")
    turns = table(spark, sf_dir, "conversations").select("conv_id", F.col("turn").cast("bigint").alias("turn"), "role", "text").union(planted)
    return chat_format.digests(chat_format.format_conversations(turns)).select("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


def op2_quality_rules(spark, sf_dir):
    return quality_rules.classify(table(spark, sf_dir, "documents"))


def op3_url_filter(spark, sf_dir):
    return url_filter.judge(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op4_byte_bpe(spark, sf_dir):
    return byte_bpe.digests(table(spark, sf_dir, "documents"))


def op5_toxicity(spark, sf_dir):
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_simhash_dedup(spark, sf_dir):
    return simhash_dedup.classify(table(spark, sf_dir, "documents"))


def op7_exact_dedup(spark, sf_dir):
    return exact_dedup.classify(table(spark, sf_dir, "documents"))


def op8_token_counts(spark, sf_dir):
    return token_counts.count(table(spark, sf_dir, "documents"))


def op9_substring_dedup(spark, sf_dir):
    return substring_dedup.classify(table(spark, sf_dir, "documents"))


def op10_source_mixing(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    mixed = mixing.select(docs, mixing.REPEATED)
    return mixed.select("doc_id", F.col("__domain").alias("domain"), F.col("__lang").alias("lang"), F.col("__source").alias("source"), F.col("__epoch").alias("epoch"), mixing.word_count(F.col("text")).alias("n_tokens"))


OP7_SQL = """
WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g') AS n, length(coalesce(text, '')) AS c FROM documents),
g AS (SELECT *, first_value(doc_id) OVER (PARTITION BY n ORDER BY c DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY n) AS group_size FROM t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(n) AS text_sha256 FROM g
"""


OP1_SQL = """
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')
), u AS (
  SELECT *, length(role) + length(text) + 17 + len(regexp_extract_all(role || chr(0) || text, '␛|<s>|</s>|\\[INST\\]|\\[/INST\\]|<\\|endoftext\\|>')) AS size FROM t
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  (3 + sum(size))::BIGINT AS formatted_chars
FROM u GROUP BY conv_id
"""

OP3_SQL = """
WITH RECURSIVE p AS (
  SELECT page_id, url, html, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
), q AS (
  SELECT page_id, url, html, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path, regexp_extract(rest, '^[^/?#]*([^#]*)', 1) AS tail FROM p
), rules(decision, h, pre) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
fit AS (
  SELECT page_id, url, arg_max(h || pre, length(h || pre)) AS rule, arg_max(decision, length(h || pre)) AS decision
  FROM q JOIN rules ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, pre) GROUP BY page_id, url
), links AS (
  SELECT page_id, regexp_extract(tag, '(?i)\\shref\\s*=\\s*["'']?([^"''\\s>]+)', 1) AS target
  FROM (SELECT page_id, unnest(regexp_extract_all(html, '(?i)<link\\s[^>]*>')) AS tag FROM q) WHERE regexp_matches(tag, '(?i)\\srel\\s*=\\s*["'']?canonical\\b')
), touch AS (
  SELECT page_id, host || CASE WHEN tail = '' THEN '/' ELSE tail END AS a FROM q WHERE host <> ''
  UNION SELECT page_id, translate(regexp_extract(target, '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')
    || coalesce(nullif(regexp_extract(target, '://[^/?#]*([^#]*)', 1), ''), '/') FROM links WHERE instr(target, '://') > 0
), tainted AS (
  SELECT page_id FROM fit WHERE decision = 'block'
  UNION SELECT b.page_id FROM tainted t JOIN touch a ON a.page_id = t.page_id JOIN touch b ON b.a = a.a
)
SELECT q.page_id, q.host, q.path, fit.rule, coalesce(fit.decision, CASE WHEN q.page_id IN (SELECT page_id FROM tainted) THEN 'block' ELSE 'allow' END) AS verdict
FROM q LEFT JOIN fit ON fit.page_id = q.page_id AND fit.url = q.url
"""


OP9_SQL = """
WITH d AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT doc_id, unnest(generate_series(1, len(w) - 49)) AS i, w FROM d WHERE len(w) >= 50),
h AS (SELECT doc_id, i, md5(array_to_string(w[i : i + 49], ' ')) AS h FROM s),
f AS (SELECT h, min(doc_id) AS first FROM h GROUP BY h),
hit AS (SELECT doc_id, list(i) AS starts FROM h JOIN f USING (h) WHERE first < doc_id GROUP BY doc_id),
gone AS (SELECT DISTINCT doc_id, i + k AS j FROM (SELECT doc_id, unnest(starts) AS i FROM hit), (SELECT unnest(generate_series(0, 49)) AS k)),
lost AS (SELECT doc_id, list(j) AS js FROM gone GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(len(js), 0)::BIGINT AS n_removed,
  sha256(array_to_string(list_filter(list_transform(generate_series(1, len(w)), lambda j: CASE WHEN list_contains(coalesce(js, []), j) THEN NULL ELSE w[j] END), lambda x: x IS NOT NULL), ' ')) AS kept_sha256
FROM d LEFT JOIN lost ON lost.doc_id = d.doc_id
"""

QUERIES = (op1_chat_format, op2_quality_rules, op3_url_filter, op4_byte_bpe, op5_toxicity, op6_simhash_dedup, op7_exact_dedup, op8_token_counts, op9_substring_dedup, op10_source_mixing)


def queries():
    return {f.__name__: f for f in QUERIES} | {"pipeline": corpus_pipeline.run}


def oracle_sql():
    return {"op1_chat_format": OP1_SQL, "op3_url_filter": OP3_SQL, "op7_exact_dedup": OP7_SQL, "op9_substring_dedup": OP9_SQL} | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
