import random
import re

import pytest
from pyspark.sql import functions as F

from treematch.llm import byte_bpe, exact_dedup, mixing, quality_rules, simhash_dedup, substring_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def slow_strip(rows, window=50):
    """(n_words, kept words) by doc position, for (doc_id, text) rows."""
    words = [WORD.findall(t or "") for _, t in rows]
    first = {}
    for (doc, _), w in zip(rows, words):
        for i in range(len(w) - window + 1):
            k = tuple(w[i : i + window])
            if doc is not None and (k not in first or doc < first[k]):
                first[k] = doc
    out = []
    for (doc, _), w in zip(rows, words):
        gone = set()
        for i in range(len(w) - window + 1):
            if doc is not None and first[tuple(w[i : i + window])] < doc:
                gone.update(range(i, i + window))
        out.append((len(w), [x for k, x in enumerate(w) if k not in gone]))
    return out


@pytest.mark.parametrize("crowd, chunk", [(1, 7), (3, 60), (1000, 20_000)])
def test_substring_removal_against_brute_force(spark, crowd, chunk):
    rng = random.Random(crowd)
    vocab = [f"w{i}" for i in range(300)]
    passages = [rng.choices(vocab, k=rng.randint(50, 140)) for _ in range(6)]
    rows = []
    for i in range(60):
        parts = []
        for _ in range(rng.randint(0, 3)):
            p = list(rng.choice(passages))
            if rng.random() < 0.4:
                p[rng.randrange(len(p))] = "edit"
            parts += rng.choices(vocab, k=rng.randint(0, 20)) + p[rng.randint(0, 20) :]
        rows.append((i, " ".join(parts)))
    rows += [(60, rows[3][1]), (61, None), (62, ""), (None, rows[3][1]), (60, rows[3][1]), (3, rows[7][1]), (63, "a " * 400), (64, "a " * 300), (65, "\n".join(rows[9][1].split()))]
    d = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("n", F.lit(0))
    want = sorted((-1 if r[0] is None else r[0], n, n - len(k), " ".join(k)) for r, (n, k) in zip(rows, slow_strip(rows)))
    import hashlib

    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.classify(d, crowd=crowd, chunk=chunk).collect())
    assert got == sorted((a, b, c, hashlib.sha256(t.encode()).hexdigest()) for a, b, c, t in want)
    s = substring_dedup.strip(d, crowd=crowd, chunk=chunk)
    assert s.columns == d.columns and s.count() == len(rows)
    assert substring_dedup.classify(d.limit(0)).count() == 0


def test_automaton_spans_are_the_words_of_common_windows():
    rng = random.Random(4)
    for _ in range(200):
        texts = ["".join(rng.choice("abc") for _ in range(rng.randint(0, 14))) for _ in range(3)]
        query, least = "".join(rng.choice("abc") for _ in range(20)), rng.randint(1, 5)
        a = substring_dedup.SuffixAutomaton()
        for t in texts:
            a.add(t)
        want = {i + k for i in range(len(query) - least + 1) if any(query[i : i + least] in t for t in texts) for k in range(least)}
        got = a.spans(query, least)
        assert {k for lo, hi in got for k in range(lo, hi)} == want and all(x[1] < y[0] for x, y in zip(got, got[1:]))
        assert len(a.link) <= 1 + 2 * sum(map(len, texts))


def test_pipeline_equals_its_stages_by_brute_force(spark):
    import corpus_pipeline

    where = "/root/testdata/sf0.01"
    got = {r.doc_id: list(r.token_ids) for r in corpus_pipeline.run(spark, where).collect()}
    docs = spark.read.parquet(f"{where}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    good = [r.doc_id for r in quality_rules.classify(docs).where("kept").collect()]
    best = {}
    for i in sorted(good):
        t = rows[i].text
        k = re.sub(r"[\x20\x09-\x0D]", "", t)
        if k not in best or len(t) > len(rows[best[k]].text):
            best[k] = i
    ids = sorted(best.values())
    prints = [simhash_dedup.simhash(rows[i].text) for i in ids]
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if (prints[a] ^ prints[b]).bit_count() <= 3:
                p, q = sorted((find(ids[a]), find(ids[b])))
                parent[q] = p
    single = [i for i in ids if find(i) == i]
    chosen = spark.createDataFrame([(i,) for i in single], "doc_id bigint").join(docs, "doc_id").select(*docs.columns)
    mixed = sorted(r.doc_id for r in mixing.keep_mixed(chosen, mixing.PRODUCTION).collect())
    assert sorted(got) == mixed and len(mixed) > 0.5 * len(single)
    coder = byte_bpe.codec(byte_bpe.vocabulary_path(), byte_bpe._tokenizer_assets.PATTERN)
    assert all(coder.decode(got[i]).decode() == rows[i].text for i in mixed)
    assert exact_dedup.owners(chosen).where("group_size > 1").count() == 0
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs.limit(0), where).columns == docs.columns, name


def test_registry_has_every_operator_once():
    from treematch.llm import queries

    numbers = sorted(int(n[2:].split("_")[0]) for n in queries.queries() if n.startswith("op"))
    assert numbers == list(range(1, 11)) and "pipeline" in queries.queries() and set(queries.oracle_sql()) <= set(queries.queries())
