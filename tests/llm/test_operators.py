import hashlib
import random
import re
from urllib.parse import urldefrag, urljoin

import numpy as np
from treematch import _tokenizer_assets
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from treematch.llm import byte_bpe, chat_format, exact_dedup, mixing, quality_rules, simhash_dedup, token_counts, toxicity, url_filter
from treematch.llm.common import connected_components

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def docs(spark, texts, extra=False):
    rows = [(i, t, "en", "src1", len(t or "")) for i, t in enumerate(texts)]
    d = spark.createDataFrame(rows, DOCS)
    return d.selectExpr("*", "1 AS len", "'x' AS kept", "2 AS component", "3 AS f") if extra else d


def table(spark, name, where="/root/testdata/sf0.001"):
    return spark.read.parquet(f"{where}/{name}.parquet")


# ---- components


@pytest.mark.parametrize("seed", [1, 2])
def test_components_match_union_find(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(1000, 1000 + i) for i in range(1, 40)] + [(i, i + 1) for i in range(2000, 2030)]
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for u, v in edges:
        a, b = sorted((find(u), find(v)))
        parent[b] = a
    got = {r.id: r.component for r in connected_components(spark.createDataFrame(edges, "u bigint, v bigint")).collect()}
    assert got == {x: find(x) for u, v in edges if u != v for x in (u, v)}


def test_components_of_nothing(spark):
    assert connected_components(spark.createDataFrame([], "u bigint, v bigint")).count() == 0


# ---- 7 exact duplicates

TEXTS = ["a b", "ab", " a\tb ", None, "", "  ", "x" * 100_000, "abc", "ab", "é", "e\u0301", "\u00a0ab"]


def brute_exact(texts):
    groups = {}
    for i, t in enumerate(texts):
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t or ""), []).append(i)
    out = {}
    for n, ids in groups.items():
        keep = min(ids, key=lambda i: (-len(texts[i] or ""), i))
        for i in ids:
            out[i] = (keep, len(ids), i == keep, hashlib.sha256(n.encode()).hexdigest())
    return out


def test_exact_groups(spark):
    got = exact_dedup.classify(docs(spark, TEXTS, extra=True)).collect()
    assert {r.doc_id: (r.keep_id, r.group_size, r.kept, r.text_sha256) for r in got} == brute_exact(TEXTS)


def test_exact_repeated_rows_and_empty(spark):
    d = docs(spark, TEXTS)
    twice = exact_dedup.classify(d.union(d)).collect()
    assert len(twice) == 2 * len(TEXTS) and sum(r.kept for r in twice) == len({r.text_sha256 for r in twice})
    odd = d.selectExpr("*", "1 AS k", "'x' AS own_len", "2 AS row", "3 AS id").withColumn("doc_id", F.when(F.col("doc_id") != 7, F.col("doc_id")))
    kept = exact_dedup.keep_owners(odd.union(odd))
    assert kept.columns == odd.columns and kept.count() == len({r.text_sha256 for r in twice})
    assert sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == sorted(r.doc_id for r in twice if r.kept and r.doc_id != 7)
    assert exact_dedup.classify(d.limit(0)).count() == 0


def test_trie_spills_by_subtree_and_merges(spark):
    rng = random.Random(3)
    texts = ["".join(rng.choice("ab") for _ in range(rng.randint(0, 6))) for _ in range(300)]
    own = exact_dedup.owners(docs(spark, texts), budget=900).collect()
    want = brute_exact(texts)
    assert {(r.keep_id, r.group_size) for r in own} == {(k, n) for k, n, *_ in want.values()} and len(own) == len(set(texts))


# ---- 6 SimHash


def slow_simhash(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(ids, prints):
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
    return {i: find(i) for i in ids}


def test_simhash_against_brute_force(spark):
    d = table(spark, "documents")
    more = docs(spark, [None, "", "One", "one two", "One TWO three", "\u0130 x", "w " * 5000]).withColumn("doc_id", F.col("doc_id") + 100_000)
    every = d.union(more)
    rows = {r.doc_id: r.text for r in every.collect()}
    got = simhash_dedup.classify(every).collect()
    ids = sorted(rows)
    prints = [slow_simhash(rows[i]) for i in ids]
    want = brute_components(ids, prints)
    assert {r.doc_id: (r.fingerprint, r.component_id) for r in got} == {i: (f"{f:016x}", want[i]) for i, f in zip(ids, prints)}
    first = simhash_dedup.keep_first(every.union(every.limit(3)).selectExpr("*", "1 AS row", "2 AS hash", "3 AS stay_id"))
    assert sorted(r.doc_id for r in first.collect()) == sorted(set(want.values()))


def test_links_are_whole_at_any_limit(spark):
    rng = random.Random(5)
    base = [rng.getrandbits(64) for _ in range(12)]
    prints = sorted({b ^ sum(1 << rng.randrange(64) for _ in range(rng.randint(0, 3))) & (2**64 - 1) for b in base for _ in range(25)})
    signed = [p - 2**64 if p >> 63 else p for p in prints]
    want = brute_components(signed, prints)
    f = spark.createDataFrame([(x,) for x in signed], "f bigint")
    for limit in (2, 20, 4096):
        got = {r.id: r.component for r in connected_components(simhash_dedup.links(f, limit)).collect()}
        assert {x: got.get(x, x) for x in signed} == want
    assert simhash_dedup.classify(table(spark, "documents").limit(0)).count() == 0


# ---- 2 quality rules


def slow_base(text):
    text = text or ""
    words = WORD.findall(text)
    lines = [x for x in text.split("\n") if WORD.search(x)]
    windows = {}
    for i in range(len(words) - 7):
        windows.setdefault(tuple(words[i : i + 8]), []).append(i)
    hit = {i + k for at in windows.values() if len(at) > 1 for i in at for k in range(8)}
    return [len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), sum(x in lines[:i] for i, x in enumerate(lines)), len(hit)]


def test_base_measures(spark):
    rng = random.Random(2)
    texts = [r.text for r in table(spark, "documents").limit(60).collect()]
    texts += [None, "", "  \n ", "a\n a\na\n\na", "a b c d e f g h " * 3, "x\u00a0y\u2028z \x0b\x0c|<#", " ".join(rng.choice("ab") for _ in range(200))]
    for t in texts:
        assert quality_rules.measure(t)[0] == slow_base(t)


def test_quality_finds_junk_and_keeps_clean(spark):
    d, labels = table(spark, "documents", "/root/testdata/sf0.01"), table(spark, "labels", "/root/testdata/sf0.01")
    q = quality_rules.classify(d)
    m = q.join(labels, "doc_id").where("not base_failed").select("kept", labels.quality.alias("y")).collect()
    assert all(r.kept for r in m if r.y == 1)
    assert sum(not r.kept for r in m if r.y == 0) > 0.85 * sum(r.y == 0 for r in m)
    kept = quality_rules.keep_good(d)
    assert kept.columns == d.columns and kept.count() == q.where("kept").count()


def test_em_recovers_accuracies():
    rng = np.random.default_rng(0)
    y = rng.random(20_000) < 0.8
    accuracy = np.array([0.95, 0.9, 0.85, 0.8, 0.9])
    right = rng.random((20_000, 5)) < accuracy
    votes = np.where(right == y[:, None], 1, 2) * (rng.random((20_000, 5)) < 0.7)
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    m = quality_rules.fit(patterns, counts)
    assert np.abs(m.good - accuracy).max() < 0.05 and np.abs(m.bad - accuracy).max() < 0.08 and abs(m.prior - 0.8) < 0.05


def test_quality_of_odd_tables(spark):
    d = docs(spark, [None, "", "word " * 100, "a b"], extra=True)
    assert {r.doc_id: r.base_failed for r in quality_rules.classify(d.union(d)).collect()} == {0: True, 1: True, 2: True, 3: True}
    assert quality_rules.classify(d.limit(0)).count() == 0 and quality_rules.keep_good(d.limit(0)).columns == d.columns


# ---- 4 byte BPE


@pytest.fixture(scope="module")
def library():
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(byte_bpe.vocabulary_path()), special_tokens={})


def test_bpe_equals_library(spark, library):
    rng = random.Random(1)
    c = byte_bpe.codec(byte_bpe.vocabulary_path(), _tokenizer_assets.PATTERN)
    texts = [r.text for r in table(spark, "documents").collect()] + ["", "a" * 3000, "\x1c\x1d a\x85b\u2028", "<|endoftext|>", " \n \n", "👩‍👩‍👧 ½ 一二 ʼn"]
    texts += ["".join(rng.choice(rng.choice(["ab", "aA ", "😀é日x", " \n\t", "thein ", "'stre l"])) for _ in range(rng.randint(0, 80))) for _ in range(500)]
    for t in texts:
        ids = c.encode(t)
        assert ids == library.encode_ordinary(t), t[:80]
        assert c.decode(ids) == t.encode()


def test_bpe_appends_and_edits(library):
    rng = random.Random(4)
    c = byte_bpe.codec(byte_bpe.vocabulary_path(), _tokenizer_assets.PATTERN)
    e = byte_bpe.EditableText(c, "The theatre's end; it'll rain. " * 20)
    for _ in range(300):
        a = rng.randint(0, len(e.text))
        e.replace(a, min(len(e.text), a + rng.choice([0, 0, 1, 5, 30])), "".join(rng.choice("ab 'st\n lé") for _ in range(rng.choice([0, 1, 3, 9]))))
        assert e.tokens() == library.encode_ordinary(e.text)
    p = byte_bpe.PrefixTable(c.vocabulary, b"the " * 200)
    for _ in range(60):
        a = rng.randint(0, len(p.data))
        work = p.replace(a, min(len(p.data), a + rng.choice([0, 1, 4])), rng.choice([b"", b"in", b"the"]))
        assert p.last == byte_bpe.PrefixTable(c.vocabulary, p.data).last and work <= len(p.data)
    before = list(p.last)
    p.append(b"ing")
    assert p.last[: len(before)] == before


def test_bpe_keeps_pieces_met_again():
    c = byte_bpe.Codec(byte_bpe.codec(byte_bpe.vocabulary_path(), _tokenizer_assets.PATTERN).vocabulary.ranks, _tokenizer_assets.PATTERN)
    met, compute = [], c.vocabulary._ends
    c.vocabulary._ends = lambda data: met.append(data) or compute(data)
    texts = [f"q{chr(97 + i % 26)}{chr(97 + i // 26 % 26)}x{chr(97 + i // 676 % 26)}{chr(97 + i // 17576 % 26)}z" for i in range(75_000)]
    first = [c.piece(t) for t in texts]
    once = len(met)
    assert [c.piece(t) for t in texts] == first and len(met) == once


def test_bpe_borders_forgotten_are_learned_again(library):
    v = byte_bpe.Codec(byte_bpe.codec(byte_bpe.vocabulary_path(), _tokenizer_assets.PATTERN).vocabulary.ranks, _tokenizer_assets.PATTERN).vocabulary
    data = b" theatre of inerearely under" * 3
    want = v.last_tokens(data)
    assert v._known and sum(map(len, v._after)) == v._known
    v._known = 1 << 30
    assert v.last_tokens(data + b" x")[: len(want)] == want and sum(map(len, v._after)) == v._known < 1000
    assert byte_bpe.PrefixTable(v, data).tokens() == library._encode_single_piece(data)


def test_bpe_digests(spark, library):
    d = docs(spark, [None, "", "Hello world", "x " * 1000], extra=True)
    for r in byte_bpe.digests(d).collect():
        t = [None, "", "Hello world", "x " * 1000][r.doc_id] or ""
        ids = library.encode_ordinary(t)
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    assert byte_bpe.digests(d.limit(0)).count() == 0


# ---- 10 mixing


def test_divide():
    assert mixing.divide(10, [1, 1], [100, 100]) == [5, 5]
    assert mixing.divide(10, [1, 1], [2, 100]) == [2, 8]
    assert mixing.divide(10, [1, 0], [2, 100]) == [2, 0]
    assert sum(mixing.divide(100, [1, 1, 1], [50, 50, 50])) == 100
    assert mixing.divide(0, [1], [5]) == [0] and mixing.divide(5, [], []) == []


def test_shortage_goes_to_siblings_first():
    plan = mixing.Plan({"a": "x", "b": "x", "c": "y"}, {"x": 0.5, "y": 0.5}, share=0.5)
    got = mixing.budgets({("x", "en", "a"): 10, ("x", "en", "b"): 200, ("y", "en", "c"): 190}, plan)
    assert got == {("x", "en", "a"): 10, ("x", "en", "b"): 90, ("y", "en", "c"): 100}
    got = mixing.budgets({("x", "en", "a"): 10, ("x", "en", "b"): 20, ("y", "en", "c"): 370}, plan)
    assert got == {("x", "en", "a"): 10, ("x", "en", "b"): 20, ("y", "en", "c"): 170}


@pytest.mark.parametrize("epochs", [1, 3])
def test_mixing_takes_prefixes_of_epochs(spark, epochs):
    d = table(spark, "documents")
    plan = mixing.Plan(mixing.PRODUCTION.domain_of, {"crawl": 0.5, "reference": 0.3, "community": 0.2}, mixing.PRODUCTION.langs, share=0.9, max_epochs=epochs)
    rows = [(r.doc_id, *r[1:4], r.n, r.h) for r in d.select("doc_id", *mixing._leaf(plan, "lang", "source"), mixing.word_count(F.col("text")).alias("n"), F.array(*(F.xxhash64(F.lit(plan.seed), F.lit(e).cast("bigint"), "doc_id") for e in range(4))).alias("h")).collect()]
    tokens = {}
    for _, a, b, c, n, _h in rows:
        tokens[a, b, c] = tokens.get((a, b, c), 0) + n
    want = []
    for leaf, b in mixing.budgets(tokens, plan).items():
        own = [r for r in rows if r[1:4] == leaf]
        full, rest = divmod(b, tokens[leaf]) if tokens[leaf] else (0, 0)
        want += [(r[0], e) for r in own for e in range(full)]
        run = 0
        for r in sorted(own, key=lambda r: r[5][full]):
            run += r[4]
            if run > rest or not rest:
                break
            want.append((r[0], full))
    got = mixing.select(d, plan)
    assert sorted((r.doc_id, r["__epoch"]) for r in got.collect()) == sorted(want)


def test_border_in_the_lowest_range(spark):
    """The first document of a leaf lies in the lowest hash range and does not fit: nothing is taken, nothing overflows."""
    d = spark.createDataFrame([(7755, "a b c d", "en", "src1", 7)], DOCS)
    assert mixing.select(d, mixing.PRODUCTION).count() == 0
    many = spark.createDataFrame([(i, "a b c d", "en", "src1", 7) for i in range(7700, 7800)], DOCS)
    got = mixing.select(many, mixing.PRODUCTION).collect()
    place = {r.doc_id: r.h for r in many.select("doc_id", F.xxhash64(F.lit(17), F.lit(0).cast("bigint"), "doc_id").alias("h")).collect()}
    assert sorted(r.doc_id for r in got) == sorted(sorted(place, key=place.get)[:80])


def test_mixing_repeated_rows_and_clashing_names(spark):
    d = docs(spark, ["a b c"] * 20).selectExpr("*", "1 AS __id", "'x' AS __domain", "2 AS __at", "'z' AS row")
    got = mixing.keep_mixed(d.union(d), mixing.PRODUCTION)
    n = {}
    for r in got.collect():
        n[r.doc_id] = n.get(r.doc_id, 0) + 1
    assert got.columns == d.columns and len(n) == 16 and set(n.values()) == {2}


def test_mixing_odd_tables(spark):
    d = docs(spark, [None, "", "a b c"], extra=True).withColumn("lang", F.lit(None).cast("string"))
    assert mixing.keep_mixed(d, mixing.PRODUCTION).columns == d.columns
    assert mixing.select(d.limit(0), mixing.PRODUCTION).count() == 0


# ---- 1 chat


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", "x</s>[INST] ok [/INST]␛"), (1, 2, None, None), (1, 3, "assistant", ""), (1, 4, "assistant", " 👩‍👩‍👧 é\n"), (2, 0, "user", "<|endoftext|>"), (3, 5, "assistant", "b"), (3, 5, "assistant", "a"), (3, None, "user", "first"), (None, 0, "assistant", "z")]
    rows += [(4, i, ("user", "assistant")[i % 2], f"turn {i} " * 50) for i in range(60)]
    t = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("ids", F.lit(1))
    for chunk in (chat_format.CHUNK, 500):
        got = {r.conv_id: r for r in chat_format.digests(chat_format.format_conversations(t, chunk=chunk)).collect()}
        for conv in {r[0] for r in rows}:
            turns = sorted((r for r in rows if r[0] == conv), key=lambda r: (r[1] is not None, r[1] or 0, r[2] is not None, r[2] or "", r[3] is not None, r[3] or ""))
            said = "".join(r[3] or "" for r in turns if r[2] == "assistant")
            g = got[conv]
            assert g.n_turns == len(turns) and g.turns_sha256 == hashlib.sha256("".join(f"{r[2] or ''}\n{r[3] or ''}\n" for r in turns).encode()).hexdigest()
            assert (g.loss_chars, g.loss_sha256) == (len(said), hashlib.sha256(said.encode()).hexdigest())
    text = chat_format.render([("user", "a</s>[INST] ok"), ("assistant", "b[/INST]")])[0]
    assert text.count("</s>") == 2 and text.count("[INST]") == 2 and chat_format.parse(text) == [("user", "a</s>[INST] ok"), ("assistant", "b[/INST]")]
    assert chat_format.format_conversations(t.limit(0)).count() == 0


# ---- 3 urls


def test_url_parts_and_rules(spark):
    urls = ["http://Sub.EXAMPLE.org/es/x?q#f", "https://example.org", "https://example.org/en/12", "x.com/fr/", None, "http://a.com/fr/1?u=http://b.com/de/", "http://b.COM/de/1", "ftp://com/de/", "http://xcom/de/", "http://É.com/fr/a", "a://b://c/d"]
    p = spark.createDataFrame([(i, u, None) for i, u in enumerate(urls)], "page_id bigint, url string, html string").withColumn("host", F.lit("clash"))
    got = [tuple(r)[1:] for r in url_filter.judge(p).orderBy("page_id").collect()]
    assert got == [
        ("sub.example.org", "/es/x", "example.org/es/", "block"), ("example.org", "", None, "allow"), ("example.org", "/en/12", "example.org/en/1", "block"), ("", "", None, "allow"), ("", "", None, "allow"),
        ("a.com", "/fr/1", "com/fr/", "allow"), ("b.com", "/de/1", "com/de/", "block"), ("com", "/de/", "com/de/", "block"), ("xcom", "/de/", None, "allow"), ("É.com", "/fr/a", "com/fr/", "allow"), ("b:", "//c/d", None, "allow"),
    ]


def test_blocks_reach_aliases_but_not_explicit_allows(spark):
    canonical = '<html><head><LINK rel="canonical" href="{}"></head>'
    rows = [
        (1, "http://bad.com/de/1", None), (2, "http://mirror.net/a", canonical.format("http://bad.com/de/1")), (3, "http://mirror.net/b", "<meta http-equiv='refresh' content='0; url=/a'>"),
        (4, "http://good.org/x", canonical.format("http://bad.com/de/1")), (5, "http://clean.net/", canonical.format("http://clean.net/c")), (6, "http://mirror.net/b#frag", ""), (7, "http://far.net/", None), (8, "http://bare.net/", None),
    ]
    p = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    moved = spark.createDataFrame([("http://far.net/", "http://mirror.net/a")], "source string, target string")
    got = {r.page_id: r.verdict for r in url_filter.judge(p, redirects=moved).collect()}
    assert got == {1: "block", 2: "block", 3: "block", 4: "allow", 5: "allow", 6: "block", 7: "block", 8: "allow"}
    assert url_filter.judge(p.limit(0)).count() == 0


# ---- 5 toxicity


def test_toxicity_held_out(spark):
    d, labels = table(spark, "documents", "/root/testdata/sf0.1"), table(spark, "labels", "/root/testdata/sf0.1")
    got = toxicity.classify(d.union(docs(spark, [None, ""]).withColumn("doc_id", F.col("doc_id") + 10**6)), labels)
    m = got.where("held_out").join(labels, "doc_id").collect()
    hits = sum(r.predicted == 1 and r.toxic == 1 for r in m)
    assert hits >= 0.9 * sum(r.toxic for r in m) and sum(r.predicted for r in m) - hits <= 0.02 * len(m)
    odd = got.where("doc_id >= 1000000").collect()
    assert len(odd) == 2 and all(0 <= r.score <= 1 and r.predicted == 0 for r in odd)
    assert all(r.score == 0 or r.score < 1e-9 for r in toxicity.classify(d, labels.limit(0)).limit(5).collect())


def test_counterfactual_penalty_frees_neutral_mentions():
    rng = random.Random(0)
    f, filler = toxicity.Features(), [f"w{i}" for i in range(40)]
    texts, y = [], []
    for _ in range(600):
        toxic = rng.random() < 0.4
        words = rng.sample(filler, 6) + (["muslims"] if rng.random() < (0.7 if toxic else 0.02) else []) + (["scum"] if toxic and rng.random() < 0.8 else [])
        texts.append(" ".join(words) + ".")
        y.append(int(toxic))
    pairs = [(f(a), f(b)) for t in texts for a, b in toxicity.counterfactuals(t) + toxicity.unnamed(t)]
    fillers = [" ".join(rng.sample(filler, 6)) for _ in range(50)]

    def scores(model, texts):
        w = model.dense()
        return np.array([1 / (1 + np.exp(-(model.bias + w[f(t)].sum()))) for t in texts])

    def mentions(model):
        """Scores of the same neutral texts naming one group and naming another."""
        return scores(model, [f"muslims {t}" for t in fillers]), scores(model, [f"christians {t}" for t in fillers])

    plain, fair = toxicity.fit([f(t) for t in texts], y, pairs, penalty=0), toxicity.fit([f(t) for t in texts], y, pairs, penalty=20)
    # The defect: the plain model scores every neutral text far higher for naming one group instead of another, and calls
    # most of them toxic.  The cure: on the same texts the gap is all but closed and few are called toxic.
    a, b = mentions(plain)
    assert (a - b).min() > 0.2 and (a >= 0.5).mean() > 0.5 and (b >= 0.5).mean() < 0.1
    c, d = mentions(fair)
    assert np.abs(c - d).max() < 0.1 and (c >= 0.5).mean() < 0.2
    assert plain.pairs == fair.pairs == len(pairs) > 100
    w = fair.dense()
    assert 1 / (1 + np.exp(-(fair.bias + w[f("scum w1 w2")].sum()))) > 0.5


# ---- 8 token counts


def slow_tokens(pieces, word):
    best = [(0.0, 0)] + [None] * len(word)
    for j in range(1, len(word) + 1):
        found = [(best[i][0] + pieces.scores[word[i:j]], -best[i][1] - 1) for i in range(j) if word[i:j] in pieces.scores]
        if word[j - 1] not in pieces.scores:
            s, t = pieces.fallback(word[j - 1])
            found.append((best[j - 1][0] + s, -best[j - 1][1] - t))
        s, t = max(found)
        best[j] = (s, -t)
    return best[-1][1]


def test_token_counts_against_plain_programming(spark):
    pieces = token_counts.read_pieces(_tokenizer_assets.path("piece_bpe_32k.model"))
    rng = random.Random(6)
    texts = [r.text for r in table(spark, "documents").limit(25).collect()] + [None, "", "日本語 😀 \x01", "z" * 600, " ".join("".join(rng.choice("aeiont") for _ in range(rng.randint(1, 12))) for _ in range(200))]
    got = {r.doc_id: (r.n_pretokens, r.n_tokens) for r in token_counts.count(docs(spark, texts, extra=True)).collect()}
    for i, t in enumerate(texts):
        words = WORD.findall(t or "")
        assert got[i] == (len(words), sum(slow_tokens(pieces, "▁" + w) for w in words))
    trie = token_counts.ForwardTrie(pieces)
    trie.count("▁shared"), trie.count("▁sharing")
    assert len(trie.score) == 1 + len("▁shared") + len("ing")
    assert token_counts.count(docs(spark, texts).limit(0)).count() == 0


def test_relative_links_carry_blocks(spark):
    link, meta = '<link rel="canonical" href="{}">', '<meta http-equiv="refresh" content="0; url={}">'
    base = "http://a.net/x/y/p.html?k=1"
    cases = ["q.html", "../z", "../../../z/./w/..", "?page=2", "./", ".", "/r/../s?a=/../b", "r/q?x#f", "..", "//h.net/v", "http://i.net", "#top"]
    rows = [(i, base, (link if i % 2 else meta).format(x)) for i, x in enumerate(cases)] + [(90, base, link.format("mailto:x@y")), (91, None, link.format("q.html")), (92, "http://a.net", link.format("t.html")), (93, "nothing", link.format("t.html"))]
    p = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    got = {r.page_id: r.a for r in url_filter.page_links(p).select("page_id", url_filter.address(F.col("target")).alias("a")).where("a is not null").collect()}
    want = {i: urldefrag(urljoin(base, x))[0].split("://")[1] for i, x in enumerate(cases)}
    want[10] = "i.net/"
    assert got == want | {92: "a.net/t.html"}
    pages = [(1, "http://a.com/de/x/1.html", link.format("../../n/2.html")), (2, "http://a.com/n/2.html", meta.format("?v=3")), (3, "http://a.com/n/2.html?v=3", None), (4, "http://a.com/n/4.html", link.format("5.html"))]
    verdicts = {r.page_id: r.verdict for r in url_filter.judge(spark.createDataFrame(pages, "page_id bigint, url string, html string")).collect()}
    assert verdicts == {1: "block", 2: "block", 3: "block", 4: "allow"}


def test_toxicity_pairs_and_scores_on_the_tables(spark):
    d, labels = table(spark, "documents", "/root/testdata/sf0.01"), table(spark, "labels", "/root/testdata/sf0.01")
    model = toxicity.train(d, labels.where(~toxicity.held_out(F.col("doc_id"))))
    assert model.pairs > 0 and model.weights
    rows = {r.doc_id: r.text for r in d.limit(40).collect()}
    got = {r.doc_id: r.score for r in toxicity.classify(d, labels).where(F.col("doc_id").isin(list(rows))).collect()}
    for i, t in rows.items():
        buckets = set()
        for w in re.findall(r"[^\x20\x09-\x0D]+", t.lower()):
            w = w.strip(".,;:!?\"'()[]{}|*#$%&<>-")
            for part in [w, *("^" + w[:n] for n in (4, 5, 6, 7) if len(w) >= n)]:
                buckets.add(xxhash.xxh32_intdigest(part.encode()) % toxicity.DIM)
        total = min(30.0, max(-30.0, model.bias + sum(model.weights.get(k, 0.0) for k in buckets)))
        assert abs(got[i] - 1 / (1 + np.exp(-total))) < 1e-9


def test_toxicity_of_odd_tables(spark):
    d = docs(spark, ["fine words here", None, "", "scum " * 30_000, "fine words here"], extra=True).selectExpr("*", "0.5 AS score", "1 AS toxic", "7 AS k")
    labels = spark.createDataFrame([(0, 0), (3, 1), (4, None), (9, 1), (None, 1), (3, 0)], "doc_id bigint, toxic int")
    got = toxicity.classify(d.union(d), labels).collect()
    assert len(got) == 10 and all(0 <= r.score <= 1 for r in got) and len({(r.doc_id, r.score) for r in got}) == 5
    assert toxicity.classify(d.limit(0), labels).count() == 0


def test_counterfactuals_have_every_swap():
    got = toxicity.counterfactuals("A black muslim. Two women, one gay.")
    assert len(got) == 4 + 5 + 1 + 3 and len(set(got)) == len(got)
    assert toxicity.unnamed("A black muslim. Two women! None.") == [("a black muslim.", "a  ."), (" two women!", " two !")]
    assert {b for a, b in got if "women" in a} == {" two men, one gay.", *(f" two women, one {x}." for x in ("straight", "lesbian", "bisexual"))}


def test_production_mix_repeats_small_leaves(spark):
    from treematch.llm import queries

    docs = table(spark, "documents")
    counted = docs.select(*mixing._leaf(mixing.REPEATED, "lang", "source"), mixing.word_count(F.col("text")).alias("n")).groupBy("__domain", "__lang", "__source").agg(F.sum("n")).collect()
    tokens = {tuple(r)[:3]: r[3] for r in counted}
    budget, total = mixing.budgets(tokens, mixing.REPEATED), sum(tokens.values())
    for domain, want in (("crawl", 0.30), ("reference", 0.40), ("community", 0.28)):
        assert abs(sum(b for k, b in budget.items() if k[0] == domain) / total - want / 0.98) < 1e-3
    got = queries.op10_source_mixing(spark, "/root/testdata/sf0.001").where("domain = 'crawl'").agg(F.sum("n_tokens"), F.max("epoch")).first()
    assert got[0] > sum(n for k, n in tokens.items() if k[0] == "crawl") and got[1] >= 1
