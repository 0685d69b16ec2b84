"""Operators on small tables with nulls, empty and long texts, repeats and clashing columns, against brute force."""

import collections
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from focalrules.llm import decontaminate, forest, html_density, mixing, order_minhash, quality, sharding, token_counts, toxicity, url_templates

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, shard int, n int, key string"


@pytest.fixture(scope="module")
def docs(spark):
    rng = np.random.default_rng(0)
    words = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(words, 60)) for _ in range(30)]
    near = [x.replace("w1", "v1", 1) + " tail" for x in base[:8]]
    texts = [*base, *near, base[0], base[0], None, "", "!!", "x", " ".join(rng.choice(words, 30_000)), "A &amp; B   c"]
    rows = [(i if i != 5 else None, t, "en", None if i % 9 == 0 else f"s{i % 3}", None, None, None, None, None) for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[3], rows[3]], SCHEMA)


def test_token_counts(docs):
    from focalrules import _tokenizer_assets
    import sentencepiece

    at = str(_tokenizer_assets.path("piece_bpe_32k.model"))
    model = sentencepiece.SentencePieceProcessor(model_file=at)
    found = sorted((str(r.doc_id), r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.count_tokens(docs, at, table_size=50, cache_size=100).collect())
    assert found == sorted((str(r.doc_id), len((r.text or "").encode()), n, n > 4096) for r in docs.collect() for n in [len(model.encode(r.text or ""))])
    assert token_counts.count_tokens(docs.limit(0), at).count() == 0


def test_pages(spark):
    pages = spark.createDataFrame([(1, "u", "<p>a</p>", 1), (None, None, None, 1), (1, "u", "<p>a</p>", 1)], "page_id long, url string, html string, n_chars int")
    assert sorted(map(str, (tuple(r) for r in html_density.extract_text(pages).collect()))) == sorted(map(str, [(1, "u", "a", 1), (None, None, "", 0), (1, "u", "a", 1)]))


def test_leaks(spark, docs):
    items = [(1, "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu"), (2, "One two THREE, four"), (3, None), (4, ""), (5, "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda nu")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    more = [(100, f"x y {items[0][1].upper()}. z", "en", "s", 0, None, None, None, None), (101, "so one two three four five", "en", "s", 0, None, None, None, None), (102, "alpha beta gamma delta", "en", "s", 0, None, None, None, None), (None, items[0][1], "en", "s", 0, None, None, None, None), (103, items[0][1] + " tail " + items[4][1], "en", "s", 0, None, None, None, None)]
    rows = docs.union(spark.createDataFrame(more, SCHEMA))
    words = lambda t: [x for x in re.split(r"[\W_]+", (t or "").lower()) if x]
    want = set()
    for r in rows.collect():
        w = words(r.text)
        for i, t in items:
            b = words(t)
            k = min(5, len(b))
            if not b or len(w) > 1000:
                continue
            grams = lambda x: [tuple(x[j : j + k]) for j in range(len(x) - k + 1)]
            g, s = collections.Counter(grams(b)), grams(w)
            n = min(sum(g.values()), len(s))
            if n and max(sum((collections.Counter(s[j : j + n]) & g).values()) / sum((collections.Counter(s[j : j + n]) | g).values()) for j in range(len(s) - n + 1)) >= 0.8:
                want.add((r.doc_id, i))
    found = decontaminate.leaks_by_document(rows, bench)
    assert {(r.doc_id, r.item_id) for r in found.collect()} == want and len(want) >= 5
    kept = decontaminate.without_leaks(rows, bench)
    assert kept.count() == rows.count() - sum((r.doc_id, i) in want for r in rows.collect() if r.doc_id in (100, 101, 103) or r.doc_id is None and r.text == items[0][1] for i in (1, 2)) and kept.columns == rows.columns
    assert decontaminate.leaks_by_document(rows, bench.limit(0)).count() == 0 and decontaminate.leaks_by_document(rows.limit(0), bench).count() == 0


def test_nearest(spark):
    rng = np.random.default_rng(1)
    x = rng.standard_normal((600, 16)).round(3)
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)] + [(700, None, 0), (800, [0.0] * 16, 0), (900, [float("nan")] * 16, 0), (901, [None] + [1.0] * 15, 0), (902, [], 0), (903, [1.0, 2.0], 0), (1000, x[3].tolist(), 0), (1001, x[3].tolist(), 0), (None, x[4].tolist(), 0), (5, x[5].tolist(), 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int")
    found = forest.nearest(df, share=0.8).collect()
    ids, m = np.array([*range(600), 1000, 1001]), np.vstack([x, x[3], x[3]])
    assert {r.query_id for r in found} == {0, 100, 200, 300, 400, 500, 1000}
    hits = 0
    for q in {r.query_id for r in found}:
        mine = sorted((r.rank, r.vec_id, r.score) for r in found if r.query_id == q)
        d = np.sqrt(((m - m[ids == q]) ** 2).sum(axis=1))
        best = [i for i in ids[np.lexsort((ids, d))] if i != q][:10]
        assert [r for r, *_ in mine] == list(range(1, 11)) and all(abs(s - d[ids == v][0]) < 1e-12 for _, v, s in mine)
        hits += len({v for _, v, _ in mine} & set(best))
    assert hits >= 0.9 * 70
    assert forest.nearest(df.limit(0)).count() == 0


def test_nearest_with_production_share(spark):
    """Clusters around centres; the floor is off, so ranges are what finds the neighbours, whatever the input's partitions."""
    rng = np.random.default_rng(2)
    x = np.repeat(rng.standard_normal((40, 32)), 100, axis=0) + 0.3 * rng.standard_normal((4000, 32))
    df = spark.createDataFrame([(i, v.tolist(), "q", 0.5) for i, v in enumerate(x)], "vec_id long, embedding array<double>, query_id string, score double")
    found = {tuple(r) for r in forest.nearest(df, floor=0).collect()}
    assert found == {tuple(r) for r in forest.nearest(df.repartition(7), floor=0).collect()} == {tuple(r) for r in forest.nearest(df, floor=0, query_bytes=3000).collect()}
    hits = 0
    for q in range(0, 4000, 100):
        d = ((x - x[q]) ** 2).sum(axis=1)
        d[q] = np.inf
        hits += len({v for i, _, v, _ in found if i == q} & set(np.argsort(d)[:10].tolist()))
    assert hits >= 0.9 * 400


def test_rows_that_repeat_an_id_are_candidates(spark):
    df = spark.createDataFrame([(0, [1.0, 0.0]), (0, [1.0, 0.0]), (0, [1.0, 0.1]), (7, [1.0, 0.2]), (7, [1.0, 0.2])], "vec_id long, embedding array<double>")
    assert [(r["rank"], r.vec_id, round(r.score, 6)) for r in forest.nearest(df).orderBy("rank").collect()] == [(1, 0, 0.0), (2, 0, 0.1), (3, 7, 0.2), (4, 7, 0.2)]


def test_shards_match_the_mixture(spark):
    rows = spark.createDataFrame([(i, "x" * (i % 7), "abc"[(i % 10 > 5) + (i % 10 > 8)]) for i in range(4000)], "doc_id long, text string, source string")
    placed = sharding.interleave(rows, "source", ("doc_id", "text"), 40)
    for r in placed.groupBy("_shard", "source").count().collect():
        assert abs(r["count"] - {"a": 2400, "b": 1200, "c": 400}[r.source] / 40) <= 1.5, r


def test_long_and_repeated_urls(spark):
    """Paths that differ from the fourth segment on have templates of their own; a branch without labels is merged."""
    urls = [f"http://a.b/x/y/z/{'spam' if i % 2 else 'news'}/{i}" for i in range(40)] + [f"http://a.b/x/y/z/{'d/' * 300}{i}" for i in range(3)] + ["http://a.b/x/y/z/spam/1"] * 2
    pages = spark.createDataFrame([(i, u, int("news" in u) if "/d/" not in u else None) for i, u in enumerate(urls)], "page_id long, url string, label int")
    found = {r.page_id: r for r in url_templates.judge_urls(pages, rules=(), labels=F.col("label")).collect()}
    assert len(found) == 45 and [found[i].verdict for i in range(4)] == ["allow", "block", "allow", "block"]
    assert found[0].template == "a.b/*/*/*/news/#" and found[1].template == found[44].template == "a.b/*/*/*/spam/#" and found[41].template == "a.b/*/*/*/*"


def test_mix(docs):
    found = mixing.mix_documents(docs)
    rows = found.collect()
    assert len(rows) == docs.count() and all(r.taken in (0, r.size, 2 * r.size) for r in rows)
    assert sorted(map(str, rows)) == sorted(map(str, mixing.mix_documents(docs).collect()))
    joined = docs.groupBy("source").agg(F.sum(F.size(F.split(F.trim("text"), r"\s+"))).alias("n"))
    by_target = collections.defaultdict(int)
    for r in rows:
        by_target[r.target] += r.taken
    longest = max(r.size for r in rows)
    assert all(abs(t - n) <= longest for t, n in by_target.items()) and joined.count() == 4
    assert mixing.mix_documents(docs.limit(0)).count() == 0
    assert mixing.mixed_documents(docs.select("doc_id", "text", "source")).columns == ["doc_id", "text", "source"]


def test_overlapping_sources(spark):
    df = spark.createDataFrame([(i, "w " * 10, ["a", "b"] if i % 2 else ["b"]) for i in range(100)], "doc_id long, text string, of array<string>")
    out = mixing.mix(df, mixing.word_count(F.col("text")), F.col("of")).agg(F.sum("_taken")).first()[0]
    assert out == 2 * 1000  # every pattern is read twice before a target is short


def test_near_duplicates(docs):
    found = order_minhash.near_duplicates(docs).collect()
    rows = {(r.doc_id, r.text) for r in docs.collect()}
    texts = {i: t for i, t in rows if i is not None}
    cls = {r.doc_id: r.class_id for r in found if r.doc_id is not None}
    for a in texts:
        for b in texts:
            if a < b and len(texts[a] or "") < 5000 and len(texts[b] or "") < 5000:
                same = order_minhash.similarity(order_minhash.words_in(texts[a] or ""), order_minhash.words_in(texts[b] or "")) > 0
                if order_minhash.words_in(texts[a] or ""):
                    assert (cls[a] == cls[b]) == same, (a, b)
    assert cls[40] == cls[41] != cls[42]  # null and empty are copies, a text without words is its own
    kept = order_minhash.without_duplicates(docs)
    assert kept.columns == docs.columns and kept.count() == len({(r.class_id, r.class_key) for r in found})
    assert order_minhash.near_duplicates(docs.limit(0)).count() == 0


def test_shards(docs):
    rows = sharding.shard_documents(docs, 7).collect()
    assert len(rows) == docs.count()
    slots = collections.defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
    assert all(sorted(x) == list(range(len(x))) for x in slots.values()) and max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    want = sorted((len((r.text or "").encode()) + 16, zlib.crc32((r.text or "").encode())) for r in docs.collect())
    assert sorted((r["size"], r.text_crc32) for r in rows) == want
    assert sharding.shard_documents(docs.limit(0)).count() == 0
    assert sorted({r.shard for r in sharding.shard_documents(docs, 500).collect()})[-1] <= 499


@pytest.mark.parametrize("run, column", [(quality.classify_quality, "quality"), (toxicity.classify_toxicity, "toxic")])
def test_classifiers(spark, docs, run, column):
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)] + [(None, 1), (1, None), (2, 7), (9999, 1)], f"doc_id long, {column} int")
    found = run(docs, labels)
    assert found.columns == ["doc_id", "held_out", "score", "predicted"] and found.count() == docs.count()
    m, r = (3, 1) if column == "quality" else (5, 0)
    assert all(0 <= x.score <= 1 and x.predicted == int(x.score >= 0.5) and x.held_out == (zlib.crc32(str(x.doc_id).encode()) % m == r) for x in found.collect() if x.doc_id is not None)
    assert run(docs.limit(0), labels).count() == 0 and run(docs, labels.limit(0)).filter("score = 0.5").count() == docs.count()


def test_urls(spark):
    urls = ["http://A.org/x", "https://x.example.org/es/1", "http://example.org/en/12?x", "http://b.com/de/1", "http://b.com/fr/1#t", "http://b.com/en/1", "nothing", None, "http://org", "http://q.net/a/b/c/d/e", "://"]
    df = spark.createDataFrame([(i, u, "r") for i, u in enumerate(urls)], "page_id long, url string, rule string")
    found = {r.page_id: r for r in url_templates.judge_urls(df).collect()}
    assert [found[i].rule for i in range(len(urls))] == ["org/", "example.org/es/", "example.org/en/1", "com/de/", "com/fr/", None, None, None, None, None, None]
    assert [found[i].verdict for i in range(5)] == ["allow", "block", "block", "block", "allow"]
    assert (found[0].host, found[0].path, found[7].host, found[6].path, found[8].path) == ("a.org", "/x", "", "", "")
    assert url_templates.judge_urls(df.limit(0)).count() == 0


def test_templates_learn_from_labels(spark):
    rows = [(i, f"http://h.net/{'spam' if i % 2 else 'news'}/{i}", None if i > 60 else 1 - i % 2) for i in range(100)]
    df = spark.createDataFrame(rows, "page_id long, url string, good int")
    found = url_templates.judge_urls(df, rules=(), labels=F.col("good")).collect()
    assert all(r.verdict == ("block" if r.page_id % 2 else "allow") for r in found)
