"""Buckets of order MinHash against brute force: no similar pair with an equal sketch is left apart."""

import hashlib
import random

import numpy as np
import pytest

from focalrules.llm import order_minhash as om

def sketches(text, n):
    hashes, words, seeds = om._WordHashes(), om.words_in(text), om._mixed(np.arange(1, n + 1, dtype=np.uint64) * om._M3)
    return set(om.sketch(np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words)), seeds, 3, 4).tolist())


def classes(texts, n):
    """Components over all similar pairs that share a sketch, as sets of ids."""
    of, words, values = list(range(len(texts))), [om.words_in(t) for t in texts], [sketches(t, n) for t in texts]
    for i in range(len(texts)):
        for j in range(i):
            if values[i] & values[j] and of[i] != of[j] and om.similarity(words[i], words[j]) > 0:
                of = [of[j] if x == of[i] else x for x in of]
    return sorted(sorted(i for i in range(len(texts)) if of[i] == c) for c in set(of))


def found(spark, texts, n):
    rows = om.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), sketches=n, k=3, picks=4).collect()
    groups = {}
    for r in rows:
        groups.setdefault(r.class_id, []).append(r.doc_id)
    return sorted(map(sorted, groups.values()))


def edited(words, share, rng, start):
    out = list(words)
    for at in rng.sample(range(start, len(out)), int(share * len(out))):
        out[at] = f"e{rng.randrange(10**6)}"
    return out


def test_pairs_with_one_equal_sketch_in_a_hot_bucket(spark):
    """Texts around one passage that are mostly unlike, so their bucket's heads link nearly none of them, with similar pairs among them."""
    rng = random.Random(4)
    passage = [f"p{i}" for i in range(40)]
    texts = []
    for _ in range(60):
        own = [*passage, *(f"w{rng.randrange(5000)}" for _ in range(40))]
        texts += [" ".join(own), " ".join(edited(own, 0.18, rng, 0))]
    want = classes(texts, 4)
    assert any(len(c) > 1 for c in want) and found(spark, texts, 4) == want


def test_chains_through_linked_members_in_a_large_bucket(spark):
    """x is similar to the head and to y, y isn't similar to the head: many of them in one bucket, the head by least md5."""
    rng = random.Random(5)
    bases = ([f"b{t}x{i}" for i in range(100)] for t in range(100))  # one whose sketch is taken from its first 70 words
    base = next(b for b in bases if sketches(" ".join(b), 1) == sketches(" ".join([*b[:70], *(f"q{i}" for i in range(30))]), 1))
    texts = []
    for _ in range(40):
        x = edited(base, 0.14, rng, 70)
        texts += [" ".join(x), " ".join(edited(x, 0.14, rng, 70))]
    texts = [t for t in texts if hashlib.md5(t.encode()).digest() > hashlib.md5(" ".join(base).encode()).digest()] + [" ".join(base)]
    head = om.words_in(texts[-1])
    assert any(om.similarity(om.words_in(t), head) == 0 for t in texts)
    assert found(spark, texts, 1) == classes(texts, 1)


def crowd_of_unlike_texts(pairs, copies):
    """Texts of one passage and 30 own words, 30 edits apart where 29 are a link: both of a pair share one word more, copies of the first have one edit."""
    rng, passage, texts = random.Random(6), [f"p{i}" for i in range(118)], []
    for t in range(pairs):
        at, own, other = rng.randrange(30), *([f"{side}{t}x{i}" for i in range(30)] for side in "vw")
        other[at] = own[at]
        texts += [[*passage, *own], [*passage, *other]]
    return [" ".join(x) for x in [*texts, *(edited(texts[0][:118], 1 / 118, rng, 0) + texts[0][118:] for _ in range(copies))]]


@pytest.mark.parametrize("options", [{}, {"block": 8}])
def test_links_that_only_crowded_buckets_hold(spark, options):
    """Finer sketches of such texts are crowded too; with small blocks, the copies are a component of several blocks."""
    texts = crowd_of_unlike_texts(60, 30)
    want = classes(texts, 4)
    assert sum(len(c) == 2 for c in want) > 40 and max(map(len, want)) == 32
    rows = om.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), sketches=4, k=3, picks=4, **options).collect()
    of = {r.doc_id: r.class_id for r in rows}
    assert [c for c in want if len({of[i] for i in c}) > 1] == []
    assert all(of[i] in (0, i - i % 2) for i in of) and len({*of.values()}) == 60


@pytest.mark.parametrize("words, edits", [(5, 1), (6, 1), (8, 1), (10, 2), (14, 2), (20, 4), (30, 6), (40, 8), (60, 12), (60, 9), (60, 6), (60, 3), (200, 40), (200, 30), (200, 10)])
def test_recall_of_scattered_edits(spark, words, edits):
    """Pairs at edit similarity 0.8 to 0.95 that are put in one class, out of 200; one word more or less where edits is 1."""
    rng = random.Random(words * 100 + edits)
    texts = []
    for i in range(200):
        a = [f"t{i}x{rng.randrange(10**6)}" for _ in range(words)]
        b = a[:-1] if edits == 1 and i % 2 else edited(a, edits / words + 1e-9, rng, 0)
        assert om.similarity(a, b) >= 1 - edits / words - 1e-9
        texts += [" ".join(a), " ".join(b)]
    rows = om.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    recall = sum(r.class_size == 2 and r.class_id == r.doc_id for r in rows) / 200
    print(f"recall {words} words {edits} edits: {recall:.3f}")
    assert recall >= (0.97 if words <= 40 else 0.9)


def test_sketches_are_as_defined_and_mixed_once(monkeypatch):
    """Words are hashed as words_in gives them, repeats are labelled, the least k-mers are those of full mixing, which isn't run for every seed."""
    odd = ["", "  ", "One", "a_b-C9é", "K ı İ ß", "x\x1cy\x0bz\x00w", "1_000 under_score", "the cat the cat the cat sat", "日本 語 αβγ ΑΒΓ"]
    texts = [*odd, " ".join(str(i * i % 37) for i in range(300)), " ".join(f"é{i * i % 91}" for i in range(500))]
    seeds, mixed = om._mixed(np.arange(1, 33, dtype=np.uint64) * om._M3), om._mixed
    for text in texts:
        words = om._hashed(text)
        assert words.tolist() == [om._WordHashes()[w] for w in om.words_in(text)]
        for k, picks in ((1, 6), (2, 3)):
            grams = om.labelled_grams(words, k)
            assert len(set(grams.tolist())) == len(grams) == max(len(words) - min(k, len(words)) + 1, 0) * bool(len(words))
            want = []
            for at, seed in enumerate(seeds):
                value = np.array([at], np.uint64)
                for i in sorted(np.argsort(mixed(grams ^ seed))[:picks].tolist()):
                    value = mixed(value * om._M3 + grams[i])
                want.append(int(value.view(np.int64)[0]))
            done = []
            monkeypatch.setattr(om, "_mixed", lambda x: done.append(x.size) or mixed(x))
            assert om.sketch(words, seeds, k, picks).tolist() == (want if len(words) else [])
            monkeypatch.setattr(om, "_mixed", mixed)
            assert sum(done) <= 2 * len(words) + picks * len(seeds)  # not words times seeds
