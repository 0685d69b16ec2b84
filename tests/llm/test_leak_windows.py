"""Windows that op3 fingerprints: none that can't match, all that do, against brute force."""

import collections
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from focalrules.llm import decontaminate
from focalrules.llm.common import words_of


def windows(spark, texts, items, similarity=0.8):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").select("doc_id", F.xxhash64("text").alias("text_hash"), words_of(F.col("text")).alias("words"))
    bench = decontaminate.items_of(spark.createDataFrame(list(enumerate(items)), "item_id long, text string"))
    return {(r.doc_id, r.n, r.start) for r in decontaminate._windows(docs, bench, 5, similarity).select("doc_id", "n", "start").collect()}


def test_windows_of_other_sizes(spark):
    long, short = [f"a{i}" for i in range(60)], [f"b{i}" for i in range(20)]
    found = windows(spark, [" ".join(["x", *long, "y"]), " ".join(short[:10] + long[:10])], [" ".join(long), " ".join(short)])
    assert found and {(doc, n) for doc, n, _ in found} == {(0, 56)}  # no window of 16 shingles holds a part of the item of 16


@pytest.mark.parametrize("similarity", [0.6, 0.8, 1.0])
def test_windows_reach_every_match(spark, similarity):
    rng = np.random.default_rng(7)
    items = [[f"w{x}" for x in rng.integers(0, 2000, n)] for n in (15, 16, 19, 23, 40, 59)]
    texts = []
    for item in items:
        for ahead in range(9):
            for edits in (0, 1, 2):
                copy = list(item)
                for i in range(edits):
                    copy[(-1 - i, i)[ahead % 2] if edits < 2 or ahead < 6 else int(rng.integers(len(copy)))] = "new"
                texts.append([*(f"p{j}" for j in range(ahead)), *copy, *(f"q{j}" for j in range(int(rng.integers(0, 9))))])
        texts += [item[: -(-len(item) * 9 // 10)], item[:8], []]
    found, want = windows(spark, map(" ".join, texts), map(" ".join, items), similarity), set()
    grams = lambda x: [tuple(x[j : j + 5]) for j in range(len(x) - 4)]
    for d, text in enumerate(texts):
        for item in items:
            s, g = grams(text), collections.Counter(grams(item))
            n = sum(g.values())
            width = min(n, len(s))
            for start in range(len(s) - width + 1) if s else ():
                w = collections.Counter(s[start : start + width])
                if sum((w & g).values()) >= similarity * sum((w | g).values()) - 1e-9:
                    want.add((d, n, start))
    assert len(want) >= 50 and want <= found


@pytest.mark.parametrize("similarity", [0.3, 0.5, 0.8, 0.9, 1.0])
def test_stride_is_a_bound(similarity):
    for sizes in ([1], [4], [9, 200], [11, 12, 55], [16, 30], [100], [1000]):
        step, least = decontaminate._stride(sizes, similarity)
        assert least >= 1
        for n in sizes:
            for width in range(1, n + 1):
                need = math.ceil(similarity * (width + n) / (1 + similarity) - 1e-9)
                assert width < need or width // step - (width - need) >= least
    assert decontaminate._stride([11, 55], 0.8) == (5, 1) and decontaminate._stride([1, 55], 0.8) == (1, 1)


def test_words_of(spark):
    texts = [None, "", " ", "!!", " ÄB, c_d\n1é  ", "x", ".x", "x."]
    rows = spark.createDataFrame(list(enumerate(texts)), "i long, t string").select("i", words_of(F.col("t")).alias("w")).collect()
    assert [r.w for r in sorted(rows)] == [[], [], [], [], ["äb", "c", "d", "1é"], ["x"], ["x"], ["x"]]
