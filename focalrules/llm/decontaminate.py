"""Benchmark decontamination: fingerprints of item-sized windows, found within a Hamming radius by a multi-index, verified exactly.

Words are lower-cased runs of letters and digits; shingles are hashes of k words (5, or all words of a shorter item). A window has as many
shingles as the item (or is a whole shorter text). Its 64-bit SimHash adds up the bits of its shingles, each as often as it occurs. The
multi-index cuts fingerprints into 8 blocks; two fingerprints within distance 23 agree in some block but for at most 2 bits, so every item
is filed under all block values within 2 bits, and looking up a window's 8 blocks finds all items within the radius. Those are verified by
the weighted similarity sum(min) / sum(max) over shingle counts, at least `similarity`.

A window that shares too few shingles with the items of its size together can't reach the similarity with any of them, so no fingerprint is
made for it. Nor can a text hold such a window if too few of every few shingles (`_stride`) are the benchmark's, so only texts that pass are
looked through shingle by shingle. Both are bounds, not samples. Windows of equal shingles are fingerprinted once, however many documents hold them. DataFrame
functions only. The benchmark is worked through in blocks of at most block_shingles shingles, so what a plan holds is bounded.

Cases: null and empty texts and items have no shingle and match nothing; texts are used whole; rows that repeat give one result (of the best
window, the first on ties); rows whose id is null are reported together under null; empty tables give an empty result; other columns are
ignored.
"""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import checkpointed, words_of

BLOCKS, BLOCK_BITS, BLOCK_RADIUS = 8, 8, 2
RADIUS = BLOCKS * (BLOCK_RADIUS + 1) - 1
#: All values of a block that differ in at most BLOCK_RADIUS bits, as masks.
MASKS = [sum(1 << b for b in bits) for r in range(BLOCK_RADIUS + 1) for bits in combinations(range(BLOCK_BITS), r)]

_SIMHASH = "aggregate(sequence(0, 63), 0L, (f, b) -> f | if(2 * aggregate({0}, 0, (s, h) -> s + cast(shiftright(h, b) & 1L as int)) > size({0}), shiftleft(1L, b), 0L))"
_SHARED = "aggregate(array_distinct({0}), 0, (s, x) -> s + least(size(filter({0}, y -> y = x)), size(filter({1}, y -> y = x))))"


def _shingles(words: str, k: int) -> str:
    hashed = f"xxhash64({', '.join(f'{words}[i + {j}]' for j in range(k))})"
    return f"if(size({words}) < {k}, cast(array() as array<bigint>), transform(sequence(0, size({words}) - {k}), i -> {hashed}))"


def _in(value: str, hashes: set[int]) -> str:
    return f"{value} IN ({', '.join(f'{h}L' if h > -(2**63) else 'bigint(-9223372036854775808)' for h in sorted(hashes))})"


def _needed(width: str, n: str, similarity: float) -> str:
    """Shingles that a window of that width must share with an item of n shingles to be similar."""
    return f"cast(ceil({similarity} * ({width} + {n}) / {1 + similarity} - 1e-9) as int)"


def items_of(benchmark: DataFrame, shingle: int = 5, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """item_id, k, shingles, n and fingerprint of every item that has words."""
    words = benchmark.select(F.col(id_col).alias("item_id"), words_of(F.col(text_col)).alias("words")).filter("size(words) > 0")
    cut = " ".join(f"when least({shingle}, size(words)) = {k} then {_shingles('words', k)}" for k in range(1, shingle + 1))
    items = words.select("item_id", F.expr(f"least({shingle}, size(words))").alias("k"), F.expr(f"case {cut} end").alias("shingles"))
    return items.select("item_id", "k", "shingles", F.size("shingles").alias("n"), F.expr(_SIMHASH.format("shingles")).alias("fingerprint"))


def _stride(sizes: list[int], similarity: float) -> tuple[int, int]:
    """The widest step (8 at most) at whose multiples every similar window of those sizes holds known shingles, and how many at least.

    A window of width w holds floor(w / step) multiples or more, and all but w - needed of its shingles are known. From step 2 on that bound
    falls as w grows, so the widest windows decide.
    """
    for step in range(8, 1, -1):
        least = min(2 * similarity * n / (1 + similarity) - n + (n - step + 1) / step for n in sizes)
        if least > 1e-6:
            return step, math.ceil(least - 1e-6)
    return 1, 1


def _windows(docs: DataFrame, items: DataFrame, k: int, similarity: float) -> DataFrame:
    """Windows (doc_id, text_hash, n, start, grams) that share enough shingles with the given items of n shingles together."""
    known: dict[int, set[int]] = {}
    for n, h in items.select("n", F.explode("shingles")).distinct().collect():
        known.setdefault(n, set()).add(h)
    step, least = _stride(sorted(known), similarity)
    every = _in("xxhash64(" + ", ".join(f"words[i + {j}]" for j in range(k)) + ")", set().union(*known.values()))
    seen = f"size(filter(sequence(0, size(words) - {k}, {step}), i -> {every}))"
    # not filters: they would be pushed down and work out the words anew for every shingle
    some = F.expr(f"if(if(size(words) < {k}, 0, {seen}) >= {least}, array(words), array())")
    texts = docs.select("doc_id", "text_hash", F.explode(some).alias("words"))
    grams = texts.select("doc_id", "text_hash", F.expr(_shingles("words", k)).alias("grams"))
    hits = grams.withColumn("hits", F.expr(f"filter(sequence(0, size(grams) - 1), i -> {_in('grams[i]', set().union(*known.values()))})"))
    by_size = ", ".join(f"named_struct('n', {n}, 'hits', filter(hits, i -> {_in('grams[i]', known[n])}))" for n in sorted(known))
    enough = F.expr(f"filter(array({by_size}), s -> size(s.hits) >= {_needed('least(s.n, size(grams))', 's.n', similarity)})")
    kept = checkpointed(hits.select("doc_id", "text_hash", "grams", F.explode(enough).alias("at")).select("doc_id", "text_hash", "grams", "at.n", "at.hits"))
    sized = kept.withColumn("width", F.expr("least(n, size(grams))")).withColumn("need", F.expr(_needed("width", "n", similarity)))
    first, last = "hits[j]", "hits[j + need - 1]"
    low = f"greatest(0, {last} - width + 1, if(j > 0, hits[j - 1] + 1, 0))"
    high = f"least({first}, size(grams) - width)"
    starts = f"flatten(transform(sequence(0, size(hits) - need), j -> if({last} - {first} < width and {low} <= {high}, sequence({low}, {high}), cast(array() as array<int>))))"
    found = sized.filter("width >= need").select("doc_id", "text_hash", "n", "width", "grams", F.explode(F.expr(starts)).alias("start"))
    return found.select("doc_id", "text_hash", "n", "start", F.expr("slice(grams, start + 1, width)").alias("grams"))


def _matches(docs: DataFrame, items: DataFrame, k: int, similarity: float) -> DataFrame:
    windows = _windows(docs, items, k, similarity).withColumns({"k1": F.xxhash64("grams"), "k2": F.hash("grams")})
    texts = windows.groupBy("n", "k1", "k2").agg(F.min("grams").alias("grams"))
    texts = texts.withColumn("fingerprint", F.expr(_SIMHASH.format("grams")))
    block = f"cast(shiftright(fingerprint, b * {BLOCK_BITS}) & {2**BLOCK_BITS - 1}L as int)"
    blocks = F.expr(f"explode(transform(sequence(0, {BLOCKS - 1}), b -> named_struct('b', b, 'v', {block})))")
    asked = texts.select("n", "k1", "k2", "grams", "fingerprint", blocks.alias("at"))
    filed = items.select("item_id", F.col("n").alias("item_n"), F.col("shingles"), F.col("fingerprint").alias("item_fingerprint"), blocks.alias("key"))
    filed = filed.select("*", F.explode(F.array(*map(F.lit, MASKS))).alias("mask")).select("item_id", "item_n", "shingles", "item_fingerprint", F.col("key.b").alias("item_b"), F.col("key.v").bitwiseXOR(F.col("mask")).alias("item_v"))
    same = (F.col("n") == F.col("item_n")) & (F.col("at.b") == F.col("item_b")) & (F.col("at.v") == F.col("item_v"))
    near = asked.join(filed, same).filter(F.bit_count(F.col("fingerprint").bitwiseXOR(F.col("item_fingerprint"))) <= RADIUS)
    near = near.dropDuplicates(["n", "k1", "k2", "item_id"])
    shared = near.withColumn("shared", F.expr(_SHARED.format("grams", "shingles")))
    measured = shared.withColumn("similarity", F.expr("shared / (size(grams) + size(shingles) - shared)")).filter(F.col("similarity") >= similarity)
    measured = measured.select(F.col("n").alias("_n"), F.col("k1").alias("_k1"), F.col("k2").alias("_k2"), "item_id", "similarity")
    on = (F.col("n") == F.col("_n")) & (F.col("k1") == F.col("_k1")) & (F.col("k2") == F.col("_k2"))
    return windows.select("doc_id", "text_hash", "n", "k1", "k2", "start", F.size("grams").alias("width")).join(measured, on).select("doc_id", "text_hash", "item_id", "similarity", "start", F.expr(f"width + {k - 1}").alias("n_words"))


def find_leaks(docs: DataFrame, benchmark: DataFrame, similarity: float = 0.8, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text", block_shingles: int = 50_000) -> DataFrame:
    """doc_id, text_hash (of the whole text), item_id, similarity, start and n_words (of the window) for every document text and item that are similar."""
    items = checkpointed(items_of(benchmark, shingle))
    counts = {r.k: r for r in items.groupBy("k").agg(F.sum("n").alias("shingles")).collect()}
    words = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("text_hash"), words_of(F.col(text_col)).alias("words"))
    parts = []
    for k, row in sorted(counts.items()):
        n = -(-row.shingles // block_shingles)
        for i in range(n):
            some = items.filter((F.col("k") == k) & (F.pmod(F.xxhash64("item_id", "shingles"), F.lit(n)) == i))
            if not some.isEmpty():
                parts.append(_matches(words, some, k, similarity))
    if not parts:
        kind = benchmark.schema["item_id"].dataType.simpleString()
        return words.limit(0).select("doc_id", "text_hash", F.lit(None).cast(kind).alias("item_id"), F.lit(0.0).alias("similarity"), F.lit(0).alias("start"), F.lit(0).alias("n_words"))
    best = F.max(F.struct("similarity", (-F.col("start")).alias("start"), "n_words")).alias("best")
    found = reduce(DataFrame.unionByName, parts).groupBy("doc_id", "text_hash", "item_id").agg(best)
    return found.select("doc_id", "text_hash", "item_id", "best.similarity", (-F.col("best.start")).alias("start"), "best.n_words")


def leaks_by_document(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, similarity, start, n_words: one row for each document id and item."""
    found = find_leaks(docs, benchmark).groupBy("doc_id", "item_id").agg(F.max(F.struct("similarity", (-F.col("start")).alias("start"), "n_words")).alias("best"))
    return found.select("doc_id", "item_id", "best.similarity", (-F.col("best.start")).alias("start"), "best.n_words")


def without_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that hold no item, with all their columns."""
    bad = find_leaks(docs, benchmark, id_col=id_col, text_col=text_col).select(F.col("doc_id").alias("_leaky"), F.col("text_hash").alias("_leaky_text")).distinct()
    return docs.join(bad, docs[id_col].eqNullSafe(F.col("_leaky")) & (F.xxhash64(docs[text_col]) == F.col("_leaky_text")), "left_anti")
