"""Mixing sources to target weights, where a document may belong to several sources.

Documents are aggregated by membership pattern (the set of their sources). A min-cost flow on that small graph routes words from patterns to
the sources' quotas: a pattern's first reading of its words costs nothing, each further one costs more (convex), so no document is repeated
while another of a source that needs words is unused. What flows out of a pattern is then taken from its documents in a seeded order, whose
running sums come from sums of hash buckets and a running sum inside each bucket: no pattern meets in one task, however large.

Cases: a null text has no words; null sources are a source of their own, last in order; documents without words are kept at no cost as far
as their pattern is read; equal rows are taken one by one; an empty table gives an empty result; other columns pass through untouched or
are ignored. The number of patterns, the only thing collected, is checked against max_patterns.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from focalrules.llm.common import checkpointed, running_offsets


def word_count(text: Column) -> Column:
    """Runs of characters that aren't ASCII white space."""
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def capped_targets(sizes: dict, weights: dict, share: float = 1.5, cap: float = 2.0) -> dict:
    """Targets in proportion to weights that sum to share of all sizes; none over cap times its source's size, the excess reshared."""
    left, free, out = share * sum(sizes.values()), dict(weights), {}
    while free:
        unit = left / sum(free.values())
        over = [s for s, w in free.items() if unit * w > cap * sizes[s]]
        if not over:
            return out | {s: unit * w for s, w in free.items()}
        for s in over:
            out[s] = cap * sizes[s]
            left -= out[s]
            del free[s]
    return out


def min_cost_flow(supply: list[int], edges: list[tuple[int, int]], quota: list[int], costs: list[int]) -> dict[tuple[int, int], int]:
    """Flow on pattern -> source edges of least cost among those of largest total.

    Pattern p sends up to supply[p] at each of the costs in turn. Augments along shortest paths with potentials.
    """
    np_, ns = len(supply), len(quota)
    start, end = np_ + ns, np_ + ns + 1
    graph: list[list[list[int]]] = [[] for _ in range(end + 1)]  # [to, left, cost, index of the way back]

    def connect(a: int, b: int, capacity: int, cost: int) -> None:
        graph[a].append([b, capacity, cost, len(graph[b])])
        graph[b].append([a, 0, -cost, len(graph[a]) - 1])

    for p, n in enumerate(supply):
        for cost in costs:
            connect(start, p, n, cost)
    for p, s in edges:
        connect(p, np_ + s, supply[p] * len(costs), 0)
    for s, n in enumerate(quota):
        connect(np_ + s, end, n, 0)
    potential = [0] * (end + 1)
    while True:
        reach: list[float] = [float("inf")] * (end + 1)
        came: list[tuple[int, int] | None] = [None] * (end + 1)
        reach[start] = 0
        heap = [(0, start)]
        while heap:
            d, a = heapq.heappop(heap)
            if d > reach[a]:
                continue
            for i, (b, left, cost, _) in enumerate(graph[a]):
                if left > 0 and (e := d + cost + potential[a] - potential[b]) < reach[b]:
                    reach[b], came[b] = e, (a, i)
                    heapq.heappush(heap, (e, b))
        if came[end] is None:
            break
        for a in range(end + 1):
            if reach[a] < float("inf"):
                potential[a] += int(reach[a])
        push, b = max(quota), end
        while b != start:
            a, i = came[b]
            push = min(push, graph[a][i][1])
            b = a
        b = end
        while b != start:
            a, i = came[b]
            graph[a][i][1] -= push
            graph[b][graph[a][i][3]][1] += push
            b = a
    return {(p, b - np_): graph[b][back][1] for p in range(np_) for b, _, _, back in graph[p] if np_ <= b < start and graph[b][back][1] > 0}


def cyclic_weights(names: list, weights: tuple = (3, 1, 2)) -> dict:
    """Weights repeating over the names by code point, None last."""
    ordered = sorted(names, key=lambda x: (x is None, x or ""))
    return {s: weights[i % len(weights)] for i, s in enumerate(ordered)}


def mix(docs: DataFrame, size: Column, sources: Column, weights: Callable[[list], dict] = cyclic_weights, share: float = 1.5, most_reads: int = 2, seed: int = 17, order_by: tuple[str, ...] = ("doc_id", "text"), bucket_rows: int = 20_000, max_patterns: int = 200_000) -> DataFrame:
    """The input's columns with _size, _sources, _source_size and _target (of the first source of the document), _copies and _taken.

    sources: an array of names for each row, of which a null is a name as well. Documents are read up to most_reads times.
    """
    base = docs.withColumns({"_size": size, "_sources": F.array_sort(F.array_distinct(sources)), "_order": F.xxhash64(F.lit(seed), *order_by)})
    patterns = base.groupBy("_sources").agg(F.sum("_size").cast("long").alias("size"), F.count("*").alias("n"))
    found = patterns.limit(max_patterns + 1).collect()
    if len(found) > max_patterns:
        raise ValueError(f"over {max_patterns} membership patterns; merge rare sources first")
    found.sort(key=lambda r: [(x is None, x or "") for x in r._sources])
    names = sorted({s for r in found for s in r._sources}, key=lambda x: (x is None, x or ""))
    at = {s: i for i, s in enumerate(names)}
    sizes = {s: 0 for s in names}
    for r in found:
        for s in r._sources:
            sizes[s] += r["size"]
    targets = capped_targets(sizes, weights(names), share, float(most_reads)) if names else {}
    flow = min_cost_flow([r["size"] for r in found], [(p, at[s]) for p, r in enumerate(found) for s in r._sources], [round(targets[s]) for s in names], list(range(most_reads)))
    plan = []
    for p, r in enumerate(found):
        read = sum(flow.get((p, at[s]), 0) for s in r._sources)
        first = r._sources[0] if r._sources else None
        plan.append((p, r._sources, r["size"], read, sizes.get(first, 0), float(targets.get(first, 0.0))))
    buckets = max(64, -(-max((r["n"] for r in found), default=0) // bucket_rows))
    spark = docs.sparkSession
    kind = base.schema["_sources"].dataType.simpleString()
    routes = F.broadcast(spark.createDataFrame(plan, f"_pattern int, _is {kind}, _words long, _read long, _source_size long, _target double"))
    numbered = base.join(routes, F.col("_sources").eqNullSafe(F.col("_is"))).withColumn("_bucket", F.pmod(F.shiftrightunsigned("_order", 20), F.lit(buckets)).cast("int"))
    offsets = running_offsets(numbered.groupBy("_pattern", "_bucket").agg(F.sum("_size").alias("_n")), ["_pattern"], "_bucket", {"_n": "_before"})
    inside = Window.partitionBy("_pattern", "_bucket").orderBy("_order", *order_by).rowsBetween(Window.unboundedPreceding, -1)
    placed = numbered.join(offsets.hint("shuffle_merge"), ["_pattern", "_bucket"]).withColumn("_at", F.col("_before") + F.coalesce(F.sum("_size").over(inside), F.lit(0)))
    # a reading takes a document if its middle lies before the end of what is read
    middle = F.col("_at") * 2 + F.col("_size")
    copies = sum(((middle + F.lit(2 * k) * F.col("_words")) < F.col("_read") * 2).cast("int") for k in range(most_reads))
    return placed.withColumn("_copies", copies).withColumn("_taken", F.col("_copies") * F.col("_size")).drop("_pattern", "_is", "_bucket", "_before", "_n_total", "_before_total", "_order", "_at", "_words", "_read")


def mix_documents(docs: DataFrame, seed: int = 17) -> DataFrame:
    """Digest of the mix of a documents table: doc_id, size, source_size, target, taken."""
    rows = checkpointed(docs.select("doc_id", "source", word_count(F.col("text")).alias("_words_in_text"), F.xxhash64("text").alias("_text")))  # texts are read once
    mixed = mix(rows, F.col("_words_in_text"), F.array("source"), seed=seed, order_by=("doc_id", "_text"))
    return mixed.select("doc_id", F.col("_size").alias("size"), F.col("_source_size").alias("source_size"), F.col("_target").alias("target"), F.col("_taken").cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, seed: int = 17) -> DataFrame:
    """The documents of the mix themselves, each as often as it is read, with the input's columns."""
    columns = [F.col(c) for c in docs.columns]
    mixed = mix(docs, word_count(F.col("text")), F.array("source"), seed=seed, order_by=("doc_id", "text"))
    return mixed.filter("_copies > 0").select(*columns, F.explode(F.sequence(F.lit(1), F.col("_copies"))).alias("_copy")).drop("_copy")
