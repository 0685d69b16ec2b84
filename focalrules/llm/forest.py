"""Approximate nearest neighbours by a forest of hash prefixes.

Every tree gives a vector a long string of bits, the signs of seeded random projections, and is nothing but the sorted array of those
strings. A query descends in every tree to the range of its longest prefix that any row shares, and then all trees ascend together, one bit
at a time, until their ranges hold enough rows; the rows of the union are measured exactly. Rows are dealt into shards of bounded size by a hash of id
and vector, each a forest of its own of which every query gets its nearest, so a task's memory doesn't grow with the table, and results
don't depend on the partitioning of the input; queries are sent in blocks of bounded size. Unrelated vectors of many dimensions are almost
equally far apart, so `share` has to be large for them: the work is queries x rows x share then.

Cases: vectors that are null, empty, all zero or hold a null or non-finite component take no part, nor do rows whose id is null; rows that
repeat an id are candidates each, and a query id that repeats asks once, with its least vector (its own row is one that has both); a query
only meets vectors of its own length; equal vectors are in the same ranges, ties go to the smaller id; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from focalrules.llm.common import checkpointed

SHARD_ROWS = 16_384


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """vec_id, vector (double) of the rows that take part."""
    v = F.col("vector")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector")).filter(F.col("vec_id").isNotNull())
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return rows.filter(v.isNotNull() & finite & F.exists(v, lambda x: x != 0.0))


def projections(size: int, trees: int, bits: int, seed: int) -> np.ndarray:
    return np.random.default_rng([seed, size]).standard_normal((size, trees * bits))


def strings(x: np.ndarray, planes: np.ndarray, trees: int, bits: int) -> np.ndarray:
    """Bit strings as integers, one row for each tree, the first bit the highest."""
    out = np.zeros((trees, len(x)), np.uint32)
    for at in range(0, len(x), 2048):
        signs = (x[at : at + 2048] @ planes > 0).reshape(-1, trees, bits)
        packed = np.zeros(signs.shape[:2], np.uint32)
        for b in range(bits):
            packed = packed << np.uint32(1) | signs[:, :, b]
        out[:, at : at + 2048] = packed.T
    return out


class Forest:
    """The sorted arrays of one shard."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, trees: int, bits: int, seed: int):
        self.ids, self.x, self.trees, self.bits = ids, x, trees, bits
        self.planes = projections(x.shape[1], trees, bits, seed)
        codes = strings(x, self.planes, trees, bits)
        self.order = np.argsort(codes, axis=1, kind="stable").astype(np.int32)
        self.codes = np.take_along_axis(codes, self.order, axis=1)

    def ranges(self, codes: np.ndarray, bit: int) -> tuple[np.ndarray, np.ndarray]:
        """For each tree and query: where the rows begin and end that share the query's first `bit` bits."""
        low = codes >> np.uint32(self.bits - bit) << np.uint32(self.bits - bit)
        high = low + np.uint32((1 << self.bits - bit) - 1)
        begin, end = np.empty(codes.shape, np.int32), np.empty(codes.shape, np.int32)
        for t in range(self.trees):
            begin[t] = np.searchsorted(self.codes[t], low[t], "left")
            end[t] = np.searchsorted(self.codes[t], high[t], "right")
        return begin, end

    def search(self, ids: np.ndarray, q: np.ndarray, k: int, share: float, floor: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(position of the query, id, distance) of the k nearest candidates of each query, its own row left out."""
        enough = max(share * len(self.ids), floor, 4 * k)
        by_id = np.argsort(self.ids, kind="stable")
        own_from, own_to = (np.searchsorted(self.ids[by_id], ids, side) for side in ("left", "right"))
        codes = strings(q, self.planes, self.trees, self.bits)
        open_ = np.arange(len(q))
        begin, end = np.zeros(codes.shape, np.int32), np.full(codes.shape, len(self.ids), np.int32)
        for bit in range(self.bits, 0, -1):  # ascend until the ranges hold enough
            b, e = self.ranges(codes[:, open_], bit)
            done = (e - b).sum(axis=0) >= enough
            begin[:, open_[done]], end[:, open_[done]] = b[:, done], e[:, done]
            open_ = open_[~done]
            if not len(open_):
                break
        rows, found, far = [], [], []
        for i in range(len(q)):
            hit = np.zeros(len(self.ids), bool)
            for t in range(self.trees):
                hit[self.order[t, begin[t, i] : end[t, i]]] = True
            for own in by_id[own_from[i] : own_to[i]]:
                if np.array_equal(self.x[own], q[i]):
                    hit[own] = False
                    break
            at = np.flatnonzero(hit)
            d = np.sqrt(((self.x[at] - q[i]) ** 2).sum(axis=1))
            if len(at) > k:
                near = np.flatnonzero(d <= np.partition(d, k - 1)[k - 1])
                at, d = at[near], d[near]
            best = np.lexsort((self.ids[at], d))[:k]
            rows.append(np.full(len(best), i))
            found.append(self.ids[at[best]])
            far.append(d[best])
        return np.concatenate(rows), np.concatenate(found), np.concatenate(far)


def _by_length(ids: list, lists: list) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Vectors of Arrow list columns as matrices, by their length."""
    out: dict[int, list] = {}
    for i, column in zip(ids, lists):
        ends = column.offsets.to_numpy()
        values, sizes = column.values.to_numpy(), np.diff(ends)
        for n in np.unique(sizes):
            at = np.flatnonzero(sizes == n)
            out.setdefault(int(n), []).append((i[at], values[ends[at][:, None] + np.arange(n)]))
    return {n: (np.concatenate([a for a, _ in x]), np.concatenate([b for _, b in x])) for n, x in out.items()}


def nearest(vectors: DataFrame, k: int = 10, query_step: int = 100, trees: int = 64, bits: int = 24, share: float = 0.6, floor: int = 4096, seed: int = 5, query_bytes: int = 16 << 20, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score (Euclidean distance): the k nearest found of every row whose id is divisible by query_step.

    share: candidates gathered from a shard's trees together, as a part of the shard's rows, before repeats among trees are removed; floor: the
    least number of them. query_bytes: vectors of queries in one broadcast, about.
    """
    rows = usable(vectors, id_col, vector_col)
    asked = rows.filter(F.col("vec_id") % query_step == 0).groupBy("vec_id").agg(F.min("vector").alias("vector"))
    known = asked.agg(F.sum(F.size("vector") * 8 + 8).alias("bytes")).first()["bytes"] or 0
    blocks = max(1, -(-known // query_bytes))
    shards = max(1, -(-rows.count() // SHARD_ROWS))
    dealt = rows.withColumn("shard", F.pmod(F.xxhash64("vec_id", "vector"), F.lit(shards)).cast("int")).repartition("shard").sortWithinPartitions("shard", "vec_id", "vector")
    if blocks > 1:
        dealt, asked = checkpointed(dealt), checkpointed(asked)
    out = None
    for block in range(blocks):
        part = asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == block).collect()
        found, shared = _searched(dealt, part, k, trees, bits, share, floor, seed)
        if blocks > 1:  # so that no two blocks are held at once
            found = checkpointed(found)
            shared.unpersist()
        out = found if out is None else out.union(found)
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    ranked = out.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def _searched(dealt: DataFrame, queries: list, k: int, trees: int, bits: int, share: float, floor: int, seed: int):
    """The nearest of one block of queries in every shard, and the broadcast block."""
    by_length: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for n in {len(r.vector) for r in queries}:
        some = [r for r in queries if len(r.vector) == n]
        by_length[n] = (np.array([r.vec_id for r in some], np.int64), np.array([r.vector for r in some], np.float64))
    shared = dealt.sparkSession.sparkContext.broadcast(by_length)

    def search(ids: list, lists: list):
        for n, (own, x) in sorted(_by_length(ids, lists).items()):
            if n in shared.value:
                query_ids, q = shared.value[n]
                at, found, far = Forest(own, x, trees, bits, seed).search(query_ids, q, k, share, floor)
                yield pa.RecordBatch.from_arrays([pa.array(query_ids[at]), pa.array(found), pa.array(far)], names=["query_id", "vec_id", "score"])

    def run(batches):
        ids, lists, held = [], [], None  # a shard's rows come one after the other
        for batch in batches:
            shards = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(shards[1:] != shards[:-1]) + 1), len(shards)]
            for a, b in zip(cuts, cuts[1:]):
                if b > a:
                    if held is not None and shards[a] != held:
                        yield from search(ids, lists)
                        ids, lists = [], []
                    held = shards[a]
                    some = batch.slice(a, b - a)
                    ids.append(some.column(1).to_numpy(zero_copy_only=False))
                    lists.append(some.column(2))
        if ids:
            yield from search(ids, lists)

    return dealt.select("shard", "vec_id", "vector").mapInArrow(run, "query_id long, vec_id long, score double"), shared
