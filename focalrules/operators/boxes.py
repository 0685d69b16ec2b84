"""The two-level box index: stored closed sets with their boxes, a packed tree over the boxes, a lookup from sets to counts, statistics."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from focalrules.functions.itemsets import key_of, level_of, splits
from focalrules.operators import count, mine
from focalrules.operators.packed import Layout
from focalrules.operators.text import Text
from focalrules.session import checkpointed
from focalrules.sources.relations import Relation


#: Up to so many boxes one task reads them; stages of many tasks would cost more than their work.
SMALL = 20_000
#: Up to so many (cell, shape) pairs one task counts the cells, and nothing of a single request is shuffled.
SMALL_PAIRS = 4_000_000


@dataclass
class Stats:
    """What costs are worked out from: per tree level (leaf first) node counts, average extents (share of the domain) and supports; of boxes
    the number, average level, longest level and a histogram of counts."""

    records: int
    cells: int
    domains: dict[str, int]
    boxes: int
    avg_level: float
    max_level: int
    extents: dict[str, float]
    support: float
    levels: list[dict]
    counts: list[int]


def with_extents(sets: DataFrame, rel: Relation) -> DataFrame:
    """lo_, hi_, mask_ of every attribute over the records of given sets, for miners that don't work them out."""
    cells = rel.cells.select("cnt", *(F.col(a).alias(f"_{a}") for a in rel.attrs), *(rel.code(a).alias(f"_c_{a}") for a in rel.attrs), *(rel.bit(a).alias(f"_b_{a}") for a in rel.attrs))
    pattern = F.concat_ws("", *(F.when(F.col(a).isNull(), "0").otherwise("1") for a in rel.attrs))
    shapes = sorted(r[0] for r in sets.select(pattern.alias("p")).distinct().collect())
    parts = []
    for i in range(0, len(shapes), 16):
        chosen = [[F.col(f"_{a}") for a, on in zip(rel.attrs, p) if on == "1"] for p in shapes[i : i + 16]]
        sums = [x for a in rel.attrs for x in (F.min(f"_c_{a}").alias(f"lo_{a}"), F.max(f"_c_{a}").alias(f"hi_{a}"), F.bit_or(f"_b_{a}").alias(f"mask_{a}"))]
        parts.append(cells.groupingSets(chosen, *(F.col(f"_{a}") for a in rel.attrs)).agg(*sums))
    if not parts:
        return sets
    on = reduce(Column.__and__, (F.col(a).eqNullSafe(F.col(f"_{a}")) for a in rel.attrs))
    return sets.join(reduce(DataFrame.unionByName, parts), on).drop(*(f"_{a}" for a in rel.attrs))


def logical(boxes: DataFrame, rel: Relation) -> DataFrame:
    """Boxes that are fixed on a set's own attributes and the whole domain elsewhere."""
    out = boxes
    for a in rel.attrs:
        n = len(rel.domains[a])
        own = F.col(a).isNotNull()
        out = out.withColumns({f"lo_{a}": F.when(own, rel.code(a)).otherwise(1), f"hi_{a}": F.when(own, rel.code(a)).otherwise(n), f"mask_{a}": F.when(own, rel.bit(a)).otherwise(F.lit((1 << n) - 1).cast("long"))})
    return out


def extents_long(boxes: DataFrame, rel: Relation) -> DataFrame:
    """itemset, attr, lo, hi, cnt."""
    parts = F.array(*(F.struct(F.lit(a).alias("attr"), F.col(f"lo_{a}").alias("lo"), F.col(f"hi_{a}").alias("hi")) for a in rel.attrs))
    return boxes.select(key_of(rel.attrs).alias("itemset"), "cnt", F.explode(parts).alias("x")).select("itemset", "x.attr", "x.lo", "x.hi", "cnt")


def children(freq: DataFrame, rel: Relation) -> DataFrame:
    """Pairs (parent, child) of sets where the child has one item more, with the parts of the box that must nest; for checks of the hierarchy."""
    keyed = freq.withColumn("child", key_of(rel.attrs))
    parts = splits(keyed, rel.attrs).filter(F.size(F.split("part", ";")) == F.col("level") - 1)
    above = freq.select(key_of(rel.attrs).alias("part"), F.col("cnt").alias("p_cnt"), *(F.col(f"{s}_{a}").alias(f"p_{s}_{a}") for s in ("lo", "hi") for a in rel.attrs))
    nests = reduce(Column.__and__, ((F.col(f"p_lo_{a}") <= F.col(f"lo_{a}")) & (F.col(f"p_hi_{a}") >= F.col(f"hi_{a}")) for a in rel.attrs))
    return parts.join(above, "part").select(F.col("part").alias("parent"), "child", "p_cnt", F.col("cnt").alias("c_cnt"), (nests & (F.col("p_cnt") >= F.col("cnt"))).cast("int").alias("nests"))


def pack(boxes: DataFrame, rel: Relation, fanout: int = 64) -> DataFrame:
    """All nodes of a packed tree: level (1 leaf), node_id, parent_id, members, max_cnt, lo_/hi_/mask_. Leaves are runs of boxes in interleaved-bit order.

    The number of boxes doesn't depend on the number of records, which is why one ordered window over them is enough.
    """
    filed = boxes if "node_id" in boxes.columns else leaf_of(boxes, rel, fanout)
    spans = [x for a in rel.attrs for x in (F.min(f"lo_{a}").alias(f"lo_{a}"), F.max(f"hi_{a}").alias(f"hi_{a}"), F.bit_or(f"mask_{a}").alias(f"mask_{a}"))]
    level = checkpointed(filed.groupBy("node_id").agg(F.count("*").alias("members"), F.max("cnt").alias("max_cnt"), *spans))
    out, n, height = [level.withColumn("level", F.lit(1))], level.count(), 1
    while n > 1:
        level = level.groupBy(F.floor(F.col("node_id") / fanout).cast("long").alias("node_id")).agg(F.count("*").alias("members"), F.max("max_cnt").alias("max_cnt"), *spans)
        n, height = -(-n // fanout), height + 1
        out.append(level.withColumn("level", F.lit(height)))
    return reduce(DataFrame.unionByName, out).withColumn("parent_id", F.floor(F.col("node_id") / fanout).cast("long"))


def leaf_of(boxes: DataFrame, rel: Relation, fanout: int = 64) -> DataFrame:
    """The boxes with the node_id of their leaf, in the order of pack()."""
    bits = max(len(v) for v in rel.domains.values()).bit_length() + 1
    tile = reduce(Column.__add__, (F.shiftleft(F.shiftright(F.col(f"lo_{a}") + F.col(f"hi_{a}"), bits - 1 - b).bitwiseAND(F.lit(1)).cast("long"), (bits - 1 - b) * len(rel.attrs) + i) for b in range(min(bits, 60 // len(rel.attrs))) for i, a in enumerate(rel.attrs)))
    order = Window.orderBy(tile, F.desc("cnt"), key_of(rel.attrs))
    return boxes.withColumn("node_id", F.floor((F.row_number().over(order) - 1) / fanout).cast("long"))


def overlaps(rel: Relation, within: dict) -> Column:
    """Whether a box or node meets the request's values in every range attribute."""
    return F.expr(meets(rel, within))


def meets(rel: Relation, within: dict) -> str:
    """The same as SQL."""
    return " AND ".join(f"(`mask_{a}` & {rel.mask(a, v)}L) <> 0" for a, v in within.items()) or "true"


def descend(tree: DataFrame, leaves: DataFrame, rel: Relation, within: dict, least: int = 0) -> DataFrame:
    """Boxes that meet the window (and reach the least count), found level by level from the root."""
    height = tree.agg(F.max("level")).first()[0] or 0
    inside = tree.filter(overlaps(rel, within) & (F.col("max_cnt") >= least)).select("level", "node_id", "parent_id")
    alive = None
    for level in range(height, 0, -1):
        here = inside.filter(F.col("level") == level).select("node_id", "parent_id")
        alive = here if alive is None else here.join(alive.select(F.col("node_id").alias("parent_id")), "parent_id", "left_semi")
    if alive is None:
        return leaves
    found = leaves.join(alive.select("node_id"), "node_id", "left_semi")
    return found.filter(overlaps(rel, within) & (F.col("cnt") >= least)).drop("node_id")


def lookup(asked: DataFrame, counts: DataFrame, attrs: list[str], value: str = "cnt") -> DataFrame:
    """itemset, value of each asked set: the largest among the stored sets that hold it (that of its closure)."""
    held = splits(counts, attrs, full=True).select(F.col("part").alias("itemset"), F.col(value))
    most = held.groupBy("itemset").agg(F.max(value).alias(value))
    return asked.select("itemset").distinct().join(most, "itemset")


@dataclass
class BoxIndex:
    rel: Relation
    primary_bp: int
    boxes: DataFrame  # attributes, level, cnt, lo_/hi_/mask_
    kind: str = "tight"
    fanout: int = 64

    def __post_init__(self):
        """Sets and cells get their longs (where codes fit) and stay in memory: neither grows with the records.

        They are checkpointed first: a cached plan with grouping sets isn't recognised where a request joins it with itself.
        """
        self.layout = Layout(self.rel)
        self._nodes: tuple[DataFrame, DataFrame] | None = None
        self._held: list[DataFrame] = []
        self._shapes: list[int] | None = None
        self._sizes: dict[tuple, int] = {}
        if self.layout.fits:
            self.boxes = self.boxes.withColumn("code", self.layout.code({a: F.col(a) for a in self.rel.attrs}))
            cells = checkpointed(self.layout.cells())
            self.pairs = cells.count() << len(self.rel.attrs)
            self.few = self.pairs <= SMALL_PAIRS
            self.cells = (cells.coalesce(1) if self.few else cells).persist()
        boxes = checkpointed(self.boxes)
        self._count = boxes.count()
        self.boxes = (boxes.coalesce(1) if self._count <= SMALL else boxes).persist()
        if self.layout.fits and self.few and self._count <= SMALL:
            self.layout.near = "shuffle_hash"  # both sides are one partition, so nothing is shuffled: a plan is one task, where each broadcast is a job
        self.texts = {"boxes": Text.of(self.boxes)} | ({"cells": Text.of(self.cells)} if self.layout.fits else {})

    @property
    def least(self) -> int:
        return mine.least_count(self.rel.records, self.primary_bp)

    @property
    def shapes(self) -> list[int]:
        """Shapes of the stored sets."""
        if self._shapes is None:
            self._shapes = sorted(r[0] for r in self.boxes.select(self.layout.shape("code")).distinct().collect())
        return self._shapes

    @property
    def n_boxes(self) -> int:
        return self._count

    def focal_size(self, req) -> int:
        """Focal records of a request. The cells of an index don't change, so they are summed once for the same values (the last 1,000 are kept)."""
        at = tuple(sorted((a, tuple(sorted(set(v)))) for a, v in req.within.items()))
        if at not in self._sizes:
            if len(self._sizes) >= 1_000:
                self._sizes.pop(next(iter(self._sizes)))
            cells = self.cells if self.layout.fits else self.rel.cells
            self._sizes[at] = int(cells.filter(req.holds()).agg(F.coalesce(F.sum("cnt"), F.lit(0))).first()[0])
        return self._sizes[at]

    def nodes(self) -> tuple[DataFrame, DataFrame]:
        """The boxes with their leaf and the nodes above, packed once for all requests."""
        if self._nodes is None:
            leaves = checkpointed(leaf_of(self.boxes, self.rel, self.fanout)).persist()
            self._nodes = leaves, checkpointed(pack(leaves, self.rel, self.fanout)).persist()
        return self._nodes

    def hold(self, counted: DataFrame, most: int = 4) -> DataFrame:
        """Keep the counted sets of a request, which its plan reads several times, until `most` newer ones are held."""
        self._held.append(counted.persist())
        while len(self._held) > most:
            self._held.pop(0).unpersist()
        return counted

    def close(self) -> None:
        """Give back the memory."""
        held = [self.boxes, self.rel.cells, *(self._nodes or ()), *self._held]
        for df in [*held, self.cells] if self.layout.fits else held:
            df.unpersist()

    def tree(self) -> DataFrame:
        return self.nodes()[1]

    def stats(self) -> Stats:
        rel = self.rel
        extent = lambda p="": [F.avg((F.col(f"{p}hi_{a}") - F.col(f"{p}lo_{a}") + 1) / len(rel.domains[a])).alias(a) for a in rel.attrs]
        one = self.boxes.agg(F.count("*").alias("n"), F.avg("level").alias("avg"), F.max("level").alias("max"), F.avg("cnt").alias("cnt"), F.percentile("cnt", F.array(*(F.lit(i / 100) for i in range(101)))).alias("h"), *extent()).first()
        levels = [r.asDict() for r in self.tree().groupBy("level").agg(F.count("*").alias("nodes"), F.avg("max_cnt").alias("cnt"), *extent()).orderBy("level").collect()]
        return Stats(rel.records, rel.cells.count(), {a: len(v) for a, v in rel.domains.items()}, one["n"], one["avg"] or 0.0, one["max"] or 0, {a: one[a] or 1.0 for a in rel.attrs}, (one["cnt"] or 0) / max(rel.records, 1), [{"level": x["level"], "nodes": x["nodes"], "support": x["cnt"] / max(rel.records, 1), "extents": {a: x[a] for a in rel.attrs}} for x in levels], [int(x) for x in one["h"] or []])

    def footprint(self, freq: DataFrame | None = None) -> DataFrame:
        """level, stored closed sets and, if given, all frequent sets."""
        stored = self.boxes.groupBy("level").agg(F.count("*").alias("closed"))
        return stored if freq is None else stored.join(freq.groupBy("level").agg(F.count("*").alias("frequent")), "level", "full")

    def save(self, path: str) -> None:
        """Parquet by level, in tile order, so that row groups' ranges act as leaves; domains and thresholds beside it."""
        rel = self.rel
        leaf_of(self.boxes, rel, self.fanout).repartition("level").sortWithinPartitions("level", "node_id").write.mode("overwrite").partitionBy("level").parquet(f"{path}/boxes")
        rel.cells.write.mode("overwrite").parquet(f"{path}/cells")
        about = json.dumps({"name": rel.name, "attrs": rel.attrs, "domains": rel.domains, "records": rel.records, "primary_bp": self.primary_bp, "kind": self.kind, "fanout": self.fanout})
        self.boxes.sparkSession.createDataFrame([(about,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/about")

    @staticmethod
    def load(spark: SparkSession, path: str) -> BoxIndex:
        x = json.loads(spark.read.text(f"{path}/about").first()[0])
        rel = Relation(x["name"], spark.read.parquet(f"{path}/cells"), x["attrs"], x["domains"], x["records"])
        return BoxIndex(rel, x["primary_bp"], spark.read.parquet(f"{path}/boxes").drop("node_id", "code"), x["kind"], x["fanout"])


def build(rel: Relation, primary_bp: int = 100, miner: str = "auto", kind: str = "tight", fanout: int = 64) -> BoxIndex:
    """Mine closed sets at the primary support and keep them with their boxes."""
    least = mine.least_count(rel.records, primary_bp)
    miner = ("cube" if len(rel.attrs) <= mine.CUBE_ATTRS else "levelwise") if miner == "auto" else miner
    if miner == "cube":
        freq = mine.cube(rel, rel.cells, least, boxes=True)
    elif miner == "levelwise":
        freq = with_extents(mine.levelwise(rel, rel.cells, least), rel)
    elif miner == "prefix":
        freq = with_extents(mine.prefix_closed(rel, rel.cells, least), rel)
    else:
        raise ValueError(f"no miner {miner}")
    boxes = mine.close_by_extent(freq, rel.attrs)
    return BoxIndex(rel, primary_bp, logical(boxes, rel) if kind == "logical" else boxes, kind, fanout)


__all__ = ["BoxIndex", "Stats", "asdict", "build", "children", "count", "descend", "extents_long", "leaf_of", "level_of", "logical", "lookup", "overlaps", "pack", "with_extents"]
