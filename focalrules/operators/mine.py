"""Frequent, closed and maximal itemsets of a relation's cells. Every miner returns the attribute columns (null: not in the set), level, cnt."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.functions.itemsets import from_key, items_of, key_of, level_of, splits
from focalrules.session import checkpointed
from focalrules.sources.relations import Relation

CUBE_ATTRS = 7


def _any(columns: list[Column]) -> Column:
    return reduce(Column.__or__, columns, F.lit(False))


def least_count(total: int, bp: int) -> int:
    """The least count that is a share of bp basis points of the total; at least 1."""
    return max(1, -(-bp * total // 10_000))


def cube(rel: Relation, cells: DataFrame, min_count: int, attrs: list[str] | None = None, boxes: bool = False, max_level: int | None = None) -> DataFrame:
    """All itemsets with at least min_count records, by grouping sets in one aggregation. With boxes: lo_, hi_ and mask_ of every attribute."""
    attrs = attrs or rel.attrs
    if len(attrs) > CUBE_ATTRS and max_level is None:
        raise ValueError(f"a cube over {len(attrs)} attributes; give max_level or mine level by level")
    keyed = cells.select("*", *(rel.code(a).alias(f"_c_{a}") for a in rel.attrs), *(rel.bit(a).alias(f"_b_{a}") for a in rel.attrs)) if boxes else cells
    sums = [F.sum("cnt").cast("long").alias("cnt")]
    if boxes:
        for a in rel.attrs:
            sums += [F.min(f"_c_{a}").alias(f"lo_{a}"), F.max(f"_c_{a}").alias(f"hi_{a}"), F.bit_or(f"_b_{a}").alias(f"mask_{a}")]
    sets = [list(x) for n in range(1, min(len(attrs), max_level or len(attrs)) + 1) for x in combinations(attrs, n)]
    grouped = keyed.groupingSets([[F.col(a) for a in x] for x in sets], *(F.col(a) for a in attrs)).agg(*sums)
    return grouped.filter((F.col("cnt") >= min_count) & ~_any([F.coalesce(F.col(a) == "", F.lit(False)) for a in attrs])).withColumn("level", level_of(attrs))


def close_by_extent(freq: DataFrame, attrs: list[str]) -> DataFrame:
    """Closed sets among those with boxes: every attribute that has one value in all records of the set is in the set."""
    outside = [(F.col(f"lo_{a}") == F.col(f"hi_{a}")) & F.col(a).isNull() for a in attrs]
    return freq.filter(~_any(outside))


def closure(freq: DataFrame, rel: Relation) -> DataFrame:
    """key of each set and of its closure, which adds the attributes of one value."""
    whole = freq
    for a in rel.attrs:
        whole = whole.withColumn(f"_full_{a}", F.when(F.col(f"lo_{a}") == F.col(f"hi_{a}"), F.get(F.array(*map(F.lit, rel.domains[a])), F.col(f"lo_{a}") - 1)))
    closed = whole.select(key_of(rel.attrs).alias("itemset"), "cnt", *(F.col(f"_full_{a}").alias(a) for a in rel.attrs))
    return closed.select("itemset", key_of(rel.attrs).alias("closure"), "cnt")


def supersets_of(freq: DataFrame, attrs: list[str], value: str = "cnt") -> DataFrame:
    """itemset, most: the largest count of any strict superset among the given sets, for every strict subset of theirs."""
    parts = splits(freq, attrs).select(F.col("part").alias("itemset"), F.col(value).alias("most"))
    return parts.groupBy("itemset").agg(F.max("most").alias("most"))


def close_by_superset(freq: DataFrame, attrs: list[str]) -> DataFrame:
    """Closed sets: no strict superset has the same count."""
    above = supersets_of(freq, attrs)
    keyed = freq.withColumn("itemset", key_of(attrs))
    return keyed.join(above.filter("most is not null"), (keyed["itemset"] == above["itemset"]) & (keyed["cnt"] == above["most"]), "left_anti").drop("itemset")


def maximal(freq: DataFrame, attrs: list[str]) -> DataFrame:
    """Sets without any frequent strict superset."""
    keyed = freq.withColumn("itemset", key_of(attrs))
    return keyed.join(supersets_of(freq, attrs).select("itemset"), "itemset", "left_anti").drop("itemset")


def levelwise(rel: Relation, cells: DataFrame, min_count: int, max_level: int | None = None) -> DataFrame:
    """Level by level: sets of one more item whose subsets are all frequent, then counted; every level is checkpointed.

    Two sets that agree but for their last items (in attribute order) give a candidate.
    """
    from focalrules.operators.count import auto

    attrs = rel.attrs
    place = F.create_map(*(x for i, a in enumerate(attrs) for x in (F.lit(a), F.lit(i))))
    level = checkpointed(auto(_singles(rel, cells), cells, attrs).filter(F.col("cnt") >= min_count))
    out, n = [level], 1
    while n < (max_level or len(attrs)) and not level.isEmpty():
        sets = level.select(items_of(attrs).alias("items"))
        sets = sets.select(F.array_join(F.slice("items", 1, n - 1) if n > 1 else F.array().cast("array<string>"), ";").alias("stem"), F.element_at("items", -1).alias("last"), F.array_join("items", ";").alias("set"))
        sets = sets.withColumn("at", place[F.substring_index("last", "=", 1)])
        other = sets.select("stem", F.col("last").alias("added"), F.col("at").alias("then"))
        grown = sets.join(other, "stem").filter(F.col("at") < F.col("then")).select(F.concat_ws(";", "set", "added").alias("set"))
        wide = grown.select(*(c.alias(a) for a, c in from_key(F.col("set"), attrs).items()))
        if n > 1:
            parts = splits(wide, attrs).filter(F.size(F.split("part", ";")) == n)
            wide = parts.join(sets.select(F.col("set").alias("part")), "part", "left_semi").groupBy(*attrs).count().filter(F.col("count") == n + 1).select(*attrs)
        level = checkpointed(auto(checkpointed(wide), cells, attrs).filter(F.col("cnt") >= min_count))
        out.append(level)
        n += 1
    return reduce(DataFrame.unionByName, out).withColumn("level", level_of(attrs)).select(*attrs, "cnt", "level")


def _singles(rel: Relation, cells: DataFrame) -> DataFrame:
    items = F.explode(F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).alias("value")) for a in rel.attrs))).alias("i")
    found = cells.select(items).select("i.*").filter("value <> ''").distinct()
    return found.select(*(F.when(F.col("attr") == a, F.col("value")).alias(a) for a in rel.attrs))


def prefix_closed(rel: Relation, cells: DataFrame, min_count: int) -> DataFrame:
    """Closed sets by depth-first search on bit columns, the work split by the first item of a set.

    Every cell is sent once for each of its items that is frequent (first items in ascending order of their counts, so that heavy items
    come last and are searched with few others). A task grows sets from its item with items later in the order and keeps those that no
    later item extends at equal count; sets that an earlier item extends are dropped by the final superset test.
    """
    import pyarrow as pa

    attrs = rel.attrs
    items = F.explode(F.array(*(F.concat(F.lit(f"{a}="), F.col(a)) for a in attrs)))
    counts = cells.select("cnt", items.alias("item")).groupBy("item").agg(F.sum("cnt").alias("n")).filter(F.col("n") >= min_count)
    order = {r.item: i for i, r in enumerate(counts.orderBy("n", "item").collect()) if not r.item.endswith("=")}
    places = [F.create_map(*(F.lit(x) for item, i in order.items() if item.startswith(f"{a}=") for x in (item[len(a) + 1 :], i))) if any(x.startswith(f"{a}=") for x in order) else None for a in attrs]
    ids = F.array_sort(F.array_compact(F.array(*(F.try_element_at(p, F.col(a)) for p, a in zip(places, attrs) if p is not None))))
    coded = cells.select(ids.alias("ids"), "cnt").groupBy("ids").agg(F.sum("cnt").cast("long").alias("cnt"))
    sent = coded.select(F.posexplode("ids").alias("at", "first"), "ids", "cnt").select("first", F.expr("slice(ids, at + 2, size(ids))").alias("rest"), "cnt")
    names = {i: item for item, i in order.items()}

    def search(group):
        import numpy as np

        first = group.column("first")[0].as_py()
        weights = group.column("cnt").to_numpy()
        rests = group.column("rest").to_pylist()
        found = sorted({x for r in rests for x in r})
        bits = {x: np.zeros(len(rests), bool) for x in found}
        for i, r in enumerate(rests):
            for x in r:
                bits[x][i] = True
        out = []

        def grow(chosen: tuple, rows, count: int, left: list) -> None:
            extensions = [(x, both, int(weights[both].sum())) for x in left for both in (rows & bits[x],)]
            if not any(n == count for _, _, n in extensions):
                out.append((chosen, count))
            frequent = [e for e in extensions if e[2] >= min_count]
            for k, (x, both, n) in enumerate(frequent):
                grow((*chosen, x), both, n, [y for y, _, _ in frequent[k + 1 :]])

        total = int(weights.sum())
        if total >= min_count:
            grow((first,), np.ones(len(rests), bool), total, found)
        keys = [";".join(sorted((names[x] for x in c), key=lambda y: attrs.index(y.split("=", 1)[0]))) for c, _ in out]
        return pa.table({"itemset": pa.array(keys, pa.string()), "cnt": pa.array([n for _, n in out], pa.int64())})

    grown = sent.groupBy("first").applyInArrow(search, "itemset string, cnt long")
    wide = grown.select("cnt", *(c.alias(a) for a, c in from_key(F.col("itemset"), attrs).items()))
    return close_by_superset(wide, attrs).withColumn("level", level_of(attrs)).select(*attrs, "cnt", "level")


def growth(rel: Relation, rows: DataFrame, min_share: float) -> DataFrame:
    """Frequent sets by the library's parallel pattern growth, for comparison."""
    from pyspark.ml.fpm import FPGrowth

    baskets = rows.select(F.array(*(F.concat(F.lit(f"{a}="), F.col(a)) for a in rel.attrs)).alias("items"))
    found = FPGrowth(itemsCol="items", minSupport=min_share, numPartitions=max(8, rows.rdd.getNumPartitions())).fit(baskets).freqItemsets
    value = lambda a: F.get(F.transform(F.filter("items", lambda x: x.startswith(f"{a}=")), lambda x: F.substring_index(x, "=", -1)), F.lit(0))
    picked = [value(a).alias(a) for a in rel.attrs]
    return found.select(*picked, F.col("freq").cast("long").alias("cnt")).withColumn("level", level_of(rel.attrs))


def sweep(freq: DataFrame, counts: dict[str, int]) -> DataFrame:
    """threshold, n: number of the given sets at each least count."""
    one = freq.agg(*(F.count_if(F.col("cnt") >= n).alias(name) for name, n in counts.items()))
    return one.select(F.explode(F.create_map(*(x for name in counts for x in (F.lit(name), F.col(f"`{name}`"))))).alias("threshold", "n"))


def lengths(sets: DataFrame) -> DataFrame:
    """level, n, and whether the level is a peak of the histogram."""
    from pyspark.sql import Window

    w = Window.orderBy("level")
    found = sets.groupBy("level").agg(F.count("*").alias("n"))
    peak = (F.col("n") > F.coalesce(F.lag("n").over(w), F.lit(0))) & (F.col("n") > F.coalesce(F.lead("n").over(w), F.lit(0)))
    return found.withColumn("peak", peak.cast("int"))
