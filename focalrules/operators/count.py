"""Counting given itemsets in cells. All ways return the itemsets' attribute columns with cnt and agree exactly."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.functions.itemsets import items_of

MOST_SUMS = 200
#: Grouping sets in one aggregation; code for more doesn't compile into one method.
MOST_SHAPES = 64
MOST_BROADCAST = 1_000_000


def by_grouping(sets: DataFrame, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """Grouping sets for just the attribute combinations that occur (at most 2^n, whatever the data), joined with the sets on all attributes."""
    pattern = F.concat_ws("", *(F.when(F.col(a).isNull(), "0").otherwise("1") for a in attrs))
    shapes = [r[0] for r in sets.select(pattern.alias("p")).distinct().collect()]
    chosen = [[F.col(a) for a, on in zip(attrs, p) if on == "1"] for p in sorted(shapes)]
    if not chosen:
        return sets.select(*attrs).limit(0).withColumn("cnt", F.lit(0).cast("long"))
    some = [chosen[at : at + MOST_SHAPES] for at in range(0, len(chosen), MOST_SHAPES)]
    counted = [cells.groupingSets(x, *(F.col(a) for a in attrs)).agg(F.sum("cnt").cast("long").alias("cnt")) for x in some]
    return _matched(sets, reduce(DataFrame.unionByName, counted), attrs)


def _matched(sets: DataFrame, counted: DataFrame, attrs: list[str]) -> DataFrame:
    other = counted.select("cnt", *(F.col(a).alias(f"_{a}") for a in attrs))
    on = reduce(Column.__and__, (F.col(a).eqNullSafe(F.col(f"_{a}")) for a in attrs))
    return sets.select(*attrs).distinct().join(other, on).select(*attrs, "cnt")


def by_sums(sets: DataFrame, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """One conditional sum for each set in a single aggregate; for a few hundred sets at most."""
    rows = sets.select(*attrs).distinct().limit(MOST_SUMS + 1).collect()
    if len(rows) > MOST_SUMS:
        raise ValueError(f"over {MOST_SUMS} sets; count them by grouping or in batches")
    holds = lambda r: reduce(Column.__and__, (F.col(a) == r[a] for a in attrs if r[a] is not None), F.lit(True))
    counts = [F.struct(*(F.lit(r[a]).cast("string").alias(a) for a in attrs), F.coalesce(F.sum(F.when(holds(r), F.col("cnt"))), F.lit(0)).cast("long").alias("cnt")) for r in rows]
    if not counts:
        return sets.select(*attrs).limit(0).withColumn("cnt", F.lit(0).cast("long"))
    return cells.agg(F.array(*counts).alias("all")).select(F.inline("all")).filter("cnt > 0")


def by_batches(sets: DataFrame, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """Sets broadcast (their number is checked) to tasks that count Arrow batches of cells with bit columns; partial counts are added up."""
    import numpy as np
    import pyarrow as pa

    rows = [tuple(r) for r in sets.select(*attrs).distinct().limit(MOST_BROADCAST + 1).collect()]
    if len(rows) > MOST_BROADCAST:
        raise ValueError(f"over {MOST_BROADCAST} sets; count them by grouping")
    shared = cells.sparkSession.sparkContext.broadcast(sorted(rows, key=lambda r: [(x is None, x or "") for x in r]))

    def run(batches):
        wanted = shared.value
        totals = np.zeros(len(wanted), np.int64)
        for batch in batches:
            weights = batch.column(len(attrs)).to_numpy()
            columns = [np.asarray(batch.column(i).to_pylist(), object) for i in range(len(attrs))]
            bits: dict[tuple, np.ndarray] = {}
            path: list[tuple[tuple, np.ndarray]] = []  # the last set's prefixes, shared by its neighbours in order
            for k, r in enumerate(wanted):
                items = [(i, v) for i, v in enumerate(r) if v is not None]
                depth = 0
                while depth < min(len(path), len(items)) and path[depth][0] == items[depth]:
                    depth += 1
                del path[depth:]
                for item in items[depth:]:
                    if item not in bits:
                        bits[item] = columns[item[0]] == item[1]
                    path.append((item, bits[item] & path[-1][1] if path else bits[item]))
                totals[k] += weights[path[-1][1]].sum() if path else weights.sum()
        hit = np.flatnonzero(totals)
        out = [pa.array([wanted[k][i] for k in hit], pa.string()) for i in range(len(attrs))]
        yield pa.RecordBatch.from_arrays([*out, pa.array(totals[hit])], names=[*attrs, "cnt"])

    kinds = ", ".join(f"{a} string" for a in attrs)
    return cells.select(*attrs, "cnt").mapInArrow(run, f"{kinds}, cnt long").groupBy(*attrs).agg(F.sum("cnt").cast("long").alias("cnt"))


def by_bitmaps(sets: DataFrame, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """Vertical: a chunked bitmap of cell numbers for each item, the AND over a set's items, and the weights of the cells left.

    Cells are numbered and split by binary digits of their count, so that a population count of each digit's bitmap adds up to records.
    """
    from pyspark.sql import Window

    numbered = cells.select("*", (F.row_number().over(Window.orderBy(*attrs)) - 1).cast("long").alias("_no"))
    items = F.explode(items_of(attrs)).alias("item")
    bits = lambda df, key: df.groupBy(key, F.bitmap_bucket_number("_no").alias("chunk")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("_no")).alias("bits"))
    of_item = bits(numbered.select("_no", items), "item")
    digit = F.explode(F.filter(F.sequence(F.lit(0), F.lit(62)), lambda d: F.get(F.reverse(F.split(F.bin("cnt"), "")), d) == "1")).alias("digit")
    of_digit = bits(numbered.select("_no", digit), "digit")
    asked = sets.select(*attrs).distinct().withColumn("_items", items_of(attrs))
    parts = asked.select(*attrs, F.size("_items").alias("n"), F.explode("_items").alias("item")).join(of_item, "item")
    whole = parts.groupBy(*attrs, "n", "chunk").agg(F.count("*").alias("have"), F.bitmap_and_agg("bits").alias("bits")).filter("have = n")
    weighed = whole.join(of_digit.withColumnRenamed("bits", "of_digit"), "chunk")
    both = F.array(F.struct(F.col("bits").alias("b")), F.struct(F.col("of_digit").alias("b")))
    counted = weighed.select(*attrs, "digit", "chunk", F.explode(both).alias("x")).groupBy(*attrs, "digit", "chunk").agg(F.bitmap_count(F.bitmap_and_agg("x.b")).alias("ones"))
    return counted.groupBy(*attrs).agg(F.sum(F.expr("ones * shiftleft(1L, digit)")).cast("long").alias("cnt")).filter("cnt > 0")


def by_items(sets: DataFrame, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """The plainest way: join cells and sets on items, keep cells that have all items of a set. For tests and small data."""
    from pyspark.sql import Window

    numbered = cells.select("cnt", items_of(attrs).alias("_items"), F.row_number().over(Window.orderBy(*attrs)).alias("_no"))
    have = numbered.select("_no", "cnt", F.explode("_items").alias("item"))
    want = sets.select(*attrs).distinct().withColumn("_items", items_of(attrs))
    want = want.select(*attrs, F.size("_items").alias("n"), F.explode("_items").alias("item"))
    met = want.join(have, "item").groupBy(*attrs, "n", "_no", F.col("cnt").alias("_w")).agg(F.count("*").alias("have")).filter("have = n")
    return met.groupBy(*attrs).agg(F.sum("_w").cast("long").alias("cnt"))


def auto(sets: DataFrame, cells: DataFrame, attrs: list[str], n_sets: int | None = None) -> DataFrame:
    """Grouping while attribute combinations are few, or the sets (n_sets, where known) too many to send; else batches."""
    few = len(attrs) <= 12 or n_sets is not None and n_sets > MOST_BROADCAST
    return by_grouping(sets, cells, attrs) if few else by_batches(sets, cells, attrs)


WAYS = {"sums": by_sums, "grouping": by_grouping, "batches": by_batches, "bitmaps": by_bitmaps, "items": by_items}
