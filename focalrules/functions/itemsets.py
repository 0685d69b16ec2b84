"""Itemsets as rows: one nullable column for each attribute (null: the attribute isn't in the set), keys and subsets of them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def items_of(attrs: list[str]) -> Column:
    """Array of 'attr=value' in attribute order."""
    return F.array_compact(F.array(*(F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a))) for a in attrs)))


def key_of(attrs: list[str]) -> Column:
    return F.array_join(items_of(attrs), ";")


def level_of(attrs: list[str]) -> Column:
    return reduce(Column.__add__, (F.col(a).isNotNull().cast("int") for a in attrs))


def from_key(key: Column, attrs: list[str]) -> dict[str, Column]:
    """The attribute columns of a key."""
    parts = F.str_to_map(key, F.lit(";"), F.lit("="))
    return {a: F.when(F.length(key) > 0, F.try_element_at(parts, F.lit(a))) for a in attrs}


def same_set(left: str, right: str, attrs: list[str]) -> Column:
    return reduce(Column.__and__, (F.col(f"{left}.{a}").eqNullSafe(F.col(f"{right}.{a}")) for a in attrs))


def splits(itemsets: DataFrame, attrs: list[str], full: bool = False, most: int = 20) -> DataFrame:
    """Every non-empty proper subset (`part`, and `rest`) of each itemset; with full, the set itself too. Sets of over `most` items raise."""
    whole = F.when(F.size("_items") <= most, F.size("_items")).otherwise(F.raise_error(F.lit(f"itemset of over {most} items")).cast("int"))
    last = F.call_function("shiftleft", F.lit(1), whole) - (1 if full else 2)
    chosen = itemsets.withColumn("_items", items_of(attrs)).filter(F.size("_items") >= (1 if full else 2))
    chosen = chosen.withColumn("_bits", F.explode(F.sequence(F.lit(1), last)))
    inside = lambda want: F.expr(f"array_join(filter(_items, (x, i) -> shiftright(_bits, i) % 2 = {want}), ';')")
    return chosen.withColumns({"part": inside(1), "rest": inside(0)}).drop("_items", "_bits")
