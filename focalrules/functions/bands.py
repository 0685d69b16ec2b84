"""Bands and labels that turn columns into nominal attributes, as column expressions or one aggregate."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cuts(col: Column, points: list[float]) -> Column:
    """Label '0' below the first point, '1' from there to below the second, and so on."""
    out = F.lit("0")
    for i, p in enumerate(points, 1):
        out = F.when(col >= p, str(i)).otherwise(out)
    return F.when(col.isNotNull(), out)


def width(col: Column, low: float, high: float, k: int) -> Column:
    """k bands of equal width over [low, high); '0' and 'k+1' outside."""
    return F.width_bucket(col, F.lit(float(low)), F.lit(float(high)), F.lit(k)).cast("string")


def depth_points(df: DataFrame, col: str, k: int, error: float = 0.0) -> list[float]:
    """Points of k bands of about equal depth; error 0 is exact, more uses a mergeable sketch."""
    shares = [i / k for i in range(1, k)]
    if error:
        return df.approxQuantile(col, shares, error)
    return list(df.agg(F.percentile(col, F.array(*map(F.lit, shares)))).first()[0])


def top_values(df: DataFrame, col: str, k: int, other: str = "other") -> Column:
    """The k most frequent values as they are (ties: the lesser value), all others as one label."""
    kept = [r[0] for r in df.groupBy(col).count().orderBy(F.desc("count"), col).limit(k).collect()]
    return F.when(F.col(col).isin(kept), F.col(col)).otherwise(other)


def rolled_up(df: DataFrame, dim: DataFrame, key: str, dim_key: str, up: str, name: str) -> DataFrame:
    """A parent label for each row through a dimension table; how the dimension is joined is left to its measured size."""
    return df.join(dim.select(F.col(dim_key).alias("_k"), F.col(up).alias(name)), F.col(key) == F.col("_k")).drop("_k")


def json_number(col: Column, path: str) -> Column:
    return F.get_json_object(col, path).cast("double")


def signs(col: Column, n: int) -> dict[str, Column]:
    """One attribute for each of the first n components of an array: '+' if positive, else '-'."""
    return {f"s{i:02d}": F.when(F.get(col, F.lit(i - 1)) > 0, "+").otherwise("-") for i in range(1, n + 1)}
