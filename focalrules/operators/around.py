"""Operators around the plans: settings in force at a time, quick looks at a sample, request logs, a table function."""

from __future__ import annotations

import json
import math
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from focalrules.plans.request import Request
from focalrules.sources.relations import Relation


def as_of(left: DataFrame, right: DataFrame, left_time: str, right_time: str, keys: list[str] = (), values: list[str] = ()) -> DataFrame:
    """left with the values of the last row of right at or before its time (null before the first), for equal keys.

    Both sides are put in one order and the last value is carried along, so each row is moved once; no pairs of rows are made. Keys spread the
    work; without any, rows are cut into days of left's time first, with the value that is in force when a day begins.
    """
    a = left.select("*", F.col(left_time).alias("_at"), F.lit(1).alias("_side"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"_v_{v}") for v in values))
    empty = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in keys]
    b = right.select(*keys, *empty, F.col(right_time).alias("_at"), F.lit(0).alias("_side"), *(F.col(v).alias(f"_v_{v}") for v in values)).select(a.columns)
    if not keys:  # settings are few against the rows: every day starts with the last one before it
        day = F.date_trunc("day", F.col("_at"))
        days = a.select(day.alias("_day")).distinct()
        opened = days.join(F.broadcast(b), F.col("_at") < F.col("_day")).groupBy("_day").agg(*(F.max_by(c, "_at").alias(c) for c in b.columns if c not in ("_at", "_side")), F.col("_day").alias("_at"), F.lit(0).alias("_side"))
        b = b.withColumn("_day", day).unionByName(opened)
        a, keys = a.withColumn("_day", day), ["_day"]
    order = Window.partitionBy(*keys).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0)
    carried = a.unionByName(b).select(*left.columns, "_side", *(F.last(F.col(f"_v_{v}"), ignorenulls=True).over(order).alias(v) for v in values))
    return carried.filter("_side = 1").select(*left.columns, *values)


def quick_look(rel: Relation, holds: Column, share: float, seed: int = 7, miss: float = 0.05) -> DataFrame:
    """item, share_bp and within_bp of the items of the focal records, from a sample of the records: approximate, and marked so.

    A record is in by a draw for each of its cell's records, so cells keep their weight; within_bp is Hoeffding's bound at that chance of a miss.
    """
    focal = rel.cells.filter(holds).withColumn("n", F.expr(f"cast(aggregate(sequence(1L, cnt), 0L, (s, i) -> s + if(pmod(xxhash64({seed}, i, {', '.join(rel.attrs)}), 1000000) < {int(share * 1_000_000)}, 1L, 0L)) as long)")).filter("n > 0")
    total = focal.agg(F.sum("n").alias("total"))
    items = focal.select("n", F.explode(F.array(*(F.concat(F.lit(f"{a}="), F.col(a)) for a in rel.attrs))).alias("item"))
    counts = items.groupBy("item").agg(F.sum("n").alias("n")).join(F.broadcast(total))
    bound = F.sqrt(F.lit(math.log(2 / miss)) / (2 * F.col("total")))
    return counts.select("item", F.expr("cast(n * 10000 div total as long)").alias("share_bp"), F.ceil(bound * 10_000).alias("within_bp"), F.lit(True).alias("approximate"))


REQUEST = "relation string, within map<string, array<string>>, over array<string>, supp_bp int, conf_bp int"


def requests_from(spark: SparkSession, path: str) -> list[tuple[str, Request]]:
    """Requests of a log of JSON lines (relation, within, over, supp_bp, conf_bp), in the log's order; the log is driver-sized."""
    rows = spark.read.schema(REQUEST).json(path).collect()
    return [(r.relation, Request({a: tuple(v) for a, v in (r.within or {}).items()}, tuple(r.over) if r.over else None, r.supp_bp, r.conf_bp)) for r in rows]


def log_requests(spark: SparkSession, path: str, requests: list[tuple[str, Request]]) -> None:
    lines = [(json.dumps({"relation": name, "within": {a: list(v) for a, v in r.within.items()}, "over": list(r.over) if r.over else None, "supp_bp": r.supp_bp, "conf_bp": r.conf_bp}),) for name, r in requests]
    spark.createDataFrame(lines, "value string").coalesce(1).write.mode("append").text(path)


class MineRules:
    """The table function: all rules of closed sets of the rows it is given (attribute columns and cnt); for small focal subsets, in one task."""

    def __init__(self):
        self.cells: dict[tuple, int] = {}
        self.thresholds = (0, 0)

    def eval(self, row, supp_bp: int, conf_bp: int):
        cell = row.asDict()
        n = cell.pop("cnt")
        items = tuple(f"{a}={v}" for a, v in cell.items() if v)
        self.cells[items] = self.cells.get(items, 0) + n
        self.thresholds = (supp_bp, conf_bp)
        return iter(())

    def terminate(self):
        supp_bp, conf_bp = self.thresholds
        n_dq, counts = sum(self.cells.values()), {}
        for items, n in self.cells.items():
            for k in range(1, len(items) + 1):
                for s in combinations(items, k):
                    counts[s] = counts.get(s, 0) + n
        kept = {s: n for s, n in counts.items() if n * 10_000 >= supp_bp * n_dq}
        above: dict[tuple, int] = {}
        for s, n in kept.items():
            for k in range(1, len(s)):
                for x in combinations(s, k):
                    above[x] = max(above.get(x, 0), n)
        for s, n in kept.items():
            if len(s) > 1 and above.get(s, 0) < n:
                for k in range(1, len(s)):
                    for x in combinations(s, k):
                        if n * 10_000 >= conf_bp * counts[x]:
                            yield ";".join(x), ";".join(i for i in s if i not in x), n, counts[x], n_dq, n * 10_000 // n_dq, n * 10_000 // counts[x]


RULES = "antecedent string, consequent string, n_body long, n_ante long, n_dq long, supp_bp long, conf_bp long"


def register_mine_rules(spark: SparkSession, name: str = "mine_rules") -> None:
    """SELECT * FROM mine_rules(TABLE(focal_cells) WITH SINGLE PARTITION, supp_bp, conf_bp)"""
    spark.udtf.register(name, F.udtf(MineRules, returnType=RULES))
