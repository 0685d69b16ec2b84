"""Relations of nominal attributes over the given tables.

A relation is kept as its cells: one row for each combination of values with its count. However many records there are, the cells are at
most the product of the domains, and everything after them works on cells.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Definition:
    """Tables joined on keys (`joins`: table, left key, right key, how) and attribute expressions that Spark and DuckDB both read."""

    table: str
    attrs: dict[str, str]
    joins: tuple[tuple[str, str, str, str], ...] = ()

    def rows(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
        df = read(self.table)
        for table, left, right, how in self.joins:
            other = read(table)
            if left == right:
                df = df.join(other, left, how)
            else:
                df = df.join(other, F.col(left) == F.col(right), how)
        return df.selectExpr(*(f"{x} AS {a}" for a, x in self.attrs.items()))

    def sql(self) -> str:
        """The same rows as DuckDB SQL."""
        joins = "".join(f" {'LEFT ' if how == 'left' else ''}JOIN {t} " + (f"USING ({a})" if a == b else f"ON {a} = {b}") for t, a, b, how in self.joins)
        return f"SELECT {', '.join(f'{x} AS {a}' for a, x in self.attrs.items())} FROM {self.table}{joins}"


def _whole(x: str) -> str:
    return f"CAST(CAST({x} AS INT) AS STRING)"


def _cut(x: str, *points) -> str:
    return "CASE " + " ".join(f"WHEN {x} < {p} THEN '{i}'" for i, p in enumerate(points)) + f" ELSE '{len(points)}' END"


_LINES = {
    "return_flag": "l_returnflag",
    "line_status": "l_linestatus",
    "qty_band": _whole("ceil(l_quantity / 10)"),
    "disc_band": _cut("l_discount", 0.035, 0.075),
    "ship_year": _whole("year(l_shipdate)"),
    "order_status": "o_orderstatus",
    "priority": "o_orderpriority",
    "segment": "c_mktsegment",
    "region": "r_name",
}
_STAR = (("orders", "l_orderkey", "o_orderkey", "inner"), ("customer", "o_custkey", "c_custkey", "inner"), ("nation", "c_nationkey", "n_nationkey", "inner"), ("region", "n_regionkey", "r_regionkey", "inner"))
RELATIONS = {
    "order_lines": Definition("lineitem", _LINES, _STAR),
    "order_lines6": Definition("lineitem", {a: _LINES[a] for a in ("return_flag", "line_status", "qty_band", "order_status", "segment", "region")}, _STAR),
    "order_lines_wide": Definition("lineitem", _LINES | {"brand": "p_brand", "part_type": "p_type", "part_size_band": _whole("ceil(p_size / 10.0)"), "tax_band": _cut("l_tax", 0.025, 0.055), "nation": "n_name", "order_year": _whole("year(o_orderdate)")}, (*_STAR, ("part", "l_partkey", "p_partkey", "inner"))),
    "visits": Definition(
        "events",
        {
            "event_type": "event_type",
            "day_part": _whole("floor(hour(ts) / 6)"),
            "weekday": "substr(dayname(CAST(ts AS DATE)), 1, 3)",
            "is_weekend": "CASE WHEN substr(dayname(CAST(ts AS DATE)), 1, 3) IN ('Sat', 'Sun') THEN '1' ELSE '0' END",
            "value_band": _cut("value", 15, 35, 70),
            "k_band": _whole("floor(CAST(regexp_extract(props, '[0-9]+', 0) AS INT) / 25)"),
            "user_class": _whole("user_id % 4"),
        },
    ),
    "docs": Definition(
        "documents",
        {
            "lang": "coalesce(lang, 'none')",
            "source": "coalesce(source, 'none')",
            "size_band": _cut("n_chars", 1000, 2500, 6000),
            "quality": "coalesce(CAST(quality AS STRING), 'u')",
            "toxic": "coalesce(CAST(toxic AS STRING), 'u')",
            "labelled": "CASE WHEN quality IS NULL THEN '0' ELSE '1' END",
        },
        (("labels", "doc_id", "doc_id", "left"),),
    ),
    "parts": Definition(
        "part",
        {"brand": "p_brand", "type": "p_type", "size_band": _whole("ceil(p_size / 10.0)"), "price_band": _whole("floor((p_retailprice - 900) / 25)"), "colour": "split_part(p_name, ' ', 1)", "shape": "split_part(p_name, ' ', 2)"},
    ),
    "page_facets": Definition(
        "pages",
        {
            "scheme": "split_part(url, '://', 1)",
            "tld": "regexp_extract(url, '://[^/?#]*[.]([a-z]+)', 1)",
            "lang": "regexp_extract(url, '://[^/]*/([a-z]+)', 1)",
            "has_query": "CASE WHEN url LIKE '%?%' THEN '1' ELSE '0' END",
            "has_fragment": "CASE WHEN url LIKE '%#%' THEN '1' ELSE '0' END",
            "html_size_band": _cut("length(html)", 1500, 4000, 10000),
        },
    ),
    "turns": Definition("conversations", {"role": "role", "turn_band": _cut("turn", 1, 3), "size_band": _cut("length(text)", 150, 600, 1200), "is_first": "CASE WHEN turn = 0 THEN '1' ELSE '0' END"}),
    "bench_items": Definition("benchmark", {"length_band": _cut("length(text)", 150, 250), "word_band": _cut("length(text) - length(replace(text, ' ', ''))", 25, 40)}),
    "vectors": Definition("embeddings", {"label": "CAST(label AS STRING)"} | {f"s{i:02d}": f"CASE WHEN element_at(embedding, {i}) > 0 THEN '+' ELSE '-' END" for i in range(1, 65)}),
}
#: The worked example's eleven records, codes for its values.
SALARY = (
    ("C0", "T0", "L0", "M", "A1", "S1"), ("C0", "T1", "L0", "F", "A0", "S2"), ("C0", "T2", "L1", "M", "A0", "S2"), ("C1", "T1", "L1", "F", "A0", "S2"),
    ("C1", "T1", "L0", "F", "A0", "S2"), ("C1", "T1", "L0", "M", "A0", "S2"), ("C1", "T3", "L0", "M", "A2", "S3"), ("C2", "T2", "L2", "F", "A1", "S2"),
    ("C2", "T1", "L2", "F", "A1", "S2"), ("C3", "T4", "L2", "F", "A1", "S2"), ("C3", "T5", "L2", "F", "A0", "S0"),
)
SALARY_ATTRS = ["company", "title", "location", "gender", "age", "salary"]


@dataclass
class Relation:
    """Cells (attributes, cnt) of a relation and the ordered domain of each attribute. Records with a null attribute lack that item: their
    cell has the empty label, which is never part of an itemset."""

    name: str
    cells: DataFrame
    attrs: list[str]
    domains: dict[str, list[str]] = field(default_factory=dict)
    records: int = 0

    def code(self, attr: str):
        return F.array_position(F.array(*map(F.lit, self.domains[attr])), F.col(attr)).cast("int")

    def bit(self, attr: str):
        if len(self.domains[attr]) > 63:
            raise ValueError(f"{attr} has {len(self.domains[attr])} values; fold rare ones with bands.top_values first")
        return F.call_function("shiftleft", F.lit(1).cast("long"), self.code(attr) - 1)

    def mask(self, attr: str, values) -> int:
        return sum(1 << self.domains[attr].index(v) for v in set(values))


def relation_of(name: str, rows: DataFrame) -> Relation:
    """Profile rows of labels in one pass over their cells (counted once, kept in memory and on disk)."""
    attrs = rows.columns
    cells = rows.groupBy(*(F.coalesce(F.col(a), F.lit("")).alias(a) for a in attrs)).agg(F.count("*").alias("cnt")).persist()
    found = cells.agg(F.sum("cnt").alias("_m"), *(F.array_sort(F.collect_set(a)).alias(a) for a in attrs)).first()
    return Relation(name, cells, attrs, {a: list(found[a] or []) for a in attrs}, int(found["_m"] or 0))


def load(spark: SparkSession, sf_dir: str, name: str) -> Relation:
    if name == "salary":
        return relation_of(name, spark.createDataFrame(SALARY, ", ".join(f"{a} string" for a in SALARY_ATTRS)))
    return relation_of(name, RELATIONS[name].rows(spark, sf_dir))
