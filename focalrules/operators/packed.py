"""Itemsets as one long each, for relations whose codes fit into 62 bits: every attribute has a field, 0 where it isn't in the set.

A set's shape is the mask of its fields. The set that a cell holds under a shape is the cell's own long AND the shape, so counting, subsets and
antecedents are integer expressions, and sets are joined on one long. All functions stay inside generated code; what the driver holds are
shapes, at most 2^attributes.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.operators.text import Text, grouped
from focalrules.sources.relations import Relation

MOST_BITS, MOST_ATTRS = 62, 12
#: Sets up to this number are broadcast (16 bytes each); more are joined by a shuffle.
MOST_BROADCAST = 1_000_000
N_LOCAL = "cast(sum(cnt) as long) AS n_local"
Rows = DataFrame | Text  # of both or all tables that a function is given
PART = ("* EXCEPT (_s, _m)", "code & _m AS part")


class Layout:
    """Where each attribute's code lies."""

    def __init__(self, rel: Relation):
        self.rel, at = rel, 0
        self.near = "broadcast"  # how few sets reach the rows that they are joined with
        self.shift, self.field = {}, {}
        for a in rel.attrs:
            bits = max(1, len(rel.domains[a]).bit_length())
            self.shift[a], self.field[a] = at, ((1 << bits) - 1) << at
            at += bits
        self.bits = at
        self.nulls = any("" in v for v in rel.domains.values())

    @property
    def fits(self) -> bool:
        return self.bits <= MOST_BITS and len(self.rel.attrs) <= MOST_ATTRS

    def code(self, columns: dict[str, Column]) -> Column:
        """The long of a row of labels; null or empty labels are no items."""
        out = F.lit(0).cast("long")
        for a, c in columns.items():
            place = F.when(c.isNull() | (c == ""), 0).otherwise(F.array_position(F.array(*map(F.lit, self.rel.domains[a])), c))
            out = out + F.call_function("shiftleft", place.cast("long"), F.lit(self.shift[a]))
        return out

    def shape(self, code: str) -> Column:
        """The fields that a long (SQL) uses."""
        return F.expr(self.shape_sql(code))

    def shape_sql(self, code: str) -> str:
        return " + ".join(f"if(({code}) & {m}L <> 0, {m}L, 0L)" for m in self.field.values())

    def mask(self, attrs) -> int:
        return sum(self.field[a] for a in attrs)

    def shapes(self, attrs) -> list[int]:
        """All non-empty shapes over some attributes."""
        out = [0]
        for a in attrs:
            out += [x + self.field[a] for x in out]
        return sorted(out[1:])

    def _label(self, a: str, code: str) -> str:
        values = ", ".join(_text(x) for x in self.rel.domains[a])
        return f"if(({code}) & {self.field[a]}L = 0, cast(null as string), get(array({values}), cast(shiftright(({code}) & {self.field[a]}L, {self.shift[a]}) as int) - 1))"

    def labels(self, code: str) -> dict[str, Column]:
        """The attribute columns of a long (SQL)."""
        return {a: F.expr(self._label(a, code)) for a in self.rel.attrs}

    def key(self, code: str) -> Column:
        """'attr=value;...' of a long (SQL)."""
        return F.expr(self.key_sql(code))

    def key_sql(self, code: str) -> str:
        return f"concat_ws(';', {', '.join(f'concat({_text(a + "=")}, {self._label(a, code)})' for a in self.rel.attrs)})"

    def cells(self) -> DataFrame:
        """The relation's cells with their long."""
        return self.rel.cells.select(*self.rel.attrs, "cnt", self.code({a: F.col(a) for a in self.rel.attrs}).alias("code"))


def holds(within: dict[str, tuple[str, ...]]) -> str:
    """Whether a cell is focal (SQL); as columns it would take a call to the JVM for each value."""
    return " AND ".join(f"`{a}` IN ({', '.join(map(_text, values))})" for a, values in within.items()) or "true"


def _text(x: str) -> str:
    return "'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'"


def longs(values: list[int]) -> str:
    """An array of longs (SQL), folded into one literal: a tree with a node for each of them would be analysed again at every step of a plan."""
    return f"cast(split('{','.join(map(str, values))}', ',') as array<bigint>)" if values else "cast(array() as array<bigint>)"


def number(value: int, row: str) -> str:
    """A request's number (SQL) beside a long column that isn't null. Plain numbers are written into generated code, which would then be compiled
    anew for every request; an element of an array isn't, so requests that differ in numbers only share their code."""
    return f"element_at({longs([value])}, cast({row} & 0L as int) + 1)"


def under(layout: Layout, cells: Rows, shapes: list[int]) -> Rows:
    """code, cnt: what each cell (code, cnt) holds under each of the shapes."""
    if not shapes:
        return cells.select("code", "cnt").filter("false")
    each = cells.selectExpr("code", "cnt", f"explode({longs(shapes)}) AS _m")
    if layout.nulls:  # a cell without an item of the shape holds no set of it
        each = each.filter(f"{layout.shape_sql('code & _m')} = _m")
    return each.selectExpr("code & _m AS code", "cnt")


def count(layout: Layout, sets: Rows, cells: Rows, shapes: list[int], n_sets: int | None = None) -> Rows:
    """code, n_local of the sets (code) in the cells: sets are met while cells are read, so only what is asked for is aggregated."""
    asked = sets.select("code").distinct()
    if n_sets is not None and n_sets <= MOST_BROADCAST:
        asked = asked.hint(layout.near)
    met = grouped(under(layout, cells, shapes).join(asked, "code"), "code", N_LOCAL)
    return met.coalesce(1) if layout.near == "shuffle_hash" else met  # the planner loses sight of that behind a join


def cube(layout: Layout, cells: Rows, attrs, least: int) -> Rows:
    """code, n_local of every set over some attributes in at least `least` records."""
    return grouped(under(layout, cells, layout.shapes(attrs)), "code", N_LOCAL).filter(f"n_local >= {number(least, 'n_local')}")


def parts(layout: Layout, sets: Rows, attrs, whole: bool = False, columns: tuple[str, ...] = PART) -> Rows:
    """The sets' columns and `part` (or other `columns`), for every non-empty proper subset (with `whole`, the set itself too) of each."""
    each = sets.selectExpr("*", f"{layout.shape_sql('code')} AS _s", f"explode({longs(layout.shapes(attrs))}) AS _m")  # no higher-order function: stays in generated code
    return each.filter("_s & _m = _m" + ("" if whole else " AND _s <> _m")).selectExpr(*columns)


def closed_in(layout: Layout, counted: Rows, attrs) -> Rows:
    """The sets (code, n_local) without a strict superset among them of the same count: one aggregation, in which a set meets its supersets."""
    own, above = "max(if(part = code, n_local, null)) AS own", "max(if(part = code, null, n_local)) AS above"
    most = grouped(parts(layout, counted, attrs, whole=True), "part", own, above)
    return most.filter("own is not null and (above is null or above < own)").selectExpr("part AS code", "own AS n_local")


def restrict(layout: Layout, cands: Rows, over, scope: str) -> Rows:
    """code, cnt, rel of the candidates with item attributes only: strict drops sets with others, project cuts them down and keeps the closure's."""
    mask = layout.mask(over)
    if scope == "strict":
        return cands.filter(f"code & {~mask}L = 0")
    if len(over) == len(layout.rel.attrs):
        return cands
    cut = cands.selectExpr(f"code & {mask}L AS code", "struct(cnt, rel) AS x").filter("code <> 0")
    return grouped(cut, "code", "max_by(x, x.cnt) AS x").selectExpr("code", "x.cnt", "x.rel")
