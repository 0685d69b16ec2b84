"""Tables as SQL text, for what is built anew with every request: a DataFrame is analysed at each of its steps, a text once, when it is run."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Views are named once and never again, so no text can mean other rows later; so many are kept, and one that a text still needs is made again.
MOST_VIEWS = 16
_numbers, _live = count(), {}


class Text:
    """What a DataFrame can do that takes SQL makes a longer text; all else is done by the DataFrame of the text."""

    def __init__(self, sql: str, sources: dict[str, DataFrame], near: str | None = None):
        self.sql, self.sources, self.near, self._df = sql, sources, near, None

    @staticmethod
    def of(df: DataFrame) -> Text:
        name = f"focalrules_rows_{next(_numbers)}"
        return Text(f"SELECT * FROM {name}", {name: df})

    @property
    def df(self) -> DataFrame:
        if self._df is None:
            for name, df in self.sources.items():
                _live.pop(name, None) or df.createOrReplaceTempView(name)
                _live[name] = df  # the last that was read
            while len(_live) > max(MOST_VIEWS, len(self.sources)):
                name = next(iter(_live))
                _live.pop(name).sparkSession._jsparkSession.sessionState().catalog().dropTempView(name)  # the catalog's own would drop cached rows too
            self._df = next(iter(self.sources.values())).sparkSession.sql(self.sql)
        return self._df

    def __getattr__(self, name):
        if name.startswith("__"):
            raise AttributeError(name)
        return getattr(self.df, name)

    def _with(self, sql: str, *others: Text) -> Text:
        return Text(sql, {k: v for x in (self, *others) for k, v in x.sources.items()})

    def selectExpr(self, *columns: str) -> Text:
        return self._with(f"SELECT {', '.join(columns)} FROM ({self.sql}) AS _rows")

    def select(self, *columns):
        return self.selectExpr(*columns) if all(isinstance(c, str) for c in columns) else self.df.select(*columns)

    def filter(self, condition):
        return self._with(f"SELECT * FROM ({self.sql}) AS _rows WHERE {condition}") if isinstance(condition, str) else self.df.filter(condition)

    def distinct(self) -> Text:
        return self._with(f"SELECT DISTINCT * FROM ({self.sql}) AS _rows")

    def coalesce(self, n: int) -> Text:
        return self._with(f"SELECT /*+ COALESCE({n}) */ * FROM ({self.sql}) AS _rows")

    def hint(self, name: str) -> Text:
        """How a join reads these rows as its right side."""
        return Text(self.sql, self.sources, name)

    def join(self, other: Text, on: str, how: str = "inner") -> Text:
        near = f"/*+ {other.near}(_right) */ " if other.near else ""
        return self._with(f"SELECT {near}* FROM ({self.sql}) AS _left {how.replace('_', ' ')} JOIN ({other.sql}) AS _right USING ({on})", other)

    def union(self, other: Text) -> Text:
        return self._with(f"SELECT * FROM ({self.sql}) AS _rows UNION ALL SELECT * FROM ({other.sql}) AS _rows", other)


def grouped(rows: DataFrame | Text, by: str, *sums: str) -> DataFrame | Text:
    """Sums (SQL) of the rows of each value of a column."""
    if isinstance(rows, Text):
        return rows._with(f"SELECT `{by}`, {', '.join(sums)} FROM ({rows.sql}) AS _rows GROUP BY `{by}`")
    return rows.groupBy(by).agg(*map(F.expr, sums))
