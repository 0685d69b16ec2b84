"""Interest measures of a rule from four counts: body, antecedent, consequent, records."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def measures(body: Column, ante: Column, cons: Column, total: Column) -> dict[str, Column]:
    b, a, c, n = (x.cast("double") for x in (body, ante, cons, total))
    conf, back = b / a, b / c
    return {
        "lift": b * n / (a * c),
        "leverage": b / n - (a / n) * (c / n),
        "conviction": F.when(b < a, (1 - c / n) / (1 - conf)),
        "cosine": b / F.sqrt(a * c),
        "all_confidence": b / F.greatest(a, c),
        "max_confidence": F.greatest(conf, back),
        "kulczynski": (conf + back) / 2,
        "imbalance": F.abs(a - c) / (a + c - b),
    }
