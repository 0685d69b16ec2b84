"""Requests: which records, which attributes, which thresholds; as values, as text and by a builder."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from decimal import Decimal

from pyspark.sql import Column
from pyspark.sql import functions as F

from focalrules.sources.relations import Relation


@dataclass(frozen=True)
class Request:
    """within: attribute -> values (absent: all); over: attributes rules may use (None: all); thresholds in basis points, 1 to 10,000."""

    within: dict[str, tuple[str, ...]] = field(default_factory=dict)
    over: tuple[str, ...] | None = None
    supp_bp: int = 1000
    conf_bp: int = 6000

    def checked(self, rel: Relation) -> Request:
        for a, values in self.within.items():
            if a not in rel.attrs:
                raise ValueError(f"{a} isn't an attribute of {rel.name}: {', '.join(rel.attrs)}")
            if unknown := sorted(set(values) - set(rel.domains[a])):
                raise ValueError(f"{a} has no value {unknown[0]!r}; it has {', '.join(rel.domains[a][:20])}")
            if not values:
                raise ValueError(f"no value for {a}")
        for a in self.over or ():
            if a not in rel.attrs:
                raise ValueError(f"{a} isn't an attribute of {rel.name}: {', '.join(rel.attrs)}")
        if not (0 < self.supp_bp <= 10_000 and 0 < self.conf_bp <= 10_000):
            raise ValueError("thresholds lie over 0 and up to 1")
        return Request({a: tuple(sorted(set(v))) for a, v in self.within.items()}, tuple(a for a in rel.attrs if self.over is None or a in self.over), self.supp_bp, self.conf_bp)

    def holds(self) -> Column:
        out = F.lit(True)
        for a, values in self.within.items():
            out = out & F.col(a).isin(*values)
        return out

    def sql(self) -> str:
        return " AND ".join(f"{a} IN ({', '.join(repr(v) for v in values)})" for a, values in self.within.items()) or "TRUE"


_TOKEN = re.compile(r"\s*(?:'((?:[^']|'')*)'|([A-Za-z_][A-Za-z_0-9]*)|([0-9]*\.?[0-9]+%?)|([(),]))")


def parse(text: str) -> tuple[str, Request]:
    """Relation name and request of "MINE RULES FROM r [WITHIN a IN ('x', 'y') AND b IN ('z')] [OVER a, b] HAVING SUPPORT s CONFIDENCE c"."""
    tokens, at = [], 0
    while text[at:].strip():
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"can't read {text[at:].strip()[:20]!r}")
        tokens.append(("value", m[1].replace("''", "'")) if m[1] is not None else ("word", m[2]) if m[2] else ("number", m[3]) if m[3] else ("sign", m[4]))
        at = m.end()
    tokens.append(("end", ""))
    here = 0

    def peek(word: str) -> bool:
        kind, x = tokens[here]
        return kind in ("word", "sign") and x.upper() == word

    def take(*words: str) -> None:
        nonlocal here
        for w in words:
            if not peek(w):
                raise ValueError(f"{w} expected before {tokens[here][1] or 'the end'!r}")
            here += 1

    def one(kind: str) -> str:
        nonlocal here
        if tokens[here][0] != kind:
            raise ValueError(f"{kind} expected before {tokens[here][1] or 'the end'!r}")
        here += 1
        return tokens[here - 1][1]

    def share() -> int:
        x = one("number")
        bp = Decimal(x.rstrip("%")) * (100 if x.endswith("%") else 10_000)
        if bp != int(bp):
            raise ValueError(f"{x} is finer than a basis point")
        return int(bp)

    take("MINE", "RULES", "FROM")
    name, within, over = one("word"), {}, None
    if peek("WITHIN"):
        take("WITHIN")
        while True:
            attr = one("word")
            take("IN", "(")
            values = [one("value")]
            while peek(","):
                take(",")
                values.append(one("value"))
            take(")")
            within[attr] = tuple(values)
            if not peek("AND"):
                break
            take("AND")
    if peek("OVER"):
        take("OVER")
        attrs = [one("word")]
        while peek(","):
            take(",")
            attrs.append(one("word"))
        over = tuple(attrs)
    take("HAVING", "SUPPORT")
    supp = share()
    take("CONFIDENCE")
    conf = share()
    if tokens[here][0] != "end":
        raise ValueError(f"nothing expected after the thresholds, not {tokens[here][1]!r}")
    return name, Request(within, over, supp, conf)
