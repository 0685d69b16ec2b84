"""SQL texts that recompute query results with DuckDB, independent of the index: cubes over rows, self-joins of grouped tables."""

from __future__ import annotations

from focalrules.plans.request import Request
from focalrules.sources.relations import RELATIONS, SALARY, SALARY_ATTRS


def attrs_of(rel: str) -> list[str]:
    return SALARY_ATTRS if rel == "salary" else list(RELATIONS[rel].attrs)


def rows_of(rel: str) -> str:
    if rel == "salary":
        return f"SELECT * FROM (VALUES {', '.join(str(r) for r in SALARY)}) v({', '.join(SALARY_ATTRS)})"
    return RELATIONS[rel].sql()


def key(attrs, prefix: str = "") -> str:
    return f"concat_ws(';', {', '.join(f"'{a}=' || {prefix}{a}" for a in attrs)})"


def level(attrs, prefix: str = "") -> str:
    return " + ".join(f"CAST({prefix}{a} IS NOT NULL AS INT)" for a in attrs)


def inside(attrs, small: str, large: str) -> str:
    return " AND ".join(f"({small}.{a} IS NULL OR {small}.{a} = {large}.{a})" for a in attrs)


def coded(rel: str) -> str:
    attrs = attrs_of(rel)
    return f"r AS ({rows_of(rel)}), c AS (SELECT *, {', '.join(f'dense_rank() OVER (ORDER BY {a}) AS c_{a}' for a in attrs)} FROM r)"


def cube(source: str, attrs, bound: str, extra: str = "") -> str:
    return f"SELECT {', '.join(attrs)}, {level(attrs)} AS level, count(*) AS cnt{extra} FROM {source} GROUP BY CUBE({', '.join(attrs)}) HAVING {bound} AND {level(attrs)} > 0"


def share(bp: int, of: str = "r") -> str:
    return f"count(*) * 10000 >= {bp} * (SELECT count(*) FROM {of})"


def frequent(rel: str, bp: int) -> str:
    a = attrs_of(rel)
    return f"WITH r AS ({rows_of(rel)}), q AS ({cube('r', a, share(bp))}) SELECT {key(a)} AS itemset, level, cnt FROM q"


def boxed(rel: str, bp: int, closed: bool = True) -> str:
    """CTEs ending in b: stored sets with lo_, hi_, mask_."""
    a = attrs_of(rel)
    extra = ", " + ", ".join(f"min(c_{x}) AS lo_{x}, max(c_{x}) AS hi_{x}, bit_or(1::BIGINT << (c_{x} - 1)) AS mask_{x}" for x in a)
    only = " AND ".join(f"({x} IS NOT NULL OR lo_{x} < hi_{x})" for x in a) if closed else "TRUE"
    return f"{coded(rel)}, f AS ({cube('c', a, share(bp), extra)}), b AS (SELECT * FROM f WHERE {only})"


def codes_of(rel: str, within: dict) -> str:
    """CTEs w_attr (m): the mask of a request's values."""
    return ", ".join(f"w_{a} AS (SELECT bit_or(1::BIGINT << (k - 1)) AS m FROM (SELECT DISTINCT {a} AS v, c_{a} AS k FROM c) WHERE v IN ({', '.join(repr(x) for x in v)}))" for a, v in within.items())


def meets(within: dict) -> str:
    return " AND ".join(f"(mask_{a} & (SELECT m FROM w_{a})) <> 0" for a in within) or "TRUE"


def contained(within: dict) -> str:
    return " AND ".join(f"(mask_{a} & ~(SELECT m FROM w_{a})) = 0" for a in within) or "TRUE"


def local_sets(rel: str, req: Request, primary_bp: int | None = 100) -> str:
    """CTEs ending in e: sets frequent among the focal records (and stored globally, with a primary support)."""
    a = list(req.over or attrs_of(rel))
    out = f"r AS ({rows_of(rel)}), d AS (SELECT * FROM r WHERE {req.sql()}), l AS ({cube('d', a, share(req.supp_bp, 'd'))})"
    if primary_bp is None:
        return f"{out}, e AS (SELECT *, {key(a)} AS k FROM l)"
    return f"{out}, g AS ({cube('r', a, share(primary_bp))}), e AS (SELECT l.*, {key(a, 'l.')} AS k, g.cnt AS global_cnt FROM l JOIN g ON {key(a, 'l.')} = {key(a, 'g.')})"


def closed_local(rel: str, req: Request, primary_bp: int | None = 100) -> str:
    a = list(req.over or attrs_of(rel))
    return f"{local_sets(rel, req, primary_bp)}, z AS (SELECT * FROM e WHERE NOT EXISTS (SELECT 1 FROM e s WHERE s.cnt = e.cnt AND s.level > e.level AND {inside(a, 'e', 's')}))"


def frequent_up_to(rel: str, bp: int, most: int) -> str:
    """Frequent sets of up to `most` items, by grouping sets of just those."""
    from itertools import combinations

    a = attrs_of(rel)
    sets = ", ".join(f"({', '.join(x)})" for n in range(1, most + 1) for x in combinations(a, n))
    return f"WITH r AS ({rows_of(rel)}), q AS (SELECT {', '.join(a)}, {level(a)} AS level, count(*) AS cnt FROM r GROUP BY GROUPING SETS ({sets}) HAVING {share(bp)}) SELECT {key(a)} AS itemset, level, cnt FROM q"


def globally_closed(rel: str) -> str:
    """CTE z of a local_sets text: its sets that are closed in the whole relation."""
    a = attrs_of(rel)
    return f", z AS (SELECT * FROM e WHERE NOT EXISTS (SELECT 1 FROM g s WHERE s.cnt = e.global_cnt AND s.level > e.level AND {inside(a, 'e', 's')}))"


def record_tests(rel: str, primary_bp: int, requests: list[tuple[str, Request]]) -> str:
    """Candidates of three plans times focal records, for every request."""
    parts = []
    for name, req in requests:
        masks = {a: f"(SELECT bit_or(1::BIGINT << (k - 1)) FROM (SELECT DISTINCT {a} AS v, c_{a} AS k FROM c) WHERE v IN ({', '.join(repr(x) for x in v)}))" for a, v in req.within.items()}
        meet = " AND ".join(f"(mask_{a} & {m}) <> 0" for a, m in masks.items()) or "TRUE"
        held = " AND ".join(f"(mask_{a} & ~{m}) = 0" for a, m in masks.items()) or "TRUE"
        n = f"(SELECT count(*) FROM r WHERE {req.sql()})"
        enough = f"cnt * 10000 >= {req.supp_bp} * {n}"
        for plan, where in (("basic", meet), ("supported", f"{meet} AND {enough}"), ("split", f"{meet} AND {enough} AND NOT ({held})")):
            parts.append(f"SELECT '{name}' AS request, '{plan}' AS plan, (SELECT count(*) FROM b WHERE {where}) * {n} AS record_tests")
    return f"WITH {boxed(rel, primary_bp)} " + " UNION ALL ".join(parts)


def rules(rel: str, req: Request, primary_bp: int | None = 100, basis: str = "closed", head: str = "WITH ", tail: str = "") -> str:
    a = list(req.over or attrs_of(rel))
    rest = f"concat_ws(';', {', '.join(f"CASE WHEN x.{p} IS NULL THEN '{p}=' || b.{p} END" for p in a)})"
    bodies = "e" if basis == "all" else "z"
    least = f" AND NOT EXISTS (SELECT 1 FROM e y WHERE y.cnt = x.cnt AND y.level < x.level AND {inside(a, 'y', 'x')})" if basis == "minimal" else ""
    ctes = local_sets(rel, req, primary_bp) + globally_closed(rel) if basis == "global" else closed_local(rel, req, primary_bp)
    n = "(SELECT count(*) FROM d)"
    return f"""{head}{ctes}{tail}
SELECT x.k AS antecedent, {rest} AS consequent, b.cnt AS n_body, x.cnt AS n_ante, {n} AS n_dq, b.cnt * 10000 // {n} AS supp_bp, b.cnt * 10000 // x.cnt AS conf_bp
FROM {bodies} b JOIN e x ON x.level < b.level AND {inside(a, 'x', 'b')} WHERE b.cnt * 10000 >= {req.conf_bp} * x.cnt{least}"""
