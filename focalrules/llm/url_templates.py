"""Filter of pages by their URLs: rules first, then a path-template tree for each host.

Segments of a path become template segments by replacing runs of digits; all that lies below `DEPTH` segments is the last one. Level by level,
a branch is merged into its parent's wildcard if it is rare, has no label or if its labelled purity doesn't differ from that of its
siblings (a two-proportion test on smoothed rates), else it is kept. A template whose smoothed labelled purity is under the threshold is
rejected. Labels are 1 (good) and 0 (bad); in the query over pages they come from the rules. DataFrame functions only: the pages are read
once for the distinct templates with their counts, which are checkpointed, and once for the verdicts; a host's branches are salted.

Cases: null URLs and URLs without :// have an empty host and path, fit no rule and share one template; very long paths are used whole for
rules; ties can't occur, for the longest rule wins and rules differ; equal rows are judged each; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import checkpointed

#: Rules of the pages query (verdict, host, path).
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
DEPTH = 3
SALTS = 16
_NAMES = [f"t{i}" for i in range(1, DEPTH + 2)]
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.coalesce(F.instr(url, "://"), F.lit(0))
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    return F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _UPPER, _LOWER), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def longest_rule(host: Column, path: Column, rules) -> tuple[Column, Column]:
    """Text and verdict of the longest rule that fits, or nulls."""
    text = verdict = None
    for says, h, p in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r)):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        text = (F if text is None else text).when(fits, h + p)
        verdict = (F if verdict is None else verdict).when(fits, says)
    none = F.lit(None).cast("string")
    return (none, none) if text is None else (text, verdict)


def _levels(path: Column) -> list[Column]:
    """Template segments 1 to DEPTH and the rest of the path; null where the path has ended."""
    parts = F.filter(F.split(path, "/"), lambda x: x != "")
    out = [F.get(parts, F.lit(i)) for i in range(DEPTH)] + [F.when(F.size(parts) > DEPTH, F.array_join(F.slice(parts, DEPTH + 1, F.size(parts)), "/"))]
    return [F.regexp_replace(x, "[0-9]+", "#") for x in out]


def template_tree(labelled: DataFrame, support: int = 5, z: float = 1.96) -> DataFrame:
    """From rows (host, t1.., label or null) to one row for each distinct (host, t1..): merged names m1.. and the template's n, labels, good."""
    leaves = checkpointed(labelled.groupBy("host", *_NAMES).agg(F.count("*").alias("n"), F.count("label").alias("labels"), F.coalesce(F.sum("label"), F.lit(0)).cast("long").alias("good")))
    parents = ["host"]
    for i, child in enumerate(_NAMES, 1):
        merged = f"m{i}"
        sums = [F.sum(x).alias(x) for x in ("n", "labels", "good")]
        branches = leaves.filter(F.col(child).isNotNull()).groupBy(*parents, child).agg(*sums)
        whole = branches.groupBy(*parents).agg(F.sum("labels").alias("all_labels"), F.sum("good").alias("all_good"))
        salted = whole.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        same = _null_safe(branches, whole, parents) & (F.pmod(F.hash(child), F.lit(SALTS)) == F.col("salt"))
        branches = branches.join(salted.withColumnsRenamed({k: f"_{k}" for k in parents}), same).drop(*(f"_{k}" for k in parents), "salt")
        rest, rest_good = F.col("all_labels") - F.col("labels"), F.col("all_good") - F.col("good")
        p_child = (F.col("good") + 1) / (F.col("labels") + 2)
        p_rest = (rest_good + 1) / (rest + 2)
        p = (F.col("all_good") + 1) / (F.col("all_labels") + 2)
        apart = F.abs(p_child - p_rest) / F.sqrt(p * (1 - p) * (1 / (F.col("labels") + 2) + 1 / (rest + 2)))
        names = branches.select(*parents, child, F.when((F.col("n") < support) | (F.col("labels") == 0) | (apart < z), "*").otherwise(F.col(child)).alias(merged))
        on = _null_safe(leaves, names, [*parents, child])
        leaves = leaves.join(names.withColumnsRenamed({k: f"_{k}" for k in [*parents, child]}), on, "left").drop(*(f"_{k}" for k in [*parents, child]))
        leaves = checkpointed(leaves)
        parents = [*parents, merged]
    pooled = leaves.groupBy(*parents).agg(*(F.sum(x).alias(f"{x}_all") for x in ("n", "labels", "good")))
    on = _null_safe(leaves, pooled, parents)
    return leaves.join(pooled.withColumnsRenamed({k: f"_{k}" for k in parents}), on).drop(*(f"_{k}" for k in parents), "n", "labels", "good")


def _null_safe(left: DataFrame, right: DataFrame, keys: list[str]) -> Column:
    """Equality of left's keys with right's keys renamed to _key; nulls are equal."""
    on = F.lit(True)
    for k in keys:
        on = on & F.col(k).eqNullSafe(F.col(f"_{k}"))
    return on


def judge_urls(pages: DataFrame, rules=RULES, labels: Column | None = None, threshold: float = 0.5, good_prior: float = 1.0, bad_prior: float = 1.0, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """id_col, host, path, rule, verdict, template, purity for every row. labels: 1, 0 or null for a row of pages; by default what the rules say."""
    host, path = host_and_path(F.col(url_col))
    rows = pages.select(F.col(id_col), host.alias("host"), path.alias("path"), *([labels.cast("int").alias("label")] if labels is not None else []))
    text, says = longest_rule(F.col("host"), F.col("path"), rules)
    rows = rows.withColumns({"rule": text, "says": says})
    if labels is None:
        rows = rows.withColumn("label", (F.col("says") == "allow").cast("int"))
    rows = rows.withColumns(dict(zip(_NAMES, _levels(F.col("path")))))
    tree = template_tree(rows)
    purity = (F.col("good_all") + good_prior) / (F.col("labels_all") + (good_prior + bad_prior))
    shown = F.concat_ws("/", "host", *(f"m{i}" for i in range(1, DEPTH + 2)))
    keys = ["host", *_NAMES]
    judged = tree.select(*(F.col(k).alias(f"_{k}") for k in keys), shown.alias("template"), purity.alias("purity"))
    out = rows.join(judged, _null_safe(rows, judged, keys))
    verdict = F.coalesce(F.col("says"), F.when(F.col("purity") < threshold, "block").otherwise("allow"))
    return out.select(id_col, "host", "path", "rule", verdict.alias("verdict"), "template", F.round("purity", 6).alias("purity"))


def _oracle() -> str:
    """The same in DuckDB SQL over the table pages."""
    ordered = sorted(RULES, key=lambda r: (-len(r[1] + r[2]), r))
    fits = lambda h, p: f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')"
    rule = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{h + p}'" for _, h, p in ordered) + " END"
    says = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN '{v}'" for v, h, p in ordered) + " END"
    parts = "list_filter(string_split(path, '/'), lambda x: x <> '')"
    cut = [*(f"list_extract(parts, {i})" for i in range(1, DEPTH + 1)), f"CASE WHEN len(parts) > {DEPTH} THEN array_to_string(parts[{DEPTH + 1}:], '/') END"]
    levels = ", ".join(f"regexp_replace({x}, '[0-9]+', '#', 'g') AS {t}" for x, t in zip(cut, _NAMES))
    ts = _NAMES
    sql = f"""WITH cut AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
named AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*', 0), '{_UPPER}', '{_LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut),
ruled AS (SELECT *, {rule} AS rule, {says} AS says, {parts} AS parts FROM named),
rows_ AS (SELECT page_id, host, path, rule, says, CASE WHEN says IS NULL THEN NULL WHEN says = 'allow' THEN 1 ELSE 0 END AS label, {levels} FROM ruled),
l0 AS (SELECT host, {", ".join(ts)}, count(*) AS n, count(label) AS labels, coalesce(sum(label), 0) AS good FROM rows_ GROUP BY ALL)"""
    parents = ["host"]
    for i in range(1, DEPTH + 2):
        ps = ", ".join(parents)
        sql += f""",
b{i} AS (SELECT {ps}, t{i}, sum(n) AS n, sum(labels)::DOUBLE AS labels, sum(good)::DOUBLE AS good FROM l{i - 1} WHERE t{i} IS NOT NULL GROUP BY ALL),
c{i} AS (SELECT *, sum(labels) OVER (PARTITION BY {ps}) AS al, sum(good) OVER (PARTITION BY {ps}) AS ag FROM b{i}),
d{i} AS (SELECT {ps}, t{i}, CASE WHEN n < 5 OR labels = 0 OR abs((good + 1) / (labels + 2) - (ag - good + 1) / (al - labels + 2)) / sqrt((ag + 1) / (al + 2) * (1 - (ag + 1) / (al + 2)) * (1 / (labels + 2) + 1 / (al - labels + 2))) < 1.96 THEN '*' ELSE t{i} END AS m{i} FROM c{i}),
l{i} AS (SELECT l.*, d.m{i} FROM l{i - 1} l LEFT JOIN d{i} d ON {" AND ".join(f"l.{k} IS NOT DISTINCT FROM d.{k}" for k in [*parents, f"t{i}"])})"""
        parents.append(f"m{i}")
    keys = ["host", *ts]
    sql += f""",
pooled AS (SELECT {", ".join(keys)}, concat_ws('/', {", ".join(parents)}) AS template, (sum(good) OVER w + 1.0) / (sum(labels) OVER w + 2.0) AS purity FROM l{DEPTH + 1} WINDOW w AS (PARTITION BY {", ".join(parents)}))
SELECT r.page_id, r.host, r.path, r.rule, coalesce(r.says, CASE WHEN p.purity < 0.5 THEN 'block' ELSE 'allow' END) AS verdict, p.template, round(p.purity::DOUBLE, 6) AS purity
FROM rows_ r JOIN pooled p ON {" AND ".join(f"r.{k} IS NOT DISTINCT FROM p.{k}" for k in keys)}"""
    return sql


ORACLE_SQL = _oracle()
