"""Online operators over boxes and cells. Itemsets are rows of nullable attribute columns; n_local is a count among the focal records."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.functions.itemsets import key_of, level_of, splits
from focalrules.operators import count, mine
from focalrules.operators.boxes import BoxIndex, meets, overlaps
from focalrules.operators.packed import number
from focalrules.plans.request import Request
from focalrules.sources.relations import Relation


def select(rel: Relation, req: Request) -> DataFrame:
    """The focal cells."""
    return rel.cells.filter(req.holds())


def focal_size(rel: Relation, req: Request) -> int:
    return int(select(rel, req).agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("n")).first()["n"])


def search(index: BoxIndex, req: Request) -> DataFrame:
    """Boxes that meet the focal values: coarse, without false negatives."""
    return index.boxes.filter(overlaps(index.rel, req.within))


def supported_search(index: BoxIndex, req: Request, n_dq: int) -> DataFrame:
    """The same with enough records in the whole relation; a local count is never larger."""
    return search(index, req).filter(F.col("cnt") >= mine.least_count(n_dq, req.supp_bp))


def classify(cands: DataFrame, rel: Relation, req: Request) -> DataFrame:
    """rel: contained (all records of the set are focal), partial, or disjoint."""
    inside = " AND ".join(f"(`mask_{a}` & ~{rel.mask(a, v)}L) = 0" for a, v in req.within.items()) or "true"
    return cands.selectExpr("*", f"CASE WHEN NOT ({meets(rel, req.within)}) THEN 'disjoint' WHEN {inside} THEN 'contained' ELSE 'partial' END AS rel")


def restrict_items(cands: DataFrame, rel: Relation, over: tuple[str, ...], scope: str = "project") -> DataFrame:
    """Only item attributes: strict drops sets with others; project cuts sets down and keeps, of equal ones, that of the largest count (the closure)."""
    foreign = [a for a in rel.attrs if a not in over]
    if not foreign:
        return cands
    if scope == "strict":
        return cands.filter(reduce(Column.__and__, (F.col(a).isNull() for a in foreign)))
    kept = [c for c in cands.columns if c not in rel.attrs and c != "level"]
    cut = cands.select(*(F.col(a) for a in over), F.struct("cnt", *(c for c in kept if c != "cnt")).alias("_x")).filter(reduce(Column.__or__, (F.col(a).isNotNull() for a in over)))
    best = cut.groupBy(*over).agg(F.max_by("_x", "_x.cnt").alias("_x")).select(*over, "_x.*")
    out = best.withColumns({a: F.lit(None).cast("string") for a in foreign})
    return out.withColumn("level", level_of(rel.attrs)).select(*cands.columns)


def eliminate(cands: DataFrame, focal: DataFrame, rel: Relation, least: int, way=count.auto) -> DataFrame:
    """attributes, n_local of the candidates with at least `least` focal records."""
    return way(cands, focal, rel.attrs).filter(F.col("cnt") >= least).withColumnRenamed("cnt", "n_local")


def union(contained: DataFrame, survivors: DataFrame) -> DataFrame:
    """Disjoint lists, so nothing is compared."""
    return contained.unionByName(survivors)


def local_closed(counts: DataFrame, attrs: list[str]) -> DataFrame:
    """Sets without a strict superset of the same local count."""
    return mine.close_by_superset(counts.withColumnRenamed("n_local", "cnt"), attrs).withColumnRenamed("cnt", "n_local")


def all_subsets(counts: DataFrame, attrs: list[str]) -> DataFrame:
    """Every subset of the given sets with its local count, that of the largest superset: Definition by all frequent sets."""
    from focalrules.functions.itemsets import from_key

    most = splits(counts, attrs, full=True).groupBy(F.col("part").alias("itemset")).agg(F.max("n_local").alias("n_local"))
    return most.select("n_local", *(c.alias(a) for a, c in from_key(F.col("itemset"), attrs).items())).select(*attrs, "n_local")


def generate(bodies: DataFrame, attrs: list[str]) -> DataFrame:
    """antecedent, consequent, itemset, n_body for every split of every body of two items or more."""
    return splits(bodies.withColumn("itemset", key_of(attrs)), attrs).select(F.col("part").alias("antecedent"), F.col("rest").alias("consequent"), "itemset", F.col("n_local").alias("n_body"))


def antecedent_counts(rules: DataFrame, counts: DataFrame, focal: DataFrame, rel: Relation, reuse: bool = True, way=count.auto) -> DataFrame:
    """antecedent, n_ante: by lookup among counted sets (reuse), or by counting the distinct antecedents in the focal cells."""
    from focalrules.functions.itemsets import from_key

    if reuse:
        held = splits(counts, rel.attrs, full=True).groupBy(F.col("part").alias("antecedent")).agg(F.max("n_local").alias("n_ante"))
        return held
    asked = rules.select("antecedent").distinct().select(*(c.alias(a) for a, c in from_key(F.col("antecedent"), rel.attrs).items()))
    return way(asked, focal, rel.attrs).select(key_of(rel.attrs).alias("antecedent"), F.col("cnt").alias("n_ante"))


RULE_NUMBERS = ("n_body", "n_ante", "n_dq", "supp_bp", "conf_bp")


def confirmed(rules: DataFrame, n_dq: int, req: Request) -> DataFrame:
    """Rows (n_body, n_ante) that reach both thresholds, with floors of the shares in basis points."""
    kept = rules.filter(f"n_body * 10000 >= {number(req.supp_bp * n_dq, 'n_body')} AND n_body * 10000 >= {number(req.conf_bp, 'n_ante')} * n_ante")
    bp = lambda of: f"cast(cast(n_body as long) * 10000 div {of} as long)"
    return kept.selectExpr("* EXCEPT (n_body, n_ante)", "cast(n_body as long) AS n_body", "cast(n_ante as long) AS n_ante", f"{n_dq}L AS n_dq", f"{bp(f'{n_dq}L')} AS supp_bp", f"{bp('n_ante')} AS conf_bp")


def confirm(rules: DataFrame, n_dq: int, req: Request) -> DataFrame:
    """Rules that reach both thresholds."""
    return confirmed(rules, n_dq, req).select("antecedent", "consequent", *RULE_NUMBERS)


def verify(survivors: DataFrame, bodies: DataFrame, focal: DataFrame, rel: Relation, req: Request, n_dq: int, reuse: bool = True) -> DataFrame:
    """Rules of the bodies; survivors are all counted sets, to look antecedents up in."""
    rules = generate(bodies, rel.attrs)
    ante = antecedent_counts(rules, survivors, focal, rel, reuse)
    return confirm(rules.join(ante, "antecedent"), n_dq, req)


def supported_verify(cands: DataFrame, focal: DataFrame, rel: Relation, req: Request, n_dq: int, closed: bool = True, way=count.auto) -> DataFrame:
    """Candidates and their antecedents counted in one pass over the focal cells; both thresholds tested together at the end."""
    from focalrules.functions.itemsets import from_key

    asked = splits(cands.select(*rel.attrs), rel.attrs, full=True).select("part").distinct()
    asked = asked.select(*(c.alias(a) for a, c in from_key(F.col("part"), rel.attrs).items()))
    counted = way(asked, focal, rel.attrs).withColumnRenamed("cnt", "n_local")
    same = reduce(Column.__and__, (F.col(a).eqNullSafe(F.col(f"_{a}")) for a in rel.attrs))
    own = counted.join(cands.select(*(F.col(a).alias(f"_{a}") for a in rel.attrs)), same, "left_semi")
    bodies = local_closed(own.filter(F.col("n_local") >= mine.least_count(n_dq, req.supp_bp)), rel.attrs) if closed else own
    ante = counted.select(key_of(rel.attrs).alias("antecedent"), F.col("n_local").alias("n_ante"))
    return confirm(generate(bodies, rel.attrs).join(ante, "antecedent"), n_dq, req)


def minimal_antecedents(rules: DataFrame) -> DataFrame:
    """Rules whose antecedent is a minimal generator: no smaller antecedent of the same body has the same count.

    A body's antecedents are split once more, so rules meet on (body, smaller antecedent), never on a count.
    """
    body = F.array_join(F.array_sort(F.concat(F.split("antecedent", ";"), F.split("consequent", ";"))), ";")
    named = rules.withColumns({"_body": body, "_items": F.split("antecedent", ";")})
    smaller = named.filter("size(_items) > 1").select("antecedent", "_body", "n_ante", F.explode(F.sequence(F.lit(1), F.expr("cast(shiftleft(1, size(_items)) - 2 as int)"))).alias("_bits"), "_items")
    smaller = smaller.select("_body", F.col("antecedent").alias("_larger"), "n_ante", F.expr("array_join(filter(_items, (x, i) -> shiftright(_bits, i) % 2 = 1), ';')").alias("antecedent"))
    held = named.select("_body", "antecedent", "n_ante")
    redundant = smaller.join(held, ["_body", "antecedent", "n_ante"], "left_semi").select("_body", F.col("_larger").alias("antecedent")).distinct()
    return named.join(redundant, ["_body", "antecedent"], "left_anti").select("antecedent", "consequent", *RULE_NUMBERS)


def mine_local(rel: Relation, req: Request, n_dq: int, scope: str = "local", primary: int = 1, miner: str = "cube") -> DataFrame:
    """attributes, n_local of all sets (miner prefix: the closed ones) frequent among the focal records, mined from scratch; scope primary keeps
    those stored globally as well."""
    least, over = mine.least_count(n_dq, req.supp_bp), list(req.over or rel.attrs)
    focal = select(rel, req)
    cut = focal.groupBy(*over).agg(F.sum("cnt").alias("cnt"))
    if miner == "cube" and len(over) <= mine.CUBE_ATTRS:
        freq = mine.cube(rel, cut, least, over)
    else:
        part = Relation(rel.name, cut, over, rel.domains, n_dq)
        freq = mine.prefix_closed(part, cut, least) if miner == "prefix" else mine.levelwise(part, cut, least)
    freq = freq.select(*(F.col(a) if a in over else F.lit(None).cast("string").alias(a) for a in rel.attrs), F.col("cnt").alias("n_local"))
    if scope == "primary":
        whole = count.auto(freq, rel.cells, rel.attrs).filter(F.col("cnt") >= primary).select(*(F.col(a).alias(f"_{a}") for a in rel.attrs))
        freq = freq.join(whole, reduce(Column.__and__, (F.col(a).eqNullSafe(F.col(f"_{a}")) for a in rel.attrs)), "left_semi")
    return freq
