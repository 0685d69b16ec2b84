"""The six interchangeable plans. Each builds ordinary DataFrames; the split plan counts no contained set, the merged ones count once."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from focalrules.operators import mine, online, packed
from focalrules.operators.boxes import BoxIndex, descend, meets
from focalrules.operators.text import Text, grouped
from focalrules.plans.request import Request
from focalrules.session import checkpointed

PLANS = ("basic", "merged", "supported", "supported_merged", "split", "scratch")


@dataclass
class PlanResult:
    rules: DataFrame
    read_counted: Callable[[], DataFrame]
    n_dq: int
    stages: dict[str, DataFrame] = field(default_factory=dict)

    @property
    def counted(self) -> DataFrame:
        """Sets whose local counts the plan knows: attributes, n_local."""
        return self.read_counted()

    def work(self) -> dict[str, int]:
        """Rows after each operator (one job each)."""
        return {name: df.count() for name, df in self.stages.items()}


def _empty(index: BoxIndex) -> PlanResult:
    spark = index.boxes.sparkSession
    rules = spark.createDataFrame([], "antecedent string, consequent string, n_body long, n_ante long, n_dq long, supp_bp long, conf_bp long")
    counted = index.boxes.select(*index.rel.attrs, F.col("cnt").alias("n_local")).limit(0)
    return PlanResult(rules, lambda: counted, 0)


def run(name: str, index: BoxIndex, req: Request, item_scope: str = "project", basis: str = "closed", closed_in: str = "focal", scope: str = "primary", reuse: bool | None = None, search: str = "scan", miner: str = "cube") -> PlanResult:
    """Rules of one request by the named plan.

    basis: bodies are 'closed' sets, 'all' subsets of them, or closed with 'minimal' antecedents. closed_in: closed among the focal records, or
    in the whole relation as stored ('global'). scope (scratch only): 'primary' answers as the index does, 'local' without its limit.
    reuse: look antecedents up among the sets counted already, in place of counting them in the focal records, which is what the plans on the
    index do by default (the scratch plan has mined them). search: 'scan' of the boxes or descent of the 'tree'. miner (scratch only): 'cube',
    'levelwise' or 'prefix'.
    """
    rel = index.rel
    req = req.checked(rel)
    n_dq = index.focal_size(req)
    if not n_dq:
        return _empty(index)
    reuse = name == "scratch" if reuse is None else reuse
    if item_scope == "strict":
        reuse = False  # an antecedent's closure may have been dropped
    if index.layout.fits and (name != "scratch" or miner == "cube"):
        return _packed(name, index, req, n_dq, item_scope, basis, closed_in, scope, reuse, search)
    return _wide(name, index, req, n_dq, item_scope, basis, closed_in, scope, reuse, search, miner)


def _found(index: BoxIndex, req: Request, least: int, search: str, boxes: DataFrame | Text) -> DataFrame | Text:
    """Boxes that meet the request and reach a count."""
    if search == "tree":
        leaves, nodes = index.nodes()
        return descend(nodes, leaves, index.rel, req.within, least)
    return boxes.filter(f"({meets(index.rel, req.within)})" + (f" AND cnt >= {packed.number(least, 'cnt')}" if least > 1 else ""))


def _packed(name, index, req, n_dq, item_scope, basis, closed_in, scope, reuse, search) -> PlanResult:
    """Sets as longs. Counting reads the focal cells once in E, once more in V; once in VS; not at all for contained sets.

    A plan is two texts, one up to the sets that are held and one of the rules.
    """
    rel, layout, over = index.rel, index.layout, req.over
    least = mine.least_count(n_dq, req.supp_bp)
    enough = f"n_local >= {packed.number(least, 'n_local')}"
    near = (lambda sets: sets.hint(layout.near)) if index.few or index.pairs <= packed.MOST_BROADCAST else lambda sets: sets  # sets are fewer than pairs
    focal = index.texts["cells"].filter(packed.holds(req.within))
    shapes = sorted({x & layout.mask(over) for x in index.shapes} - {0})
    below = sorted({y for x in shapes for y in layout.shapes(a for a in rel.attrs if layout.field[a] & x)})
    stages: dict[str, DataFrame] = {}

    def held(sets):
        sets = Text.of(index.hold(sets.df))
        return sets.coalesce(1) if index.few else sets  # it is one partition, but the planner can't tell that of a cached plan

    if name == "scratch":
        counted = packed.cube(layout, focal, over, least)
        if scope == "primary":
            stored = packed.count(layout, counted, index.texts["cells"], layout.shapes(over), index.n_boxes).filter(f"n_local >= {index.least}L")
            counted = counted.join(near(stored.select("code")), "code", "left_semi")
        known = counted
    else:
        supported = name not in ("basic", "merged")
        found = _found(index, req, least if supported else 0, search, index.texts["boxes"])
        if search == "tree":
            found = Text.of(found.coalesce(1) if index.few else found)
        stages["SS" if supported else "S"] = found
        cands = packed.restrict(layout, online.classify(found, rel, req), over, item_scope)
        if name == "split":
            contained = cands.filter(f"rel = 'contained' and cnt >= {packed.number(least, 'cnt')}").selectExpr("code", "cnt AS n_local")
            partial = cands.filter("rel = 'partial'")
            stages |= {"contained": contained, "partial": partial}
            survivors = packed.count(layout, partial, focal, shapes, index.n_boxes).filter(enough)
            known = counted = contained.union(survivors.selectExpr("code", "n_local"))
        elif "merged" in name and basis == "closed" and not reuse:
            asked = packed.parts(layout, cands, over, whole=True, columns=("code & _m AS code",))
            known = held(packed.count(layout, asked, focal, below, index.n_boxes))  # bodies and antecedents at once
            own = cands.select("code")  # broadcast, for Spark moves this join below the one partition that held sets are made
            own = own.hint("broadcast") if index.few else near(own)
            counted = known.join(own, "code", "left_semi").filter(enough)
        else:
            known = packed.count(layout, cands, focal, shapes, index.n_boxes)
            known = counted = known.filter(enough)
    if known is counted and (name != "scratch" or scope == "primary"):
        known = counted = held(counted)
    stages["E"] = counted
    if basis == "all":
        bodies = grouped(packed.parts(layout, counted, over, whole=True), "part", "max(n_local) AS n_local").selectExpr("part AS code", "n_local")
    else:
        bodies = packed.closed_in(layout, counted, over) if closed_in == "focal" else counted
    stages["focal"] = bodies
    each = packed.parts(layout, bodies, over, columns=("code & _m AS ante", "code AS body", "n_local AS n_body"))
    if reuse:
        ante = grouped(packed.parts(layout, counted, over, whole=True), "part", "max(n_local) AS n_ante").selectExpr("part AS ante", "n_ante")
    elif "merged" in name and basis == "closed":
        ante = known.selectExpr("code AS ante", "n_local AS n_ante")
    else:
        ante = packed.count(layout, each.selectExpr("ante AS code"), focal, below, index.n_boxes).selectExpr("code AS ante", "n_local AS n_ante")
    kept = online.confirmed(each.join(near(ante), "ante"), n_dq, req)
    rules = kept.selectExpr(f"{layout.key_sql('ante')} AS antecedent", f"{layout.key_sql('body - ante')} AS consequent", *online.RULE_NUMBERS).df
    if basis == "minimal":
        rules = online.minimal_antecedents(rules)
    return PlanResult(rules, lambda: counted.select(*(c.alias(a) for a, c in layout.labels("code").items()), "n_local"), n_dq, stages)


def _wide(name, index, req, n_dq, item_scope, basis, closed_in, scope, reuse, search, miner) -> PlanResult:
    """Sets as rows of attribute columns, for relations whose codes don't fit into one long."""
    rel = index.rel
    least = mine.least_count(n_dq, req.supp_bp)
    focal = online.select(rel, req)
    stages: dict[str, DataFrame] = {}
    if name == "scratch":
        counted = checkpointed(online.mine_local(rel, req, n_dq, scope, index.least, miner))
    else:
        supported = name not in ("basic", "merged")
        found = _found(index, req, least if supported else 0, search, index.boxes)
        stages["SS" if supported else "S"] = found
        cands = online.restrict_items(online.classify(found, rel, req), rel, req.over, item_scope)
        if "merged" in name and basis == "closed" and closed_in == "focal" and not reuse:
            rules = online.supported_verify(cands, focal, rel, req, n_dq)
            counted = online.eliminate(cands, focal, rel, least)
            return PlanResult(rules, lambda: counted, n_dq, stages | {"E": counted})
        if name == "split":
            contained = cands.filter("rel = 'contained'").select(*rel.attrs, F.col("cnt").alias("n_local")).filter(F.col("n_local") >= least)
            partial = cands.filter("rel = 'partial'")
            stages |= {"contained": contained, "partial": partial}
            counted = online.union(contained, online.eliminate(partial, focal, rel, least))
        else:
            counted = online.eliminate(cands, focal, rel, least)
        counted = checkpointed(counted)
    stages["E"] = counted
    if basis == "all":
        bodies = online.all_subsets(counted, rel.attrs)
    else:
        bodies = online.local_closed(counted, rel.attrs) if closed_in == "focal" and not (name == "scratch" and miner == "prefix") else counted
    rules = online.verify(counted, bodies, focal, rel, req, n_dq, reuse)
    if basis == "minimal":
        rules = online.minimal_antecedents(rules)
    stages["focal"] = bodies
    return PlanResult(rules, lambda: counted, n_dq, stages)
