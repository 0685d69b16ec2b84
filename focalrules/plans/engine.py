"""Front end: one relation's index, requests in any form, plan by name or chosen by cost."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from focalrules.operators import mine, packed
from focalrules.operators.boxes import SMALL_PAIRS, BoxIndex, build
from focalrules.plans import cost, six
from focalrules.plans.request import Request, parse
from focalrules.sources.relations import load


class Engine:
    def __init__(self, index: BoxIndex, form: str = "calibrated", weights: cost.Weights | None = None):
        self.index, self.form, self.weights = index, form, weights
        self._stats = None
        self._request = Request()

    @staticmethod
    def on(spark: SparkSession, sf_dir: str, relation: str, primary_bp: int = 100, **how) -> Engine:
        return Engine(build(load(spark, sf_dir, relation), primary_bp, **how))

    @property
    def stats(self):
        if self._stats is None:
            self._stats = self.index.stats()
        return self._stats

    def within(self, **values) -> Engine:
        return self._with(within=self._request.within | {a: (v,) if isinstance(v, str) else tuple(v) for a, v in values.items()})

    def over(self, *attrs: str) -> Engine:
        return self._with(over=attrs)

    def thresholds(self, supp_bp: int, conf_bp: int) -> Engine:
        return self._with(supp_bp=supp_bp, conf_bp=conf_bp)

    def _with(self, **changed) -> Engine:
        out = Engine(self.index, self.form, self.weights)
        out._stats, out._request = self._stats, replace(self._request, **changed)
        return out

    def choose(self, req: Request | None = None) -> cost.Choice:
        req = (req or self._request).checked(self.index.rel)
        return cost.choose(self.stats, req, self.index.focal_size(req), self.form, self.weights)

    def result(self, plan: str = "auto", req: Request | None = None, **how) -> six.PlanResult:
        req = req or self._request
        return six.run(self.choose(req).plan if plan == "auto" else plan, self.index, req, **how)

    def rules(self, plan: str = "auto", **how) -> DataFrame:
        return self.result(plan, **how).rules

    def explain(self) -> str:
        choice = self.choose()
        return "\n".join([choice.reason, *(f"{p}: {c:.6g}" for p, c in sorted(choice.costs.items(), key=lambda x: x[1]))])

    def query(self, text: str, plan: str = "auto") -> DataFrame:
        name, req = parse(text)
        if name != self.index.rel.name:
            raise ValueError(f"this index is of {self.index.rel.name}, not {name}")
        return self.result(plan, req).rules

    def is_complete(self, req: Request) -> bool:
        """Whether the stored sets answer this request wholly: its least count isn't under the stored one."""
        req = req.checked(self.index.rel)
        return mine.least_count(self.index.focal_size(req), req.supp_bp) >= self.index.least

    def run_many(self, requests: list[Request], rules: bool = False) -> DataFrame:
        """Many requests by two passes over the cells: request, itemset, n_local, n_dq of the frequent stored sets, or with `rules` the rules.

        Requests are driver-sized. Cells are tagged with the requests they belong to, met under the stored shapes and counted together; a
        request's own item attributes and thresholds hold for its rows. A set that is cut down to them has the count of its closure.
        """
        index, layout = self.index, self.index.layout
        if not layout.fits:
            raise ValueError("codes of this relation don't fit into one long; run its requests one by one")
        requests = [r.checked(index.rel) for r in requests]
        tags = F.array_compact(F.array(*(F.when(r.holds(), F.lit(i)) for i, r in enumerate(requests))))
        shares = -(-index.pairs * len(requests) // SMALL_PAIRS)  # one task counts for few requests, not for many
        cells = index.cells.repartition(min(shares, 1_000)) if index.few and shares > 1 else index.cells
        tagged = cells.select("code", "cnt", F.explode(tags).alias("request"))
        sizes = tagged.groupBy("request").agg(F.sum("cnt").cast("long").alias("n_dq"))
        about = [(i, r.supp_bp, r.conf_bp) for i, r in enumerate(requests)]
        about = F.broadcast(index.boxes.sparkSession.createDataFrame(about, "request int, supp_bp int, conf_bp int").join(F.broadcast(sizes), "request"))

        def met(shapes):
            each = tagged.select("request", "code", "cnt", F.explode(F.expr(packed.longs(shapes))).alias("_m"))
            if layout.nulls:
                each = each.filter(layout.shape("code & _m") == F.col("_m"))
            return each.select("request", F.expr("code & _m").alias("code"), "cnt")

        cuts = F.expr(f"array({', '.join(f'struct({i} AS request, {layout.mask(r.over)}L AS over)' for i, r in enumerate(requests))})")
        asked = index.boxes.select("code", F.explode(cuts).alias("x")).select("x.request", F.expr("code & x.over").alias("code")).filter("code <> 0").distinct()
        below = sorted({y for x in index.shapes for y in layout.shapes(a for a in index.rel.attrs if layout.field[a] & x)})
        n_local = F.sum("cnt").cast("long").alias("n_local")
        counted = met(below).join(asked, ["request", "code"]).groupBy("request", "code").agg(n_local).join(about, "request")
        frequent = counted.filter("n_local * 10000 >= supp_bp * n_dq")
        if not rules:
            return frequent.select("request", layout.key("code").alias("itemset"), "n_local", "n_dq")
        frequent = index.hold(frequent)
        each = packed.parts(layout, frequent, index.rel.attrs)
        above = each.groupBy("request", F.col("part").alias("code")).agg(F.max("n_local").alias("most"))
        bodies = frequent.join(above, ["request", "code"], "left").filter("most is null or most < n_local").drop("most")
        split = packed.parts(layout, bodies, index.rel.attrs).withColumnRenamed("n_local", "n_body")
        wanted = split.select("request", F.col("part").alias("code")).distinct()
        ante = met(below).join(wanted, ["request", "code"]).groupBy("request", F.col("code").alias("part")).agg(F.sum("cnt").cast("long").alias("n_ante"))
        kept = split.join(ante, ["request", "part"]).filter("n_body * 10000 >= conf_bp * n_ante")
        numbers = [F.expr("cast(n_body * 10000 div n_dq as long)").alias("supp_bp"), F.expr("cast(n_body * 10000 div n_ante as long)").alias("conf_bp")]
        return kept.select("request", layout.key("part").alias("antecedent"), layout.key("code - part").alias("consequent"), "n_body", "n_ante", "n_dq", *numbers)
