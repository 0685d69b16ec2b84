"""Goldens of the worked example, and agreement of plans, counters and miners with enumeration."""

from itertools import combinations

import pytest
from pyspark.sql import functions as F

from focalrules.functions.itemsets import key_of
from focalrules.operators import boxes as B
from focalrules.operators import count, mine, online
from focalrules.plans import cost, six
from focalrules.plans.engine import Engine
from focalrules.plans.request import Request
from focalrules.sources.relations import SALARY, SALARY_ATTRS, load, relation_of

SEATTLE = {"location": ("L2",), "gender": ("F",)}


@pytest.fixture(scope="module")
def engine(spark):
    return Engine.on(spark, "", "salary", 1800)


def enumerated(rows, least):
    """All itemsets (as sorted item tuples) with at least `least` rows."""
    counts = {}
    for r in rows:
        items = [f"{a}={v}" for a, v in zip(SALARY_ATTRS, r)]
        for n in range(1, len(items) + 1):
            for s in combinations(items, n):
                counts[s] = counts.get(s, 0) + 1
    return {";".join(s): n for s, n in counts.items() if n >= least}


def closed(sets):
    return {s: n for s, n in sets.items() if not any(n == m and set(s.split(";")) < set(t.split(";")) for t, m in sets.items())}


def as_dict(df, attrs, value="cnt"):
    return {r.k: r.v for r in df.select(key_of(attrs).alias("k"), F.col(value).alias("v")).collect()}


@pytest.mark.parametrize("least, frequent, n_closed", [(1, 507, 44), (2, 106, 33), (3, 47, 21), (5, 8, 7)])
def test_closed_sets(spark, least, frequent, n_closed):
    rel = load(spark, "", "salary")
    freq = mine.cube(rel, rel.cells, least, boxes=True)
    want = enumerated(SALARY, least)
    assert as_dict(freq, rel.attrs) == want and len(want) == frequent
    assert as_dict(mine.close_by_extent(freq, rel.attrs), rel.attrs) == closed(want) and len(closed(want)) == n_closed


def test_miners_agree(spark):
    rel = load(spark, "", "salary")
    want = enumerated(SALARY, 3)
    assert as_dict(mine.levelwise(rel, rel.cells, 3), rel.attrs) == want
    assert as_dict(mine.prefix_closed(rel, rel.cells, 3), rel.attrs) == closed(want)


def test_counters_agree(engine):
    rel, boxes = engine.index.rel, engine.index.boxes
    want = as_dict(count.by_items(boxes, rel.cells.filter("gender = 'F'"), rel.attrs), rel.attrs)
    for name, way in count.WAYS.items():
        assert as_dict(way(boxes, rel.cells.filter("gender = 'F'"), rel.attrs), rel.attrs) == want, name


@pytest.mark.parametrize("plan", six.PLANS)
def test_worked_example(engine, plan):
    found = engine.within(**SEATTLE).over("age", "salary").thresholds(7500, 7500).rules(plan).collect()
    assert sorted((r.antecedent, r.consequent, r.n_body, r.n_ante, r.n_dq, r.conf_bp) for r in found) == [("age=A1", "salary=S2", 3, 3, 4, 10000), ("salary=S2", "age=A1", 3, 3, 4, 10000)]


def test_strict_items_find_none(engine):
    assert engine.within(**SEATTLE).over("age", "salary").thresholds(7500, 7500).rules("split", item_scope="strict").count() == 0


def test_global_rule(engine):
    found = engine.over("age", "salary").thresholds(4000, 8000).rules("split").collect()
    assert ("age=A0", "salary=S2", 5, 6, 11) in [(r.antecedent, r.consequent, r.n_body, r.n_ante, r.n_dq) for r in found]


@pytest.mark.parametrize("kind", ["tight", "logical"])
def test_plans_agree(spark, kind):
    engine = Engine.on(spark, "", "salary", 1800, kind=kind)
    for within in ({}, {"company": ("C1", "C3")}, {"gender": ("M",), "location": ("L0", "L1")}):
        req = Request(within, None, 5000, 5000)
        seen = [sorted(map(tuple, engine.result(p, req).rules.collect())) for p in ("basic", "split", "scratch")]
        assert seen[0] == seen[1] == seen[2]


def test_empty_focal_subset(engine):
    rel = engine.index.rel
    req = Request({"company": ("C3",), "gender": ("M",)}, None, 1000, 1000)
    assert online.focal_size(rel, req) == 0
    assert engine.result("split", req).rules.count() == 0 and engine.result("scratch", req).rules.count() == 0


def test_tree_finds_what_a_scan_finds(engine):
    i = engine.index
    for within in ({"company": ("C0",)}, {"age": ("A0",), "gender": ("F",)}, {}):
        tree = B.descend(B.pack(i.boxes, i.rel, 4), B.leaf_of(i.boxes, i.rel, 4), i.rel, within)
        assert as_dict(tree, i.rel.attrs) == as_dict(i.boxes.filter(B.overlaps(i.rel, within)), i.rel.attrs)


def test_contained_counts_are_global(engine):
    i = engine.index
    req = Request({"company": ("C0", "C1")})
    inside = online.classify(i.boxes, i.rel, req).filter("rel = 'contained'")
    assert as_dict(count.auto(inside, online.select(i.rel, req), i.rel.attrs), i.rel.attrs) == as_dict(inside, i.rel.attrs)


def test_save_and_load(engine, spark, tmp_path):
    engine.index.save(str(tmp_path))
    again = B.BoxIndex.load(spark, str(tmp_path))
    assert as_dict(again.boxes, again.rel.attrs) == as_dict(engine.index.boxes, engine.index.rel.attrs)
    assert again.rel.domains == engine.index.rel.domains and again.rel.records == 11


def test_nulls_are_no_items(spark):
    rel = relation_of("n", spark.createDataFrame([("x", None), ("x", "1"), (None, None)], "a string, b string"))
    assert as_dict(mine.cube(rel, rel.cells, 1), rel.attrs) == {"a=x": 2, "b=1": 1, "a=x;b=1": 1}


def test_costs(engine):
    stats, req = engine.stats, Request({"company": ("C0",)}, None, 5000, 5000).checked(engine.index.rel)
    for form in ("printed", "bounded"):
        total = {p: sum(cost.parts(p, stats, req, 3, form).values()) for p in six.PLANS}
        assert all(v >= 0 for v in total.values())
    assert total["supported"] <= total["basic"] and total["supported_merged"] <= total["merged"]
    assert sum(cost.parts("basic", stats, req, 3).values()) <= sum(cost.parts("basic", stats, req, 6).values())
    assert engine.choose(req).plan in six.PLANS


def test_calibration_recovers_weights():
    log = [([a, b, c, d], 2 * a + 0.5 * b + 3 * d) for a, b, c, d in [(1, 2, 3, 1), (4, 1, 0, 2), (2, 8, 1, 1), (0, 3, 5, 2), (7, 2, 2, 3), (1, 1, 9, 1)]]
    w = cost.calibrate(log)
    assert abs(w.nodes - 2) < 1e-3 and abs(w.records - 0.5) < 1e-3 and w.rules < 1e-3 and abs(w.jobs - 3) < 1e-2
