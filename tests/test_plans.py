"""What the plans do: batches, searches and look-ups agree, contained sets aren't counted, merged plans count once."""

import pytest

from focalrules.operators import boxes, online, packed, text
from focalrules.plans import cost, six, workloads
from focalrules.plans.engine import Engine
from focalrules.plans.request import Request
from focalrules.sources.relations import relation_of

REQUESTS = [Request({"gender": ("F",)}, None, 4000, 5000), Request({"company": ("C0", "C1")}, ("age", "salary", "title"), 3000, 4000), Request({}, ("age", "salary"), 4000, 8000)]


@pytest.fixture(scope="module")
def engine(spark):
    return Engine.on(spark, "", "salary", 1800)


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_batches_answer_as_single_requests(engine):
    found = engine.run_many(REQUESTS, rules=True).collect()
    for i, req in enumerate(REQUESTS):
        assert sorted(tuple(r)[1:] for r in found if r.request == i) == rows(engine.result("split", req).rules)
    sets = engine.run_many(REQUESTS).collect()
    assert {r.request for r in sets} == {0, 1, 2} and all(r.n_local * 10_000 >= REQUESTS[r.request].supp_bp * r.n_dq for r in sets)


@pytest.mark.parametrize("plan", six.PLANS)
def test_ways_of_a_plan_agree(engine, plan):
    for req in REQUESTS:
        want = rows(engine.result(plan, req).rules)
        assert want == rows(engine.result(plan, req, reuse=True).rules)
        if plan == "scratch":
            assert want == rows(engine.result(plan, req, miner="levelwise").rules) == rows(engine.result(plan, req, miner="prefix").rules)
        else:
            assert want == rows(engine.result(plan, req, search="tree").rules)


def test_counting_passes(engine, monkeypatch):
    """Record-level counts a plan asks for: E and V are two, VS is one; split asks for partial sets only."""
    asked = []
    inner = packed.count

    def spy(layout, sets, cells, shapes, n_sets=None):
        asked.append(sets.select("code").distinct().count())
        return inner(layout, sets, cells, shapes, n_sets)

    monkeypatch.setattr(packed, "count", spy)
    req, seen = REQUESTS[1], {}
    for plan in six.PLANS[:-1]:
        asked.clear()
        engine.result(plan, req).rules.collect()
        seen[plan] = list(asked)
    assert {p: len(n) for p, n in seen.items()} == {"basic": 2, "merged": 1, "supported": 2, "supported_merged": 1, "split": 2}
    assert seen["split"][0] < seen["supported"][0] <= seen["basic"][0]


@pytest.mark.parametrize("plan", six.PLANS)
def test_few_cells_are_counted_without_a_shuffle(spark, engine, monkeypatch, plan):
    """A grid runs 216 plans: each shuffle of a few thousand cells would cost more than their counting. More cells than that stay apart."""
    rules = [engine.result(plan, req).rules for req in REQUESTS]
    assert not [x for x in rules if "hashpartitioning" in x._jdf.queryExecution().executedPlan().toString()]
    monkeypatch.setattr(boxes, "SMALL_PAIRS", 0)
    apart = Engine(boxes.BoxIndex(engine.index.rel, 1800, engine.index.boxes.drop("code")))
    assert engine.index.cells.rdd.getNumPartitions() == 1 < apart.index.cells.rdd.getNumPartitions()
    assert [rows(x) for x in rules] == [rows(apart.result(plan, req).rules) for req in REQUESTS]


@pytest.mark.parametrize("plan", six.PLANS)
def test_few_sets_are_joined_in_one_task(spark, engine, monkeypatch, plan):
    """A broadcast is a job of its own, and the rest of the plan is made anew behind it; merged plans keep one. Many boxes are still broadcast."""
    found = {}
    for search in ("scan", "tree"):
        rules = [engine.result(plan, req, search=search).rules for req in REQUESTS]
        if search == "scan":
            assert {x._jdf.queryExecution().executedPlan().toString().count("Exchange") for x in rules} == {int("merged" in plan)}
        found[search] = [rows(x) for x in rules]
    monkeypatch.setattr(boxes, "SMALL", 0)
    many = Engine(boxes.BoxIndex(engine.index.rel, 1800, engine.index.boxes.drop("code")))
    assert (engine.index.layout.near, many.index.layout.near) == ("shuffle_hash", "broadcast")
    assert found["scan"] == found["tree"] == [rows(many.result(plan, req).rules) for req in REQUESTS]


def test_focal_records_are_summed_once(spark, monkeypatch):
    """The six plans of a request and all requests of the same values share one sum; thresholds and the order of values don't matter."""
    index, seen, holds = Engine.on(spark, "", "salary", 1800).index, [], Request.holds
    monkeypatch.setattr(Request, "holds", lambda self: seen.append(self) or holds(self))
    same = [Request({"company": ("C0", "C1"), "gender": ("F",)}), Request({"gender": ("F",), "company": ("C1", "C0", "C1")}, ("age",), 100, 200)]
    assert [index.focal_size(x) for x in same for _ in six.PLANS] == [3] * 12 and len(seen) == 1
    assert [index.focal_size(x) for x in REQUESTS] == [online.focal_size(index.rel, x) for x in REQUESTS] and len(seen) == 1 + 2 * len(REQUESTS)


@pytest.mark.parametrize("plan", six.PLANS)
def test_requests_that_differ_in_numbers_share_code(spark, engine, plan):
    """A grid asks 36 requests at four places: compiling each plan for each of them would take longer than running it."""
    compiled = spark._jvm.org.apache.spark.metrics.source.CodegenMetrics.METRIC_COMPILATION_TIME()
    n, within = [], {"gender": ("M",)}
    for supp, conf in ((2100, 4100), (3300, 5200), (4400, 6300), (2700, 7400)):
        before = compiled.getCount()
        engine.result(plan, Request(within, None, supp, conf)).rules.count()
        n.append(compiled.getCount() - before)
    assert sum(n[2:]) <= 2, n  # the second may still meet its stages in another order


@pytest.mark.parametrize("plan", ["merged", "supported_merged"])
def test_merged_plans_hold_bodies_and_antecedents(engine, plan):
    """What is counted at once is read twice; it used to be counted again for the antecedents."""
    found = engine.result(plan, REQUESTS[0])
    assert engine.index._held[-1].count() > found.counted.count()
    asked = found.rules.select("antecedent", "n_ante").distinct()
    key = packed.Layout.key(engine.index.layout, "code")
    assert asked.exceptAll(engine.index._held[-1].select(key, "n_local")).count() == 0


def test_closed_sets_without_a_join(spark, engine):
    """The sets are read once: a join with their own subsets would make every plan work them out twice."""
    layout = engine.index.layout
    counted = packed.cube(layout, engine.index.cells, engine.index.rel.attrs, 1)
    closed = packed.closed_in(layout, counted, engine.index.rel.attrs)
    held = {r.code: r.n_local for r in counted.collect()}
    field = layout.field.values()
    inside = lambda x, y: x != y and all(not x & m or x & m == y & m for m in field)
    assert {r.code: r.n_local for r in closed.collect()} == {x: n for x, n in held.items() if not any(inside(x, y) and n == k for y, k in held.items())}
    assert "Join" not in closed._jdf.queryExecution().optimizedPlan().toString()
    assert [spark.sql(f"SELECT explode({packed.longs(x)}) AS x").count() for x in ([], [3], [3, -4])] == [0, 1, 2]


def test_rows_as_longs_agree_with_wide_rows(spark, engine, monkeypatch):
    want = [rows(engine.result(p, REQUESTS[0]).rules) for p in six.PLANS]
    monkeypatch.setattr(packed, "MOST_BITS", 3)
    wide = Engine.on(spark, "", "salary", 1800)
    assert not wide.index.layout.fits and [rows(wide.result(p, REQUESTS[0]).rules) for p in six.PLANS] == want


def test_nulls_and_quotes_in_labels(spark):
    data = [("it's", None), ("it's", "a\\b"), ("it's", "a\\b"), (None, "a\\b")]
    e = Engine(__import__("focalrules.operators.boxes", fromlist=["build"]).build(relation_of("q", spark.createDataFrame(data, "x string, y string")), 100))
    for plan in six.PLANS:
        found = e.result(plan, Request({}, None, 2500, 5000)).rules.collect()
        assert sorted((r.antecedent, r.consequent, r.n_body, r.n_ante) for r in found) == [("x=it's", "y=a\\b", 2, 3), ("y=a\\b", "x=it's", 2, 3)], plan


def test_chooser_learns_from_a_log(engine):
    log = workloads.run_grid(engine, [(f"q{i}", r) for i, r in enumerate(REQUESTS)]).collect()
    assert len(log) == 18 and sum(r.chosen for r in log) == 3
    weights = cost.calibrate_plans([(r.plan, [r.boxes_read, r.cells_met, r.subsets, 1.0], 0.1 if r.plan == "split" else 1.0) for r in log])
    assert all(cost.choose(engine.stats, q.checked(engine.index.rel), 5, weights=weights).plan == "split" for q in REQUESTS)
    engine.index.close()


@pytest.mark.parametrize("plan", six.PLANS)
def test_a_plan_is_analysed_twice(engine, monkeypatch, plan):
    """A grid builds 216 plans: each step of a DataFrame took several calls to the JVM and an analysis of all before it, more than 200 calls a plan."""
    from py4j.clientserver import JavaClient

    want, calls, texts = rows(engine.result(plan, REQUESTS[0]).rules), [], []
    send, sql = JavaClient.send_command, type(engine.index.boxes.sparkSession).sql
    monkeypatch.setattr(JavaClient, "send_command", lambda self, command, *x, **y: (command[0] == "c" and calls.append(command), send(self, command, *x, **y))[1])
    monkeypatch.setattr(type(engine.index.boxes.sparkSession), "sql", lambda self, text, *x, **y: texts.append(text) or sql(self, text, *x, **y))
    rules = engine.result(plan, REQUESTS[0]).rules
    assert len(calls) < 60 and len(texts) <= 2, (len(calls), len(texts))
    assert want == rows(rules)


def test_texts_outlive_their_views(spark, engine, monkeypatch):
    """Views are few and never named again: an older text makes its own anew and can't read the rows of another request."""
    monkeypatch.setattr(text, "MOST_VIEWS", 2)
    first, other = (engine.result("split", req) for req in (REQUESTS[0], REQUESTS[2]))
    for _ in range(3):
        engine.result("merged", REQUESTS[1])
    held = [t.name for t in spark.catalog.listTables() if t.name.startswith("focalrules_rows_")]
    again = engine.result("split", REQUESTS[0])
    assert len(held) <= 3 and first.work() == again.work() != other.work()
    assert sorted(map(str, first.counted.collect())) == sorted(map(str, again.counted.collect())) and rows(first.rules) == rows(again.rules)
    two = [text.Text.of(spark.sql(f"SELECT {x} AS code, {x} AS n")) for x in (1, 2)]
    assert rows(two[0].union(two[1]).filter("(true)").join(two[1].hint("broadcast"), "code", "left_semi")) == [(2, 2)]
