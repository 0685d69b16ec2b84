"""The grid queries run every request by every plan."""

from types import SimpleNamespace

import pytest

from focalrules import catalog
from focalrules.plans import measures, six, workloads

SF = "/root/testdata/sf0.001"
MEASURES, LENGTHS = {"majority": measures.majority, "qerror": workloads.estimates}, {"majority": 12, "qerror": 36}


@pytest.fixture
def runs(spark, monkeypatch):
    """The requests and plans that a grid query asks for, without running them."""
    seen = []

    def run(engine, requests, plans=six.PLANS):
        seen.append((engine, [name for name, _ in requests], tuple(plans)))
        return spark.createDataFrame([(name, name.rsplit(" ", 1)[0], plan, 1.0 + at, 0, int(at == 0), 1, 1.0, 1.0 + at, 1.0, 2.0, 4) for name, _ in requests for at, plan in enumerate(plans)], workloads.LOG)

    monkeypatch.setattr(workloads, "run_grid", run)
    monkeypatch.setattr(catalog, "engine", lambda spark, sf, rel: rel)
    monkeypatch.setattr(catalog, "_logs", {})
    return seen


@pytest.mark.parametrize("rel", ["docs", "visits", "order_lines6"])
def test_whole_grid(spark, runs, rel):
    assert catalog.QUERIES[f"work_grid_{rel}"](spark, SF).count() == 36 * 6
    assert runs == [(rel, [name for name, _ in workloads.grid(rel)], tuple(six.PLANS))] and len(set(runs[0][1])) == 36


def test_measures_of_the_grid_run_it_once(spark, runs):
    of = {name: catalog.QUERIES[f"grid_{name}_docs"](spark, SF).collect() for name in ("accuracy", "regret", "fixed_plan_regret", "gain", "majority", "times")}
    assert len(runs) == 1 and [(r.numerator, r.denominator) for r in of["accuracy"]] == [(36, 36)] * 2
    assert len(of["regret"]) == 36 and all(r.extra == 0 for r in of["regret"]) and len(of["fixed_plan_regret"]) == len(of["gain"]) == 6


@pytest.mark.parametrize("name, rel", [("majority", "order_lines6"), ("majority", "visits"), ("majority", "docs"), ("qerror", "order_lines6"), ("qerror", "visits")])
def test_measures_without_seconds_run_no_plan(spark, monkeypatch, name, rel):
    """They ran all 216 plans, whose seconds they don't read; what they say is what they say of the whole log."""
    ran = []
    monkeypatch.setattr(six, "run", lambda plan, *x, **y: ran.append(plan) or SimpleNamespace(rules=SimpleNamespace(count=lambda: 0)))
    monkeypatch.setattr(catalog, "_logs", {})
    found = catalog.QUERIES[f"grid_{name}_{rel}"](spark, SF).collect()
    assert not ran and len(found) == LENGTHS[name]
    log = catalog.QUERIES[f"work_grid_{rel}"](spark, SF)
    assert len(ran) == 37 * 6 and sorted(found) == sorted(MEASURES[name](log).collect()) == sorted(catalog.QUERIES[f"grid_{name}_{rel}"](spark, SF).collect())
