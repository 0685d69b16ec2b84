"""The experiment workloads: placements of focal subsets by size, threshold grids, and runs of all plans over them."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from focalrules.operators import online
from focalrules.plans import cost, measures, six
from focalrules.plans.engine import Engine
from focalrules.plans.request import Request

#: Focal subsets by share of the relation, several places for each size.
PLACES: dict[str, dict[int, list[dict]]] = {
    "order_lines6": {
        50: [{"line_status": ("F",)}, {"line_status": ("O",)}],
        20: [{"region": ("ASIA",)}, {"qty_band": ("3",)}],
        10: [{"region": ("ASIA",), "line_status": ("F",)}, {"segment": ("BUILDING",), "line_status": ("O",)}],
        1: [{"region": ("EUROPE",), "segment": ("BUILDING",), "qty_band": ("5",)}],
    },
    "visits": {
        50: [{"day_part": ("0", "1")}, {"value_band": ("2", "3")}, {"user_class": ("0", "2")}],
        20: [{"event_type": ("view",)}, {"event_type": ("purchase",)}, {"day_part": ("3",)}],
        10: [{"event_type": ("view",), "day_part": ("0", "1")}, {"event_type": ("error",), "value_band": ("2", "3")}],
        1: [{"event_type": ("view",), "day_part": ("0",), "value_band": ("3",)}, {"event_type": ("click",), "day_part": ("2",), "k_band": ("1",)}],
    },
    "docs": {
        50: [{"lang": ("en",)}, {"size_band": ("1", "2")}, {"labelled": ("1",)}],
        20: [{"size_band": ("0",)}, {"lang": ("de", "fr")}],
        10: [{"lang": ("fr",)}, {"lang": ("de",)}, {"source": ("src3", "src7")}],
        1: [{"quality": ("0",), "size_band": ("1",)}, {"lang": ("fr",), "toxic": ("1",)}],
    },
}
#: Fixed values: (minimum supports, minimum confidences) in basis points.
GRIDS = {
    "order_lines6": ((1000, 1500, 2000), (4000, 6000, 8000)),
    "visits": ((1000, 1500, 2000), (4000, 6000, 8000)),
    "docs": ((2000, 3000, 4000), (8500, 9000, 9500)),
}


def grid(relation: str, place: int = 0) -> list[tuple[str, Request]]:
    """36 requests: 4 sizes, 3 minimum supports, 3 minimum confidences, at one place for each size."""
    supps, confs = GRIDS[relation]
    return [(f"{relation} {size}% {s} {c}", Request(places[place % len(places)], None, s, c)) for size, places in PLACES[relation].items() for s in supps for c in confs]


LOG = "request string, setting string, plan string, seconds double, rules long, chosen int, n_dq long, boxes_read double, cells_met double, subsets double, expected double, found long"


CHOICES = "request string, setting string, plan string, chosen int, n_dq long, expected double, found long"


def _expected(engine: Engine, requests: list[tuple[str, Request]]):
    """(name, request, checked request, choice, expected and found candidates of the search) of each request; no plan is run."""
    met = {}
    for name, req in requests:
        checked = req.checked(engine.index.rel)
        choice = engine.choose(req)
        values = tuple(checked.within.items())
        if values not in met:  # the search knows no thresholds
            met[values] = online.search(engine.index, checked).count()
        yield name, req, checked, choice, cost.candidates("basic", engine.stats, checked, choice.n_dq), met[values]


def choices(engine: Engine, requests: list[tuple[str, Request]]) -> DataFrame:
    """What a log says of the choices alone, one row for each request: the plan taken, expected and found candidates. No plan is run for it."""
    rows = [(name, name.rsplit(" ", 1)[0], choice.plan, 1, int(choice.n_dq), expected, found) for name, _, _, choice, expected, found in _expected(engine, requests)]
    return engine.index.boxes.sparkSession.createDataFrame(rows, CHOICES)


def run_grid(engine: Engine, requests: list[tuple[str, Request]], plans=six.PLANS) -> DataFrame:
    """A log: every plan of every request run to the end, warm, in an order that turns with the request, with what the chooser expected.

    chosen: the plan the chooser takes; boxes_read, cells_met, subsets: its features; expected, found: candidates of the search.
    """
    for plan in plans:
        engine.result(plan, requests[0][1]).rules.count()
    rows = []
    for at, (name, req, checked, choice, expected, found) in enumerate(_expected(engine, requests)):
        engine.index.boxes.sparkSession._jvm.java.lang.System.gc()  # no plan pays for the garbage of others, and the driver stays small
        for plan in (*plans[at % len(plans) :], *plans[: at % len(plans)]):
            began = time.perf_counter()
            n = engine.result(plan, req).rules.count()
            took = time.perf_counter() - began
            rows.append((name, name.rsplit(" ", 1)[0], plan, took, n, int(plan == choice.plan), int(choice.n_dq), *cost.features(plan, engine.stats, checked, choice.n_dq)[:3], expected, found))
    return engine.index.boxes.sparkSession.createDataFrame(rows, LOG)


def estimates(log: DataFrame) -> DataFrame:
    """name, q of the expected candidates of the search against those found, for each request."""
    return measures.q_error(log.groupBy(F.col("request").alias("name")).agg(F.max("expected").alias("estimate"), F.max("found").alias("actual")))


def ranks(log: DataFrame) -> DataFrame:
    """Rank correlation of cells met and seconds over all runs."""
    return measures.rank_correlation(log.select(F.concat("request", F.lit(" "), "plan").alias("name"), F.col("cells_met").alias("estimate"), F.col("seconds").alias("actual")))


def record_tests(engine: Engine, requests: list[tuple[str, Request]]) -> list[tuple[str, str, int]]:
    """(request, plan, record tests): candidates counted times focal records, the unit of the cost formulas."""
    out = []
    for name, req in requests:
        req = req.checked(engine.index.rel)
        n_dq = engine.index.focal_size(req)
        s = online.classify(online.search(engine.index, req), engine.index.rel, req)
        ss = online.classify(online.supported_search(engine.index, req, n_dq), engine.index.rel, req)
        found = {"basic": s.count(), "supported": ss.count(), "split": ss.filter("rel = 'partial'").count()}
        out += [(name, plan, n * n_dq) for plan, n in found.items()]
    return out
