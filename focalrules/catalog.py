"""All queries of the engine, each with its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from focalrules import oracles as O
from focalrules.functions import bands, interest
from focalrules.functions.itemsets import items_of, key_of, splits
from focalrules.operators import boxes as B
from focalrules.operators import around, count, mine, online, packed
from focalrules.plans import cost, measures, six, workloads
from focalrules.plans.engine import Engine
from focalrules.plans.request import Request, parse
from focalrules.sources.relations import load
from focalrules.streaming import cells as stream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
PRIMARY = {"salary": 1800, "visits": 100, "docs": 100, "order_lines6": 100}

VIEWS = Request({"event_type": ("view",)}, None, 1000, 6000)
MORNING = Request({"day_part": ("0", "1")}, None, 1000, 6000)
FRENCH = Request({"lang": ("fr",)}, None, 2000, 6000)
SOURCE7 = Request({"source": ("src7",)}, None, 2000, 6000)
ASIA = Request({"region": ("ASIA",), "line_status": ("F",)}, None, 1000, 6000)
SEATTLE = Request({"location": ("L2",), "gender": ("F",)}, ("age", "salary"), 7500, 7500)
WHOLE = Request({}, None, 1000, 6000)

_engines: dict[tuple, Engine] = {}


def engine(spark: SparkSession, sf_dir: str, rel: str) -> Engine:
    """One index for each session and relation."""
    at = (spark.sparkContext.applicationId, sf_dir, rel)
    if at not in _engines:
        _engines[at] = Engine.on(spark, sf_dir, rel, PRIMARY[rel])
    return _engines[at]


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def _read(spark, sf, table):
    return spark.read.parquet(f"{sf}/{table}.parquet")


def _sets(df: DataFrame, attrs, *more) -> DataFrame:
    return df.select(key_of(attrs).alias("itemset"), *more)


# Preparing relations.

@query("prep_cuts", "SELECT event_id, CASE WHEN value < 15 THEN '0' WHEN value < 35 THEN '1' WHEN value < 70 THEN '2' ELSE '3' END AS band FROM events")
def _(spark, sf):
    return _read(spark, sf, "events").select("event_id", bands.cuts(F.col("value"), [15, 35, 70]).alias("band"))


@query("prep_width", "SELECT p_partkey, CAST(CASE WHEN p_retailprice < 900 THEN 0 WHEN p_retailprice >= 1000 THEN 5 ELSE floor((p_retailprice - 900) / 25) + 1 END AS INT)::VARCHAR AS band FROM part")
def _(spark, sf):
    return _read(spark, sf, "part").select("p_partkey", bands.width(F.col("p_retailprice"), 900, 1000, 4).alias("band"))


@query("prep_depth", "WITH q AS (SELECT quantile_cont(value, [0.25, 0.5, 0.75]) AS p FROM events) SELECT event_id, CASE WHEN value < p[1] THEN '0' WHEN value < p[2] THEN '1' WHEN value < p[3] THEN '2' ELSE '3' END AS band FROM events, q")
def _(spark, sf):
    df = _read(spark, sf, "events")
    return df.select("event_id", bands.cuts(F.col("value"), bands.depth_points(df, "value", 4)).alias("band"))


@query("prep_date_parts", "SELECT event_id, year(ts)::INT AS y, quarter(ts)::INT AS q, hour(ts)::INT AS h, substr(dayname(ts), 1, 3) AS weekday FROM events")
def _(spark, sf):
    return _read(spark, sf, "events").select("event_id", F.year("ts").alias("y"), F.quarter("ts").alias("q"), F.hour("ts").alias("h"), F.dayname(F.col("ts").cast("date")).alias("weekday"))


@query("prep_top_values", "WITH t AS (SELECT p_brand FROM part GROUP BY p_brand ORDER BY count(*) DESC, p_brand LIMIT 5) SELECT p_partkey, CASE WHEN p_brand IN (SELECT p_brand FROM t) THEN p_brand ELSE 'other' END AS brand FROM part")
def _(spark, sf):
    df = _read(spark, sf, "part")
    return df.select("p_partkey", bands.top_values(df, "p_brand", 5).alias("brand"))


@query("prep_hierarchy", "SELECT c_custkey, r_name AS region FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(spark, sf):
    nation = bands.rolled_up(_read(spark, sf, "nation"), _read(spark, sf, "region"), "n_regionkey", "r_regionkey", "r_name", "region")
    return bands.rolled_up(_read(spark, sf, "customer"), nation, "c_nationkey", "n_nationkey", "region", "region").select("c_custkey", "region")


@query("prep_json_band", "SELECT event_id, CAST(floor(CAST(json_extract_string(props, '$.k') AS DOUBLE) / 25) AS INT) AS k_band FROM events")
def _(spark, sf):
    return _read(spark, sf, "events").select("event_id", F.floor(bands.json_number(F.col("props"), "$.k") / 25).cast("int").alias("k_band"))


@query("prep_signs", "SELECT vec_id, CASE WHEN embedding[1] > 0 THEN '+' ELSE '-' END AS s01, CASE WHEN embedding[2] > 0 THEN '+' ELSE '-' END AS s02 FROM embeddings")
def _(spark, sf):
    return _read(spark, sf, "embeddings").select("vec_id", *(c.alias(a) for a, c in bands.signs(F.col("embedding"), 2).items()))


@query("prep_dictionary", "WITH r AS (" + O.rows_of("visits") + ") " + " UNION ALL ".join(f"SELECT '{a}' AS attr, {a} AS value, CAST(dense_rank() OVER (ORDER BY {a}) AS INT) AS code FROM (SELECT DISTINCT {a} FROM r)" for a in O.attrs_of("visits")))
def _(spark, sf):
    rel = load(spark, sf, "visits")
    return spark.createDataFrame([(a, v, i) for a, values in rel.domains.items() for i, v in enumerate(values, 1)], "attr string, value string, code int")


@query("prep_items", "WITH r AS (" + O.rows_of("visits") + ") " + " UNION ALL ".join(f"SELECT '{a}=' || {a} AS item, count(*) AS cnt FROM r GROUP BY {a}" for a in O.attrs_of("visits")))
def _(spark, sf):
    rel = load(spark, sf, "visits")
    return rel.cells.select("cnt", F.explode(items_of(rel.attrs)).alias("item")).groupBy("item").agg(F.sum("cnt").cast("long").alias("cnt"))


for _rel in ("visits", "docs", "order_lines", "parts", "page_facets", "turns", "bench_items"):
    _a = ", ".join(O.attrs_of(_rel))
    query(f"prep_cells_{_rel}", f"WITH r AS ({O.rows_of(_rel)}) SELECT {_a}, count(*) AS cnt FROM r GROUP BY {_a}")(lambda spark, sf, rel=_rel: load(spark, sf, rel).cells)


@query("prep_baskets", "SELECT l_orderkey, max(CASE WHEN l_returnflag = 'A' THEN 1 ELSE 0 END) AS a, max(CASE WHEN l_returnflag = 'N' THEN 1 ELSE 0 END) AS n, max(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS r FROM lineitem GROUP BY 1")
def _(spark, sf):
    found = _read(spark, sf, "lineitem").groupBy("l_orderkey").pivot("l_returnflag", ["A", "N", "R"]).agg(F.lit(1))
    return found.select("l_orderkey", *(F.coalesce(x, F.lit(0)).alias(x.lower()) for x in "ANR"))


@query("prep_selection_space", "WITH r AS (" + O.rows_of("visits") + ") SELECT " + " * ".join(f"(2 ** count(DISTINCT {a}) - 1)" for a in O.attrs_of("visits")) + " AS subsets FROM r")
def _(spark, sf):
    rel, n = load(spark, sf, "visits"), 1
    for v in rel.domains.values():
        n *= 2 ** len(v) - 1
    return spark.createDataFrame([(float(n),)], "subsets double")


# Mining.

def _freq(spark, sf, rel, bp=100, **how):
    r = load(spark, sf, rel)
    return r, mine.cube(r, r.cells, mine.least_count(r.records, bp), **how)


for _rel in ("visits", "docs", "order_lines6", "parts"):
    query(f"mine_cube_{_rel}", O.frequent(_rel, 100))(lambda spark, sf, rel=_rel: (lambda x: _sets(x[1], x[0].attrs, "level", "cnt"))(_freq(spark, sf, rel)))


@query("mine_cube_order_lines", O.frequent("order_lines", 100))
def _(spark, sf):
    r = load(spark, sf, "order_lines")
    layout = packed.Layout(r)
    found = packed.cube(layout, layout.cells(), r.attrs, mine.least_count(r.records, 100))
    size = " + ".join(f"if(code & {m}L <> 0, 1, 0)" for m in layout.field.values())
    return found.select(layout.key("code").alias("itemset"), F.expr(size).alias("level"), F.col("n_local").alias("cnt"))


@query("mine_levelwise_wide", O.frequent_up_to("order_lines_wide", 500, 2))
def _(spark, sf):
    r = load(spark, sf, "order_lines_wide")
    return _sets(mine.levelwise(r, r.cells, mine.least_count(r.records, 500), 2), r.attrs, "level", "cnt")


@query("mine_levelwise", O.frequent("docs", 100))
def _(spark, sf):
    r = load(spark, sf, "docs")
    return _sets(mine.levelwise(r, r.cells, mine.least_count(r.records, 100)), r.attrs, "level", "cnt")


@query("mine_growth", O.frequent("docs", 100))
def _(spark, sf):
    from focalrules.sources.relations import RELATIONS

    r, rows = load(spark, sf, "docs"), RELATIONS["docs"].rows(spark, sf)
    return _sets(mine.growth(r, rows, 0.01), r.attrs, "level", "cnt")


def _closed_sql(rel, bp=100):
    return f"WITH {O.boxed(rel, bp)} SELECT {O.key(O.attrs_of(rel))} AS itemset, level, cnt FROM b"


@query("mine_prefix_closed", _closed_sql("docs"))
def _(spark, sf):
    r = load(spark, sf, "docs")
    return _sets(mine.prefix_closed(r, r.cells, mine.least_count(r.records, 100)), r.attrs, "level", "cnt")


for _rel in ("visits", "docs"):
    query(f"mine_closed_{_rel}", _closed_sql(_rel))(lambda spark, sf, rel=_rel: _sets(engine(spark, sf, rel).index.boxes, O.attrs_of(rel), "level", "cnt"))


@query("mine_closed_by_superset", _closed_sql("docs"))
def _(spark, sf):
    r, f = _freq(spark, sf, "docs")
    return _sets(mine.close_by_superset(f, r.attrs), r.attrs, "level", "cnt")


@query("mine_closure", f"WITH {O.boxed('docs', 100, False)} SELECT {O.key(O.attrs_of('docs'))} AS itemset, (SELECT {O.key(O.attrs_of('docs'), 's.')} FROM f s WHERE s.cnt = f.cnt AND {O.inside(O.attrs_of('docs'), 'f', 's')} ORDER BY s.level DESC LIMIT 1) AS closure, cnt FROM f")
def _(spark, sf):
    r, f = _freq(spark, sf, "docs", boxes=True)
    return mine.closure(f, r)


@query("mine_maximal", f"WITH r AS ({O.rows_of('docs')}), q AS ({O.cube('r', O.attrs_of('docs'), O.share(100))}) SELECT {O.key(O.attrs_of('docs'), 'q.')} AS itemset, cnt FROM q WHERE NOT EXISTS (SELECT 1 FROM q s WHERE s.level > q.level AND {O.inside(O.attrs_of('docs'), 'q', 's')})")
def _(spark, sf):
    r, f = _freq(spark, sf, "docs")
    return _sets(mine.maximal(f, r.attrs), r.attrs, "cnt")


_THRESHOLDS = {"5%": 500, "2%": 200, "1%": 100, "0.5%": 50, "0.2%": 20}


def _sweep(spark, sf, rel):
    r = load(spark, sf, rel)
    low = mine.close_by_extent(mine.cube(r, r.cells, mine.least_count(r.records, 20), boxes=True), r.attrs)
    return mine.sweep(low, {t: mine.least_count(r.records, bp) for t, bp in _THRESHOLDS.items()})


for _rel in ("visits", "docs", "parts", "order_lines6"):
    query(f"work_sweep_{_rel}", f"WITH {O.boxed(_rel, 20)} " + " UNION ALL ".join(f"SELECT '{t}' AS threshold, count(*) AS n FROM b WHERE cnt * 10000 >= {bp} * (SELECT count(*) FROM r)" for t, bp in _THRESHOLDS.items()))(lambda spark, sf, rel=_rel: _sweep(spark, sf, rel))


@query("mine_lengths", f"WITH {O.boxed('visits', 100)}, h AS (SELECT level, count(*) AS n FROM b GROUP BY level) SELECT level, n, CAST(n > coalesce(lag(n) OVER (ORDER BY level), 0) AND n > coalesce(lead(n) OVER (ORDER BY level), 0) AS INT) AS peak FROM h")
def _(spark, sf):
    return mine.lengths(engine(spark, sf, "visits").index.boxes)


# The box index.

def _extents_sql(rel, lo, hi):
    a = O.attrs_of(rel)
    return f"WITH {O.boxed(rel, 100)}, n AS (SELECT {', '.join(f'max(c_{x}) AS n_{x}' for x in a)} FROM c) " + " UNION ALL ".join(f"SELECT {O.key(a)} AS itemset, '{x}' AS attr, CAST({lo(x)} AS INT) AS lo, CAST({hi(x)} AS INT) AS hi, cnt FROM b, n" for x in a)


@query("index_boxes_tight", _extents_sql("docs", lambda x: f"lo_{x}", lambda x: f"hi_{x}"))
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    return B.extents_long(i.boxes, i.rel)


@query("index_boxes_logical", _extents_sql("docs", lambda x: f"CASE WHEN {x} IS NULL THEN 1 ELSE lo_{x} END", lambda x: f"CASE WHEN {x} IS NULL THEN n_{x} ELSE hi_{x} END"))
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    return B.extents_long(B.logical(i.boxes, i.rel), i.rel)


@query("index_masks", f"WITH {O.boxed('docs', 100)} SELECT {O.key(O.attrs_of('docs'))} AS itemset, {', '.join(f'mask_{a}' for a in O.attrs_of('docs'))} FROM b")
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    return _sets(i.boxes, i.rel.attrs, *(f"mask_{a}" for a in i.rel.attrs))


@query("index_children", f"WITH {O.boxed('docs', 100, False)} SELECT {O.key(O.attrs_of('docs'), 'p.')} AS parent, {O.key(O.attrs_of('docs'), 'k.')} AS child, p.cnt AS p_cnt, k.cnt AS c_cnt, 1 AS nests FROM f p JOIN f k ON k.level = p.level + 1 AND {O.inside(O.attrs_of('docs'), 'p', 'k')}")
def _(spark, sf):
    r, f = _freq(spark, sf, "docs", boxes=True)
    return B.children(f, r)


@query("index_tree_cover", "SELECT 0::BIGINT AS uncovered")
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    leaves, nodes = B.leaf_of(i.boxes, i.rel, 16), B.pack(i.boxes, i.rel, 16)
    spans = [F.col(f"p_{s}_{a}") for s in ("lo", "hi") for a in i.rel.attrs]
    up = nodes.select(F.col("level").alias("p_level"), F.col("node_id").alias("p_id"), F.col("max_cnt").alias("p_max"), *(F.col(f"{s}_{a}").alias(f"p_{s}_{a}") for s in ("lo", "hi") for a in i.rel.attrs))
    out = lambda cnt: ~((F.col(cnt) <= F.col("p_max")) & (F.lit(True) if not spans else sum(((F.col(f"lo_{a}") < F.col(f"p_lo_{a}")) | (F.col(f"hi_{a}") > F.col(f"p_hi_{a}"))).cast("int") for a in i.rel.attrs) == 0))
    low = leaves.join(up, (F.col("p_level") == 1) & (F.col("node_id") == F.col("p_id"))).select(out("cnt").cast("long").alias("x"))
    high = nodes.join(up, (F.col("p_level") == F.col("level") + 1) & (F.col("parent_id") == F.col("p_id"))).select(out("max_cnt").cast("long").alias("x"))
    return low.union(high).agg(F.sum("x").alias("uncovered"))


@query("index_tree_fill", f"WITH {O.boxed('visits', 100)} SELECT count(*) AS boxes, CAST(ceil(count(*) / 16.0) AS BIGINT) AS leaves FROM b")
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    return B.pack(i.boxes, i.rel, 16).filter("level = 1").agg(F.sum("members").alias("boxes"), F.count("*").alias("leaves"))


def _search_sql(rel, req, extra="", cols="level, cnt"):
    return f"WITH {O.boxed(rel, PRIMARY[rel])}, {O.codes_of(rel, req.within)} SELECT {O.key(O.attrs_of(rel))} AS itemset, {cols} FROM b WHERE {O.meets(req.within)}{extra}"


@query("index_descend", _search_sql("visits", VIEWS))
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    return _sets(B.descend(B.pack(i.boxes, i.rel, 16), B.leaf_of(i.boxes, i.rel, 16), i.rel, VIEWS.within), i.rel.attrs, "level", "cnt")


@query("index_lookup", O.frequent("docs", 100).replace(", level, cnt FROM q", ", cnt FROM q"))
def _(spark, sf):
    r, f = _freq(spark, sf, "docs")
    return B.lookup(_sets(f, r.attrs), engine(spark, sf, "docs").index.boxes, r.attrs)


@query("index_stats", f"WITH {O.boxed('docs', 100)} SELECT count(*) AS boxes, round(avg(level), 6) AS avg_level, max(level) AS max_level, round(avg(cnt) / (SELECT count(*) FROM r), 6) AS support FROM b")
def _(spark, sf):
    s = engine(spark, sf, "docs").stats
    return spark.createDataFrame([(s.boxes, round(s.avg_level, 6), s.max_level, round(s.support, 6))], "boxes long, avg_level double, max_level int, support double")


@query("index_footprint", f"WITH {O.boxed('visits', 100)} SELECT f.level, count(b.level) AS closed, count(*) AS frequent FROM f LEFT JOIN b ON {O.key(O.attrs_of('visits'), 'f.')} = {O.key(O.attrs_of('visits'), 'b.')} GROUP BY f.level")
def _(spark, sf):
    _, f = _freq(spark, sf, "visits")
    return engine(spark, sf, "visits").index.footprint(f).select("level", F.coalesce("closed", F.lit(0)).alias("closed"), "frequent")


# Online operators.

@query("op_select", f"WITH r AS ({O.rows_of('visits')}) SELECT {', '.join(O.attrs_of('visits'))}, count(*) AS cnt FROM r WHERE {VIEWS.sql()} GROUP BY ALL")
def _(spark, sf):
    return online.select(load(spark, sf, "visits"), VIEWS)


@query("op_focal_size", f"WITH r AS ({O.rows_of('visits')}) SELECT count(*) AS n_dq FROM r WHERE {VIEWS.sql()}")
def _(spark, sf):
    return spark.createDataFrame([(online.focal_size(load(spark, sf, "visits"), VIEWS),)], "n_dq long")


@query("op_search", _search_sql("visits", VIEWS))
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    return _sets(online.search(i, VIEWS), i.rel.attrs, "level", "cnt")


_FOCAL_BOUND = " AND cnt * 10000 >= {bp} * (SELECT count(*) FROM r WHERE {where})"


@query("op_supported_search", _search_sql("visits", VIEWS, _FOCAL_BOUND.format(bp=VIEWS.supp_bp, where=VIEWS.sql())))
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    return _sets(online.supported_search(i, VIEWS, online.focal_size(i.rel, VIEWS)), i.rel.attrs, "level", "cnt")


@query("op_classify", f"WITH {O.boxed('visits', 100)}, {O.codes_of('visits', MORNING.within)} SELECT {O.key(O.attrs_of('visits'))} AS itemset, CASE WHEN NOT ({O.meets(MORNING.within)}) THEN 'disjoint' WHEN {O.contained(MORNING.within)} THEN 'contained' ELSE 'partial' END AS rel FROM b")
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    return _sets(online.classify(i.boxes, i.rel, MORNING), i.rel.attrs, "rel")


_OVER = ("lang", "size_band", "quality")


@query("op_items_strict", f"WITH {O.boxed('docs', 100)} SELECT {O.key(O.attrs_of('docs'))} AS itemset, cnt FROM b WHERE " + " AND ".join(f"{a} IS NULL" for a in O.attrs_of("docs") if a not in _OVER))
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    return _sets(online.restrict_items(i.boxes, i.rel, _OVER, "strict"), i.rel.attrs, "cnt")


@query("op_items_project", f"WITH {O.boxed('docs', 100)} SELECT {O.key(_OVER)} AS itemset, max(cnt) AS cnt FROM b WHERE {' OR '.join(f'{a} IS NOT NULL' for a in _OVER)} GROUP BY 1")
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    return _sets(online.restrict_items(i.boxes, i.rel, _OVER), i.rel.attrs, "cnt")


def _eliminate_sql(rel, req):
    a = O.attrs_of(rel)
    return f"WITH {O.boxed(rel, PRIMARY[rel])}, d AS (SELECT * FROM r WHERE {req.sql()}), l AS ({O.cube('d', a, O.share(req.supp_bp, 'd'))}) SELECT {O.key(a, 'b.')} AS itemset, l.cnt AS n_local FROM b JOIN l ON {O.key(a, 'b.')} = {O.key(a, 'l.')}"


@query("op_eliminate", _eliminate_sql("visits", VIEWS))
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    n = online.focal_size(i.rel, VIEWS)
    return _sets(online.eliminate(online.search(i, VIEWS), online.select(i.rel, VIEWS), i.rel, mine.least_count(n, VIEWS.supp_bp)), i.rel.attrs, "n_local")


for _way in count.WAYS:
    _req = FRENCH

    def _counted(spark, sf, way=_way):
        i = engine(spark, sf, "docs").index
        n = online.focal_size(i.rel, FRENCH)
        cands = online.supported_search(i, FRENCH, n)
        return _sets(online.eliminate(cands, online.select(i.rel, FRENCH), i.rel, mine.least_count(n, FRENCH.supp_bp), count.WAYS[way]), i.rel.attrs, "n_local")

    query(f"count_{_way}", _eliminate_sql("docs", FRENCH))(_counted)


@query("op_rule_splits", f"WITH {O.closed_local('docs', FRENCH)} SELECT x.k AS antecedent, concat_ws(';', {', '.join(f"CASE WHEN x.{p} IS NULL THEN '{p}=' || z.{p} END" for p in O.attrs_of('docs'))}) AS consequent, z.cnt AS n_body FROM z JOIN e x ON x.level < z.level AND {O.inside(O.attrs_of('docs'), 'x', 'z')}")
def _(spark, sf):
    e = engine(spark, sf, "docs")
    result = e.result("split", FRENCH)
    return online.generate(online.local_closed(result.counted, e.index.rel.attrs), e.index.rel.attrs).select("antecedent", "consequent", "n_body")


def _split_parts(spark, sf):
    i = engine(spark, sf, "visits").index
    n = online.focal_size(i.rel, MORNING)
    least = mine.least_count(n, MORNING.supp_bp)
    cands = online.classify(online.supported_search(i, MORNING, n), i.rel, MORNING)
    inside = cands.filter("rel = 'contained'").select(*i.rel.attrs, F.col("cnt").alias("n_local")).filter(F.col("n_local") >= least)
    return _sets(online.union(inside, online.eliminate(cands.filter("rel = 'partial'"), online.select(i.rel, MORNING), i.rel, least)), i.rel.attrs, "n_local")


query("op_union", _eliminate_sql("visits", MORNING))(_split_parts)


@query("op_scratch_local", f"WITH {O.closed_local('visits', VIEWS, None)} SELECT k AS itemset, cnt AS n_local FROM z")
def _(spark, sf):
    rel = load(spark, sf, "visits")
    found = online.mine_local(rel, VIEWS, online.focal_size(rel, VIEWS))
    return _sets(online.local_closed(found, rel.attrs), rel.attrs, "n_local")


@query("op_scratch_primary", f"WITH {O.local_sets('docs', FRENCH)} SELECT k AS itemset, cnt AS n_local FROM e")
def _(spark, sf):
    rel = load(spark, sf, "docs")
    return _sets(online.mine_local(rel, FRENCH, online.focal_size(rel, FRENCH), "primary", mine.least_count(rel.records, 100)), rel.attrs, "n_local")


@query("op_local_closed", f"WITH {O.closed_local('visits', MORNING)} SELECT k AS itemset, cnt AS n_local FROM z")
def _(spark, sf):
    e = engine(spark, sf, "visits")
    return _sets(online.local_closed(e.result("supported", MORNING).counted, e.index.rel.attrs), e.index.rel.attrs, "n_local")


def _verified(spark, sf, reuse):
    e = engine(spark, sf, "docs")
    return e.result("supported", FRENCH, reuse=reuse).rules


query("op_verify", O.rules("docs", FRENCH))(lambda spark, sf: _verified(spark, sf, False))
query("op_verify_reuse", O.rules("docs", FRENCH))(lambda spark, sf: _verified(spark, sf, True))


@query("op_supported_verify", O.rules("docs", FRENCH))
def _(spark, sf):
    i = engine(spark, sf, "docs").index
    n = online.focal_size(i.rel, FRENCH)
    return online.supported_verify(online.supported_search(i, FRENCH, n), online.select(i.rel, FRENCH), i.rel, FRENCH, n)


# Plans.

for _rel, _req in (("visits", MORNING), ("docs", FRENCH), ("order_lines6", ASIA)):
    for _plan in (*six.PLANS, "auto"):
        query(f"plan_{_plan}_{_rel}", O.rules(_rel, _req))(lambda spark, sf, rel=_rel, req=_req, plan=_plan: engine(spark, sf, rel).result(plan, req).rules)

query("rules_basis_all", O.rules("docs", SOURCE7, basis="all"))(lambda spark, sf: engine(spark, sf, "docs").result("split", SOURCE7, basis="all").rules)
query("rules_basis_minimal", O.rules("docs", SOURCE7, basis="minimal"))(lambda spark, sf: engine(spark, sf, "docs").result("split", SOURCE7, basis="minimal").rules)
query("rules_global", O.rules("visits", WHOLE))(lambda spark, sf: engine(spark, sf, "visits").result("scratch", WHOLE).rules)
_TEXT = "MINE RULES FROM visits WITHIN event_type IN ('view') AND day_part IN ('0', '1') OVER weekday, is_weekend, value_band, user_class HAVING SUPPORT 0.05 CONFIDENCE 50%"
query("rules_text_form", O.rules("visits", parse(_TEXT)[1]))(lambda spark, sf: engine(spark, sf, "visits").query(_TEXT))
query("rules_literal_global_closed", O.rules("visits", MORNING, basis="global"))(lambda spark, sf: engine(spark, sf, "visits").result("split", MORNING, closed_in="global").rules)


@query("rules_batch", " UNION ALL ".join(f"SELECT * FROM (WITH {O.boxed('docs', 100)}, d AS (SELECT * FROM r WHERE {q.sql()}), l AS ({O.cube('d', O.attrs_of('docs'), O.share(q.supp_bp, 'd'))}) SELECT {i} AS request, {O.key(O.attrs_of('docs'), 'b.')} AS itemset, l.cnt AS n_local, (SELECT count(*) FROM d) AS n_dq FROM b JOIN l ON {O.key(O.attrs_of('docs'), 'b.')} = {O.key(O.attrs_of('docs'), 'l.')})" for i, q in enumerate((FRENCH, SOURCE7))))
def _(spark, sf):
    return engine(spark, sf, "docs").run_many([FRENCH, SOURCE7])


# Lemmas: violations must be 0.

@query("lemma_upper_bound", "SELECT 0::BIGINT AS violations")
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    local = count.auto(i.boxes, online.select(i.rel, VIEWS), i.rel.attrs).withColumn("itemset", key_of(i.rel.attrs)).select("itemset", F.col("cnt").alias("n_local"))
    return _sets(i.boxes, i.rel.attrs, "cnt").join(local, "itemset").agg(F.count_if(F.col("n_local") > F.col("cnt")).alias("violations"))


@query("lemma_contained", "SELECT 0::BIGINT AS violations")
def _(spark, sf):
    i = engine(spark, sf, "visits").index
    cands = online.classify(i.boxes, i.rel, MORNING).filter("rel = 'contained'")
    local = count.auto(cands, online.select(i.rel, MORNING), i.rel.attrs).withColumn("itemset", key_of(i.rel.attrs)).select("itemset", F.col("cnt").alias("n_local"))
    return _sets(cands, i.rel.attrs, "cnt").join(local, "itemset", "left").agg(F.count_if(F.coalesce("n_local", F.lit(-1)) != F.col("cnt")).alias("violations"))


@query("lemma_depth", f"WITH {O.boxed('visits', 100)} SELECT level, count(*) AS sets FROM b GROUP BY level")
def _(spark, sf):
    b = engine(spark, sf, "visits").index
    return b.boxes.groupBy(F.size(items_of(b.rel.attrs)).alias("level")).agg(F.count("*").alias("sets"))


# Costs and measures.

for _form in ("printed", "bounded"):

    def _costs(spark, sf, form=_form):
        e = engine(spark, sf, "visits")
        rows = [(name, *x) for name, req in (("morning", MORNING), ("views", VIEWS)) for x in cost.table(e.stats, req, online.focal_size(e.index.rel, req), form)]
        return spark.createDataFrame([(n, p, k, round(float(v), 6)) for n, p, k, v in rows], "request string, plan string, part string, value double")

    query(f"cost_parts_{_form}")(_costs)


@query("cost_candidates", f"WITH {O.boxed('visits', 100)}, x AS (SELECT count(*) AS n, " + ", ".join(f"avg((hi_{a} - lo_{a} + 1) * 1.0 / (SELECT max(c_{a}) FROM c)) AS e_{a}" for a in O.attrs_of("visits")) + " FROM b) SELECT round(n * " + " * ".join(f"least(1.0, e_{a} + {'1.0 / (SELECT max(c_event_type) FROM c)' if a == 'event_type' else '1.0'})" for a in O.attrs_of("visits")) + ", 4) AS candidates FROM x")
def _(spark, sf):
    s = engine(spark, sf, "visits").stats
    return spark.createDataFrame([(round(s.boxes * cost.overlap(s.extents, cost.focal_extents(s, VIEWS), "bounded"), 4),)], "candidates double")


@query("cost_choice")
def _(spark, sf):
    e = engine(spark, sf, "visits")
    rows = [(name, e.choose(req).plan) for name, req in workloads.grid("visits")]
    return spark.createDataFrame(rows, "request string, plan string")


#: A synthetic run log, to check the measures against their SQL; its seconds are made up: request, setting, plan, seconds, chosen.
_LOG = [(f"q{i}", f"s{i % 3}", p, round(1 + ((i * 7 + j * 5) % 11) / 4 + (0.5 if p == "basic" else 0), 3), int(j == (i * 5) % 6)) for i in range(12) for j, p in enumerate(six.PLANS)]
_LOG_SQL = f"WITH log AS (SELECT * FROM (VALUES {', '.join(str(r) for r in _LOG)}) v(request, setting, plan, seconds, chosen)), best AS (SELECT request, min(seconds)::DOUBLE AS best_s FROM log GROUP BY 1)"


def _log(spark):
    return spark.createDataFrame(_LOG, "request string, setting string, plan string, seconds double, chosen int")


query("measure_accuracy", f"{_LOG_SQL} SELECT 'chosen best' AS name, count(*) FILTER (seconds <= best_s) AS numerator, count(*) AS denominator FROM log JOIN best USING (request) WHERE chosen = 1 UNION ALL SELECT 'within 5 %', count(*) FILTER (seconds::DOUBLE <= best_s * 1.05), count(*) FROM log JOIN best USING (request) WHERE chosen = 1")(lambda spark, sf: measures.accuracy(_log(spark)))
query("measure_regret", f"{_LOG_SQL} SELECT request, plan, round(seconds::DOUBLE / best_s - 1, 6) AS extra FROM log JOIN best USING (request) WHERE chosen = 1")(lambda spark, sf: measures.regret(_log(spark)))
query("measure_fixed_plan_regret", f"{_LOG_SQL} SELECT plan, round(avg(seconds::DOUBLE / best_s - 1), 6) AS extra FROM log JOIN best USING (request) GROUP BY plan")(lambda spark, sf: measures.fixed_regret(_log(spark)))
query("measure_gain", f"{_LOG_SQL}, b AS (SELECT request, seconds::DOUBLE AS basic_s FROM log WHERE plan = 'basic') SELECT plan, round(avg((basic_s - seconds::DOUBLE) / basic_s), 6) AS gain FROM log JOIN b USING (request) GROUP BY plan")(lambda spark, sf: measures.gain(_log(spark)))
query("measure_majority", f"{_LOG_SQL}, n AS (SELECT setting, plan, count(*) AS n FROM log WHERE chosen = 1 GROUP BY ALL) SELECT setting, plan, n FROM n QUALIFY row_number() OVER (PARTITION BY setting ORDER BY n DESC, plan) = 1")(lambda spark, sf: measures.majority(_log(spark)))
query("measure_times", f"{_LOG_SQL} SELECT setting, " + ", ".join(f"round(avg(seconds::DOUBLE) FILTER (plan = '{p}'), 6) AS {p}" for p in six.PLANS) + " FROM log GROUP BY setting")(lambda spark, sf: measures.mean_times(_log(spark)))


@query("measure_qerror", f"{_LOG_SQL} SELECT request AS name, round(greatest(a / b, b / a), 6) AS q FROM (SELECT request, greatest(max(seconds)::DOUBLE, 1.0) AS a, greatest(min(seconds)::DOUBLE, 1.0) AS b FROM log GROUP BY 1)")
def _(spark, sf):
    return measures.q_error(_log(spark).groupBy(F.col("request").alias("name")).agg(F.max("seconds").alias("estimate"), F.min("seconds").alias("actual")))


def _fresh_sql(rel, req):
    return f"WITH {O.closed_local(rel, req)} SELECT count(*) AS local_sets, count(*) FILTER (global_cnt * 10000 < {req.supp_bp} * (SELECT count(*) FROM r)) AS fresh_sets, count(*) FILTER (global_cnt * 10000 >= {req.supp_bp} * (SELECT count(*) FROM r)) AS global_sets FROM z"


def _fresh(spark, sf, rel, req):
    e = engine(spark, sf, rel)
    local = online.local_closed(e.result("split", req).counted, e.index.rel.attrs)
    return measures.fresh(local, e.index.boxes, e.index.rel.attrs, e.index.rel.records, req.supp_bp)


for _name, _rel, _req in (("measure_fresh_visits", "visits", MORNING), ("measure_fresh_docs", "docs", FRENCH), ("work_hidden_visits", "visits", VIEWS), ("work_hidden_docs", "docs", SOURCE7)):
    query(_name, _fresh_sql(_rel, _req))(lambda spark, sf, rel=_rel, req=_req: _fresh(spark, sf, rel, req))


_DOCS_ALL = Request({}, None, 2000, 6000)


@query("measure_reversals", f"WITH a AS ({O.rules('docs', FRENCH)}), b AS ({O.rules('docs', _DOCS_ALL)}) SELECT coalesce(a.antecedent, b.antecedent) AS antecedent, coalesce(a.consequent, b.consequent) AS consequent, a.supp_bp AS local_supp_bp, a.conf_bp AS local_conf_bp, b.supp_bp AS global_supp_bp, b.conf_bp AS global_conf_bp, CASE WHEN b.supp_bp IS NULL THEN 'local only' ELSE 'global only' END AS side FROM a FULL JOIN b ON a.antecedent = b.antecedent AND a.consequent = b.consequent WHERE a.supp_bp IS NULL OR b.supp_bp IS NULL")
def _(spark, sf):
    e = engine(spark, sf, "docs")
    return measures.reversals(e.result("split", FRENCH).rules, e.result("scratch", _DOCS_ALL).rules)


@query("measure_stages", f"WITH {O.boxed('visits', 100)}, {O.codes_of('visits', MORNING.within)}, s AS (SELECT * FROM b WHERE {O.meets(MORNING.within)}), ss AS (SELECT * FROM s WHERE cnt * 10000 >= 1000 * (SELECT count(*) FROM r WHERE {MORNING.sql()})) SELECT 'S' AS stage, count(*) AS n FROM s UNION ALL SELECT 'SS', count(*) FROM ss UNION ALL SELECT 'contained', count(*) FROM ss WHERE {O.contained(MORNING.within)} UNION ALL SELECT 'partial', count(*) FROM ss WHERE NOT ({O.contained(MORNING.within)})")
def _(spark, sf):
    e = engine(spark, sf, "visits")
    i, n = e.index, online.focal_size(e.index.rel, MORNING)
    s = online.search(i, MORNING).agg(F.lit("S").alias("stage"), F.count("*").alias("n"))
    ss = online.classify(online.supported_search(i, MORNING, n), i.rel, MORNING)
    return s.union(ss.agg(F.lit("SS"), F.count("*"))).union(ss.agg(F.lit("contained"), F.count_if(F.col("rel") == "contained"))).union(ss.agg(F.lit("partial"), F.count_if(F.col("rel") == "partial")))


# Workloads.

query("work_salary_local", O.rules("salary", SEATTLE, 1800))(lambda spark, sf: engine(spark, sf, "salary").result("split", SEATTLE).rules)
_SALARY_ALL = Request({}, ("age", "salary"), 4000, 8000)
query("work_salary_global", O.rules("salary", _SALARY_ALL, 1800))(lambda spark, sf: engine(spark, sf, "salary").result("scratch", _SALARY_ALL).rules)
_SALARY_RANGE = Request({"age": ("A0", "A1"), "company": ("C0",)})
query("work_salary_range", f"WITH r AS ({O.rows_of('salary')}) SELECT {', '.join(O.attrs_of('salary'))}, count(*) AS cnt FROM r WHERE {_SALARY_RANGE.sql()} GROUP BY ALL")(lambda spark, sf: online.select(load(spark, sf, "salary"), _SALARY_RANGE))
query("work_salary_strict")(lambda spark, sf: engine(spark, sf, "salary").result("split", SEATTLE, item_scope="strict").rules)


@query("work_bound", "SELECT * FROM (VALUES (2500, 0), (2000, 1)) v(supp_bp, kept)")
def _(spark, sf):
    box = spark.createDataFrame([(2000,)], "cnt long")
    rows = [(s, box.filter(F.col("cnt") >= mine.least_count(10_000, s)).count()) for s in (2500, 2000)]
    return spark.createDataFrame(rows, "supp_bp int, kept int")


_logs: dict[tuple, list] = {}


def _grid_log(spark, sf, rel):
    """All 36 requests of a relation by all six plans, run once a session: the log that accuracy, regret and gains are worked out from."""
    at = (spark.sparkContext.applicationId, sf, rel)
    if at not in _logs:
        _logs[at] = workloads.run_grid(engine(spark, sf, rel), workloads.grid(rel)).collect()
    return spark.createDataFrame(_logs[at], workloads.LOG)


def _choice_log(spark, sf, rel):
    """The choices of all 36 requests: out of the log if the session has run it, else without running a plan."""
    if (spark.sparkContext.applicationId, sf, rel) in _logs:
        return _grid_log(spark, sf, rel)
    return workloads.choices(engine(spark, sf, rel), workloads.grid(rel))


for _rel in workloads.GRIDS:
    query(f"work_grid_{_rel}")(lambda spark, sf, rel=_rel: _grid_log(spark, sf, rel))


for _rel in workloads.GRIDS:
    for _name, _f in (("accuracy", measures.accuracy), ("regret", measures.regret), ("fixed_plan_regret", measures.fixed_regret), ("gain", measures.gain), ("times", measures.mean_times), ("ranks", workloads.ranks)):
        query(f"grid_{_name}_{_rel}")(lambda spark, sf, rel=_rel, f=_f: f(_grid_log(spark, sf, rel)))
    for _name, _f in (("majority", measures.majority), ("qerror", workloads.estimates)):  # no seconds in the result
        query(f"grid_{_name}_{_rel}")(lambda spark, sf, rel=_rel, f=_f: f(_choice_log(spark, sf, rel)))


@query("work_record_tests", O.record_tests("docs", PRIMARY["docs"], workloads.grid("docs")))
def _(spark, sf):
    rows = workloads.record_tests(engine(spark, sf, "docs"), workloads.grid("docs"))
    return spark.createDataFrame(rows, "request string, plan string, record_tests long")


# Operators around the methods.

def _measured(spark, sf):
    e = engine(spark, sf, "docs")
    rules = e.result("split", FRENCH).rules
    most = splits(e.result("split", FRENCH).counted, e.index.rel.attrs, full=True).groupBy(F.col("part").alias("consequent")).agg(F.max("n_local").alias("n_cons"))
    m = interest.measures(F.col("n_body"), F.col("n_ante"), F.col("n_cons"), F.col("n_dq"))
    return rules.join(most, "consequent").select("antecedent", "consequent", *(F.round(c, 6).alias(k) for k, c in m.items()))


_RULES_DOCS = O.rules("docs", FRENCH)
query("around_interest", f"WITH q AS ({_RULES_DOCS}), s AS (WITH {O.local_sets('docs', FRENCH)} SELECT k AS consequent, cnt::DOUBLE AS c FROM e) SELECT antecedent, consequent, round(b * n / (a * c), 6) AS lift, round(b / n - (a / n) * (c / n), 6) AS leverage, round(CASE WHEN b < a THEN (1 - c / n) / (1 - b / a) END, 6) AS conviction, round(b / sqrt(a * c), 6) AS cosine, round(b / greatest(a, c), 6) AS all_confidence, round(greatest(b / a, b / c), 6) AS max_confidence, round((b / a + b / c) / 2, 6) AS kulczynski, round(abs(a - c) / (a + c - b), 6) AS imbalance FROM (SELECT *, n_body::DOUBLE AS b, n_ante::DOUBLE AS a, n_dq::DOUBLE AS n FROM q) JOIN s USING (consequent)")(_measured)


@query("around_top_rules", f"SELECT antecedent, consequent, conf_bp FROM ({_RULES_DOCS}) QUALIFY row_number() OVER (PARTITION BY consequent ORDER BY conf_bp DESC, supp_bp DESC, antecedent) <= 2")
def _(spark, sf):
    w = Window.partitionBy("consequent").orderBy(F.desc("conf_bp"), F.desc("supp_bp"), "antecedent")
    return engine(spark, sf, "docs").result("split", FRENCH).rules.withColumn("_r", F.row_number().over(w)).filter("_r <= 2").select("antecedent", "consequent", "conf_bp")


@query("around_rollup", "SELECT r_name AS region, n_name AS nation, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def _(spark, sf):
    nation = bands.rolled_up(_read(spark, sf, "nation"), _read(spark, sf, "region"), "n_regionkey", "r_regionkey", "r_name", "region")
    named = _read(spark, sf, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    return named.rollup("region", F.col("n_name").alias("nation")).agg(F.count("*").alias("customers"))


@query("around_local_minus_global", f"WITH {O.closed_local('visits', VIEWS)} SELECT k AS itemset FROM z EXCEPT SELECT {O.key(O.attrs_of('visits'))} FROM ({O.cube('r', O.attrs_of('visits'), O.share(1000))})")
def _(spark, sf):
    e = engine(spark, sf, "visits")
    local = online.local_closed(e.result("supported", VIEWS).counted, e.index.rel.attrs)
    _, whole = _freq(spark, sf, "visits", 1000)
    return _sets(local, e.index.rel.attrs).exceptAll(_sets(whole, e.index.rel.attrs))


@query("around_box_window_join", f"WITH {O.boxed('docs', 100)}, v AS (SELECT * FROM (VALUES ('a', 1, 2), ('b', 2, 3), ('c', 4, 4)) v(request, low, high)) SELECT request, count(*) AS boxes FROM v JOIN b ON lo_size_band <= high AND hi_size_band >= low GROUP BY request")
def _(spark, sf):
    windows = spark.createDataFrame([("a", 1, 2), ("b", 2, 3), ("c", 4, 4)], "request string, low int, high int")
    boxes = engine(spark, sf, "docs").index.boxes
    return boxes.join(F.broadcast(windows), (F.col("lo_size_band") <= F.col("high")) & (F.col("hi_size_band") >= F.col("low"))).groupBy("request").agg(F.count("*").alias("boxes"))


_SETTINGS = [("2024-01-01 00:00:00", 500), ("2024-01-10 06:30:00", 1000), ("2024-02-01 00:00:00", 2000), ("2024-06-01 12:00:00", 3000)]


@query("around_as_of", f"WITH s(since, supp_bp) AS (VALUES {', '.join(f"(TIMESTAMP '{t}', {x})" for t, x in _SETTINGS)}) SELECT e.event_id, s.supp_bp FROM events e ASOF LEFT JOIN s ON e.ts >= s.since")
def _(spark, sf):
    settings = spark.createDataFrame(_SETTINGS, "since string, supp_bp int").withColumn("since", F.col("since").cast("timestamp_ntz"))
    return around.as_of(_read(spark, sf, "events").select("event_id", "ts"), settings, "ts", "since", values=["supp_bp"]).select("event_id", "supp_bp")


@query("around_table_function", O.rules("docs", FRENCH, None))
def _(spark, sf):
    around.register_mine_rules(spark)
    online.select(load(spark, sf, "docs"), FRENCH).createOrReplaceTempView("focal_cells_docs")
    return spark.sql(f"SELECT * FROM mine_rules(TABLE(focal_cells_docs) WITH SINGLE PARTITION, {FRENCH.supp_bp}, {FRENCH.conf_bp})")


@query("around_quick_look", f"WITH r AS ({O.rows_of('visits')}), d AS (SELECT * FROM r WHERE {MORNING.sql()}) " + " UNION ALL ".join(f"SELECT '{a}=' || {a} AS item, 1 AS inside FROM d GROUP BY {a}" for a in O.attrs_of("visits")))
def _(spark, sf):
    """Whether the true share lies within the bound of that of a fifth of the records, for every item."""
    rel = load(spark, sf, "visits")
    looked = around.quick_look(rel, MORNING.holds(), 0.2)
    focal = online.select(rel, MORNING)
    true = focal.select("cnt", F.explode(items_of(rel.attrs)).alias("item")).groupBy("item").agg(F.sum("cnt").alias("n")).join(F.broadcast(focal.agg(F.sum("cnt").alias("total"))))
    return true.join(looked, "item").select("item", (F.abs(F.col("n") * 10_000 / F.col("total") - F.col("share_bp")) <= F.col("within_bp") + 1).cast("int").alias("inside"))


query("rules_batch_rules", f"SELECT 0 AS request, * FROM ({O.rules('docs', FRENCH)}) UNION ALL SELECT 1, * FROM ({O.rules('docs', SOURCE7)})")(lambda spark, sf: engine(spark, sf, "docs").run_many([FRENCH, SOURCE7], rules=True))


# Streams, against the same aggregates over all rows.

def _streamed(spark, sf, name, plan):
    return stream.run_once(plan(stream.timed(stream.stream_of(spark, sf, "events"))), name)


query("stream_daily", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS cnt FROM events GROUP BY ALL")(lambda spark, sf: _streamed(spark, sf, "daily", lambda df: stream.windowed(df, ["event_type"], "1 day")))
query("stream_sliding", "SELECT strftime(time_bucket(INTERVAL 12 HOUR, ts) - o * INTERVAL 12 HOUR, '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS cnt FROM events, (VALUES (0), (1)) v(o) GROUP BY ALL")(lambda spark, sf: _streamed(spark, sf, "sliding", lambda df: stream.windowed(df, ["event_type"], "1 day", "12 hours")))
query("stream_sessions", "WITH x AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 2 HOUR THEN 1 ELSE 0 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), y AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM x) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS cnt FROM y GROUP BY user_id, s")(lambda spark, sf: _streamed(spark, sf, "sessions", lambda df: stream.sessions(df, "user_id", "2 hours")))


@query("stream_cells", SQL["prep_cells_visits"])
def _(spark, sf):
    from focalrules.sources.relations import RELATIONS

    attrs = RELATIONS["visits"].attrs
    df = stream.stream_of(spark, sf, "events").selectExpr(*(f"{x} AS {a}" for a, x in attrs.items()))
    return stream.run_once(df.groupBy(*attrs).agg(F.count("*").alias("cnt")), "cells")


@query("stream_upkeep", SQL["prep_cells_visits"])
def _(spark, sf):
    from focalrules.sources.relations import RELATIONS

    attrs, at = RELATIONS["visits"].attrs, stream._folder(spark, "upkeep")
    stream.upkeep(stream.stream_of(spark, sf, "events").selectExpr(*(f"{x} AS {a}" for a, x in attrs.items())), list(attrs), at)
    return stream.latest(spark, at)


@query("stream_running_counts", "SELECT 'event_type=' || event_type AS item, count(*) AS cnt FROM events GROUP BY 1")
def _(spark, sf):
    items = stream.stream_of(spark, sf, "events").select(F.concat(F.lit("event_type="), "event_type").alias("item"))
    return stream.run_once(stream.running_counts(items), "items", "update")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules among visits of the first half of the day, by the plan that the chooser takes."""
    return engine(spark, sf_dir, "visits").result("auto", MORNING).rules
