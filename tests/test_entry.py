"""The driver's contract: every query name is a query, SQL belongs to queries, and a few of them agree with DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
SAMPLE = ["prep_cuts", "mine_closed_docs", "index_boxes_tight", "op_classify", "plan_split_docs", "plan_scratch_docs", "measure_gain", "work_salary_local", "stream_daily"]


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship(spark):
    assert entry.entry(spark).columns == ["antecedent", "consequent", "n_body", "n_ante", "n_dq", "supp_bp", "conf_bp"]


@pytest.mark.parametrize("name", SAMPLE)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    found = entry.queries()[name](spark, SF)
    columns = sorted(found.columns)
    plain = lambda v: round(float(v), 6) if type(v).__name__ in ("float", "Decimal") else v
    ours = sorted(str([plain(r[c]) for c in columns]) for r in found.collect())
    result = con.sql(entry.oracle_sql()[name])
    assert sorted(result.columns) == columns
    at = [result.columns.index(c) for c in columns]
    assert ours == sorted(str([plain(r[i]) for i in at]) for r in result.fetchall())
