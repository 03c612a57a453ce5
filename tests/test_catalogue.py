"""Registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = ("inv_trade_", "residual_", "inv_gauss", "inv_lu_un")
NAMES = sorted(n for c in entry.CATALOGUES for n in c if not n.startswith(SLOW))


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def rows(frame):
    frame = frame.reindex(columns=sorted(frame.columns))
    return sorted(map(str, frame.astype(object).where(frame.notna(), None).itertuples(index=False, name=None)))


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, duck, name):
    got = entry.queries()[name](spark, SF).toPandas()
    sql = entry.oracle_sql().get(name)
    if sql is None:
        assert len(got)
        return
    want = duck.sql(sql).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 625


def test_corpus_operators_are_optional():
    assert {n for c in entry.CATALOGUES for n in c} <= set(entry.queries())


@pytest.mark.parametrize("name", ["agg_collect_rows", "agg_max_by_pivot", "balance_dealing", "cost_files", "cost_grid", "cost_iterations", "cost_jobs", "cost_inverse", "cost_lu", "cost_multiply_reads", "cost_page_misses", "cost_sizes"])
def test_query_reads_a_table(spark, tmp_path, name):
    from pyspark.errors import AnalysisException

    with pytest.raises(AnalysisException, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, str(tmp_path)).collect()
