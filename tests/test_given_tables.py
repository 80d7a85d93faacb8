"""Queries that once made up their data read given tables: without these they fail, with them they give their SQL's rows."""

import duckdb
import pytest
from pyspark.errors import AnalysisException

import __spark_entry__ as entry
from tests.conftest import SF

NAMES = ["q_cross", "q_default_aa", "q_default_dd", "q_fit_power", "q_golden_cost", "q_golden_exact", "q_golden_greedy"]
NAMES += [f"q_golden_report_{planner}_{algo}" for planner in ("baseline", "coarse") for algo in ("hash", "merge")]


@pytest.mark.parametrize("name", NAMES)
def test_reads_given_tables(spark, tmp_path, name):
    with pytest.raises(AnalysisException):
        entry.queries()[name](spark, str(tmp_path)).collect()
    db = duckdb.connect()
    for table in ("customer", "nation", "orders", "lineitem"):
        db.sql(f"create view {table} as select * from '{SF}/{table}.parquet'")
    found = entry.queries()[name](spark, SF)
    expected = db.sql(entry.oracle_sql()[name])
    assert found.columns == expected.columns
    assert sorted(map(tuple, found.collect()), key=str) == sorted(expected.fetchall(), key=str)
