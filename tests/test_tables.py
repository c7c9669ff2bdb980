"""Queries that once made their rows up read a given table through Spark, and equal their SQL."""

import duckdb
import pytest

from edgecube.plans import registry
from test_oracles import SF, TABLES, plain

NAMES = [
    "g_complexity",
    "k_merge_overhead",
    "m_ack",
    "op_udtf",
    "p_interleaved",
    "p_priority",
]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table(spark, name):
    db = duckdb.connect()
    for t in TABLES:
        db.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = registry.queries()[name](spark, SF)
    assert df.inputFiles()
    want = db.sql(registry.oracle_sql()[name]).df()
    got = df.toPandas()
    assert len(got) and sorted(got.columns) == sorted(want.columns)
    assert plain(got) == plain(want)


def test_lines_of_code_are_no_query():
    """They are counted in source files, which no given table holds."""
    assert "y_loc" not in registry.queries()
