"""The driver's contract: names, schemas, SQL counterparts on the smallest tables."""

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

DATA = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FAST = ["graph_stats_trade", "edges_handoff", "snapshot_overlap", "windows_fixed", "links_interval", "expiry_blocks", "stab_probe_dyadic", "range_box", "hcc_stab_nation", "report_cube", "scalar_json_map", "same_set", "index_append", "late_replay", "minimal_windows"]
pytestmark = pytest.mark.skipif(not os.path.isdir(DATA), reason="no test tables")


def rows(df):
    df = df[sorted(df.columns)]
    return sorted(tuple("" if pd.isna(x) else str(int(x)) if isinstance(x, float) and x == int(x) else str(x) for x in r) for r in df.itertuples(index=False))


def test_entry(spark):
    assert entry.entry(spark).columns == ["qid", "v", "comp"]


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", FAST)
def test_against_sql(spark, name):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    assert rows(entry.queries()[name](spark, DATA).toPandas()) == rows(c.execute(entry.oracle_sql()[name]).df())


ON_TABLES = ["windows_uniform", "windows_fixed", "windows_mixed", "report_rollup", "report_cube", "report_pivot", "window_classes"]


@pytest.mark.parametrize("name", ON_TABLES)
def test_questions_come_from_a_table(spark, name):
    """One question at least for every customer, read by Spark, and the same as in SQL."""
    got = entry.queries()[name](spark, DATA)
    assert any(f.endswith(".parquet") for f in got.inputFiles())
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    assert rows(got.toPandas()) == rows(c.execute(entry.oracle_sql()[name]).df())
