"""The driver contract: names agree, and a sample of queries equals DuckDB."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from deid_engine.queries import registry
from deid_engine.streaming import windows as sw

SAMPLE = ["mondrian_k5", "incognito_k5_minimal", "l_diversity", "t_close_numeric", "delta_presence", "report_gold", "markup_parse", "rewrite_full", "link_by_report", "link_components_docs", "identifier_view", "stream_tumbling", "asof_last_report", "tokens_features"]


def rows(cols, got):
    return sorted((tuple(round(v, 6) if isinstance(v, float) else v for v in r) for r in got), key=repr)


@pytest.mark.parametrize("name", SAMPLE)
def test_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    df, want = registry.queries()[name](spark, sf), con.sql(registry.oracle_sql()[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    assert rows(cols, df.select(*cols).collect()) == rows(cols, want.project(", ".join(f'"{c}"' for c in cols)).fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 24
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_append_mode_gives_closed_windows_only(spark, sf):
    closed, every = sw.closed_windows(spark, sf).collect(), {(r["start"], r["n"]) for r in sw.drain(sw.events(spark, sf).groupBy(sw.F.window("ts", "1 day")).agg(sw.F.count("*").alias("n")).select(sw.seconds("window.start"), "n"), "complete").collect()}
    assert {(r["start"], r["n"]) for r in closed} <= every and len(closed) < len(every)
