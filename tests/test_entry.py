"""The driver's contract, and a few registered queries against DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry
from graphsum.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def oracle(sql, sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    r = con.execute(sql)
    names = [d[0] for d in r.description]
    return names, r.fetchall()


def test_entry_runs(spark):
    df = entry.entry(spark)
    assert df.columns == ["oid", "block"] and df.count() == 7891


def test_registry_is_consistent():
    assert set(registry.ORACLES) <= set(registry.QUERIES)
    assert set(registry.QUERIES) <= set(entry.queries())


@pytest.mark.parametrize("name", ["dialog_edges", "web_links", "level0", "full_dialog", "full_web", "label_histogram", "asof_version", "gap_lag", "events_session", "explode_steps", "props_variant", "url_parts"])
def test_against_sql(spark, sf, name):
    names, want = oracle(entry.oracle_sql()[name], sf)
    df = entry.queries()[name](spark, sf)
    assert sorted(df.columns) == sorted(names)
    got = [tuple(r[n] for n in names) for r in df.collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))
