"""Queries of the surface beyond the sizes and settings that the other tests meet."""

import pytest
from test_entry import oracle

import __spark_entry__ as entry


def same_as_sql(spark, sf, name):
    names, want = oracle(entry.oracle_sql()[name], sf)
    df = entry.queries()[name](spark, sf)
    assert sorted(df.columns) == sorted(names)
    assert sorted(str(tuple(r[n] for n in names)) for r in df.collect()) == sorted(map(str, want))
    return df


@pytest.mark.parametrize(("key", "low"), [("spark.sql.cteRecursionRowLimit", "100"), ("spark.sql.cteRecursionLevelLimit", "2")])
def test_recursion_has_no_limit(spark, sf, key, low):
    before = spark.conf.get(key)
    spark.conf.set(key, low)
    try:
        same_as_sql(spark, sf, "descendants_recursive_sql")
        assert spark.conf.get(key) == low
    finally:
        spark.conf.set(key, before)


@pytest.mark.parametrize("name", ["stream_tumbling", "stream_sliding", "stream_session", "stream_last_operation"])
def test_stream_results_stay_off_the_driver(spark, sf, name):
    assert same_as_sql(spark, sf, name).inputFiles()


def test_stream_of_several_batches(spark, tmp_path):
    """The newest batch of complete results; of updates the newest row of each key."""
    from pyspark.sql import functions as F

    from graphsum.plans.surface_queries import _drain

    for i in range(3):
        spark.createDataFrame([(1, i), (10 + i, i)], "k int, v int").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    counted = spark.readStream.schema("k int, v int").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in").groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    for mode in ("complete", "update"):
        assert sorted(map(tuple, _drain(spark, counted, mode, ("k",)).collect())) == [(1, 3), (10, 1), (11, 1), (12, 1)]


def test_last_operations_keep_state_without_python_groups(spark, tmp_path):
    """Late and repeated events and equal times end in the last operation by (time, event id), over several batches, and no Python runs per pair."""
    import datetime as dt

    from graphsum.plans.surface_queries import _drain
    from graphsum.streaming import feed

    at = lambda m: dt.datetime(2024, 1, 1, 0, m)
    schema = "event_id long, ts timestamp, user_id long, event_type string, props string"
    batches = [
        [(1, at(5), 7, "view", '{"k": 1}'), (2, at(5), 7, "error", '{"k": 1}'), (3, at(1), 7, "click", None)],
        [(4, at(2), 7, "view", '{"k": 1}'), (5, at(9), 8, "error", '{"k": 1}')],
        [(5, at(9), 8, "error", '{"k": 1}'), (6, at(9), 8, "view", '{"k": 1}')],
    ]
    for rows in batches:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    stream = feed.last_operations(spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in"))
    assert "InPandas" not in stream._jdf.queryExecution().logical().toString()
    got = _drain(spark, stream, "update", ("user_id", "item")).select("user_id", "item", "op").collect()
    assert sorted(map(tuple, got), key=str) == [(7, 1, "-"), (7, None, "+"), (8, 1, "+")]


@pytest.mark.parametrize(("name", "table"), [("explode_steps", "customer"), ("udtf_path", "customer"), ("parse_path", "part")])
def test_paths_come_from_a_table(spark, sf, name, table):
    assert any(f"{table}.parquet" in f for f in same_as_sql(spark, sf, name).inputFiles())


def test_paths_of_odd_rows(spark, tmp_path):
    spark.createDataFrame([(1, None), (2, "X")], "c_custkey long, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(1, None), (2, "X")], "p_partkey long, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    for name, rows in (("explode_steps", 4), ("udtf_path", 3), ("parse_path", 1)):
        assert [r[0] for r in entry.queries()[name](spark, str(tmp_path)).collect()] == [2] * rows


def test_storage_of_all_k_from_one_build(spark, monkeypatch):
    """On random graphs with cycles every k has the words that its own summary has, and the query builds once."""
    import random

    from graphsum.operators import construct as C
    from graphsum.operators import measures as M
    from graphsum.plans import maintain_queries as MQ
    from graphsum.sources.graphs import DataGraph
    from graphsum.sources.scratch import Scratch

    rnd, scratch = random.Random(5), Scratch(spark, "test")
    nodes = spark.createDataFrame([(i, rnd.choice("ab")) for i in range(60)], "oid long, label string")
    edges = spark.createDataFrame(sorted({(rnd.randrange(60), rnd.randrange(60)) for _ in range(90)}), "src long, dst long").selectExpr("src", "dst", "'ref' AS kind")
    g = DataGraph(nodes, edges)
    want = [tuple(M.storage_words(g, C.build_layered(g, k, scratch)).first()) for k in range(2, 5)]
    assert M.storage_series(g, C.build_layered(g, 4, scratch), scratch, range(2, 5)) == want
    built, build = [], C.build_layered
    monkeypatch.setattr(MQ.graphs, "trade", lambda *a: g)
    monkeypatch.setattr(MQ.C, "build_layered", lambda g, k, *a, **kw: built.append(k) or build(g, k, *a, **kw))
    MQ.q_storage(spark, "")
    assert built == [5]


@pytest.mark.parametrize("name", ["storage_standalone", "storage_overhead"])
def test_storage_queries(spark, sf, name):
    same_as_sql(spark, sf, name)
