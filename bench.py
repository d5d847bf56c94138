"""Headline runs; prints one JSON line.

``queries`` holds seconds per step; ``updates_per_s`` and the measures beside it are per batch size and never mix protocols.
"""

from __future__ import annotations

import contextlib
import json
import os
import sys
import time

from pyspark.sql import SparkSession

from graphsum.operators import baselines as BL
from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import layered as LA
from graphsum.operators import measures as M
from graphsum.operators import paths as P
from graphsum.operators import updates as U
from graphsum.operators import workloads as W
from graphsum.plans import path_queries
from graphsum.sources import graphs
from graphsum.sources.scratch import Scratch

#: The registered long path, under the labels of this graph.
LONG = path_queries.LONG.replace("/ASIA", "/region")
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Updates of the per-edge run.
PER_EDGE = int(os.environ.get("BENCH_PER_EDGE", "20"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("graphsum-bench").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    scratch = Scratch(spark, "bench")
    seconds: dict[str, float] = {}
    rates: dict[str, float] = {}
    facts: dict[str, float] = {}

    @contextlib.contextmanager
    def timed(name: str):
        t = time.perf_counter()
        yield
        seconds[name] = round(time.perf_counter() - t, 2)

    pin = lambda g: graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    with timed("build_graph_trade_c1"):
        g = pin(graphs.trade(spark, SF_DIR, 1.0, "medium"))
    facts["nodes"], facts["edges"] = g.nodes.count(), g.edges.count()
    base, pool = U.pool_split(g)
    base, pool = pin(base), scratch.save(pool, "pool")
    # Layered: states are opened once; a batch reads and writes what it touches, a rebuild everything.
    for k in (2, 3, 4, 5):
        with timed(f"build_k{k}"):
            start = C.build_layered(base, k, scratch)
        with timed(f"open_k{k}"):
            state = LA.LayeredState.open(base, start, scratch)
        for n in (1, 100, 1000) if k == 2 else (100,):
            ops = scratch.save(U.ranked_updates(base, pool, (n + 1) // 2), "ops")
            with timed(f"maintain_k{k}_batch{n}"):
                after = state.apply(state.normalise(ops))
            rates[f"split_merge_k{k}_batch{n}"] = round(ops.count() / seconds[f"maintain_k{k}_batch{n}"], 2)
        with timed(f"rescan_k{k}_batch{n}"):
            top = BL.rescan(base, start.top(), scratch.save(U.normalise(base.edges, ops), "net"), k, scratch)[1]
        now = pin(after.graph())
        with timed(f"rebuild_k{k}"):
            fresh = C.build_layered(now, k, scratch)
        least = C.block_count(fresh.top())
        facts[f"rebuild_over_maintain_k{k}"] = round(seconds[f"rebuild_k{k}"] / seconds[f"maintain_k{k}_batch100"], 2)
        facts[f"quality_split_merge_k{k}"] = C.block_count(after.summary().top()) / least - 1
        facts[f"quality_rescan_k{k}"] = round(C.block_count(top) / least - 1, 5)
        storage = M.storage_words(base, start).first()
        facts[f"storage_overhead_k{k}"] = round(storage["overhead"], 4)
    # Full summary.
    with timed("build_full_trade_c1"):
        full = C.build_full(base, scratch)
    facts["full_blocks_share"] = round(full.blocks / facts["nodes"], 4)
    with timed("open_full"):
        state = FU.FullState.open(base, scratch.save(full.assign, "full"), scratch)
    for mode in ("split_merge", "split_only"):
        for n in (1, 100):
            ops = scratch.save(U.ranked_updates(base, pool, (n + 1) // 2), "ops")
            with timed(f"maintain_full_{mode}_batch{n}"):
                after, report = state.apply(state.normalise(ops), mode)
            rates[f"full_{mode}_batch{n}"] = round(ops.count() / seconds[f"maintain_full_{mode}_batch{n}"], 2)
        with timed(f"rebuild_via_summary_after_{mode}"):
            least = after.rebuilt().count
        facts[f"quality_full_{mode}"] = round(report.after / least - 1, 5)
        facts[f"growth_between_phases_{mode}"] = round(report.split / report.before - 1, 6)
    now = pin(after.graph())
    with timed("rebuild_full"):
        C.build_full(now, scratch)
    facts["rebuild_over_maintain_full"] = round(seconds["rebuild_full"] / seconds["maintain_full_split_merge_batch100"], 2)
    # Paths over what is stored anyway.
    with timed("path_on_graph"):
        facts["path_rows"] = P.eval_path_graph(base, LONG, scratch).count()
    index = P.PathIndex.of(state)
    with timed("path_on_full_summary"):
        facts["path_rows_summary"] = index.evaluate(LONG).count()
    low = C.LayeredSummary(2, scratch.save(start.levels.select("oid", "label", "c0", "c1", "c2"), "low"), (2,))
    with timed("index_k2"):
        indexes = P.level_indexes(base, low, scratch)
    with timed("path_k2_validated"):
        P.eval_path_layered(base, low, LONG, scratch, indexes=indexes).count()
    # One update at a time, on the movie-like graph, with the 5 % trigger.
    movies = pin(graphs.neighbour(spark, SF_DIR, 1))
    with timed("per_edge_layered"):
        log = W.layered_updates(spark, movies, (2, 3), PER_EDGE // 2, 1).frame(spark)
    for r in M.time_per_update(log).collect():
        facts[f"ms_per_update {r['algo']}"] = round(r["amortised_ms"], 1)
    for r in M.rebuild_gaps(log).collect():
        facts[f"updates_between_rebuilds {r['algo']}"] = round(r["mean_gap"], 1)
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR).removeprefix("sf"), "updates_per_s": rates, "facts": facts}))
    sys.stdout.flush()
    scratch.clear()
    spark.stop()


if __name__ == "__main__":
    main()
