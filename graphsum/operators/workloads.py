"""Experiment workloads: mixed edge updates, subgraph additions, layered maintenance and storage, with run logs.

Per-edge and batched protocols are never mixed in one number: the batch size is part of every log's name.
"""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsum.operators import baselines as BL
from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import layered as LA
from graphsum.operators import updates as U
from graphsum.operators.measures import RunLog
from graphsum.sources.graphs import ROOT, DataGraph
from graphsum.sources.scratch import Scratch


def uniform_updates(g: DataGraph, pool: DataFrame, pairs: int, seed: int = 1) -> DataFrame:
    """``seq, op, src, dst, kind``: ``pairs`` steps, each one insert from the pool and one delete into it.

    The list of operations is metadata of 2 * pairs rows, made once and shared by all algorithms; returned edges may be drawn again, so
    the draws are simulated on the ``2 * pairs`` first edges of either side by a seeded hash.
    """
    import random

    few = lambda df, a: [tuple(r) for r in df.select("src", "dst", "kind").orderBy(F.xxhash64(F.lit(seed + a), "src", "dst"), "src", "dst").limit(2 * pairs).collect()]
    rnd, inside, outside = random.Random(seed), few(g.edges.where("kind = 'ref'"), 0), few(pool, 7)
    ops = []
    for i in range(pairs):
        if not inside or not outside:
            break
        e = outside.pop(rnd.randrange(len(outside)))
        inside.append(e)
        ops.append((2 * i, "+", *e))
        e = inside.pop(rnd.randrange(len(inside)))
        outside.append(e)
        ops.append((2 * i + 1, "-", *e))
    return g.nodes.sparkSession.createDataFrame(ops, "seq long, op string, src long, dst long, kind string")


def _pinned(g: DataGraph, scratch: Scratch) -> DataGraph:
    return DataGraph(scratch.save(g.nodes.select("oid", "label"), "nodes"), scratch.save(g.edges.select("src", "dst", "kind"), "edges"))


def _drawn(g: DataGraph, pairs: int, draw: str, seed: int, scratch: Scratch) -> tuple[DataGraph, DataFrame]:
    """The graph without its pool, and the list of operations that every algorithm gets."""
    base, pool = U.pool_split(_pinned(g, scratch))
    base, pool = _pinned(base, scratch), scratch.save(pool, "pool")
    return base, scratch.save(U.ranked_updates(base, pool, pairs) if draw == "ranked" else uniform_updates(base, pool, pairs, seed), "updates")


def _ms(since: float) -> float:
    return (time.perf_counter() - since) * 1000


def mixed_updates(
    spark: SparkSession, g: DataGraph, pairs: int, batch: int, modes=("split_merge", "split_only"), threshold: float | None = 0.05, draw: str = "ranked", seed: int = 1, measure_every: int = 1, cycles: bool = False
) -> RunLog:
    """Mixed inserts and deletes on a graph without its pool, per mode: blocks against the minimum, time, and triggered rebuilds.
    With ``cycles`` split+merge goes on to the minimum where cycles hold it above (``FullState.apply``).

    The minimum is built every ``measure_every`` batches (0 in the log elsewhere) and counts to no time; states are opened before the first batch.
    """
    log, scratch = RunLog(), Scratch(spark, "mixed")
    base, ops = _drawn(g, pairs, draw, seed, scratch)
    start = FU.FullState.open(base, C.build_full(base, scratch).assign, scratch)
    minimum: dict[int, int] = {}
    for mode in modes:
        state, policy = start, BL.RebuildPolicy(threshold or 0.0, start.count)
        for i, step in enumerate(FU.batches(ops, batch)):
            step = scratch.pin(step)
            t = time.perf_counter()
            state, r = state.apply(state.normalise(step), mode, cycles=cycles)
            ms, rebuilt, extra = _ms(t), False, 0.0
            if i not in minimum:
                minimum[i] = C.build_full(_pinned(state.graph(), scratch), scratch).blocks if (i + 1) % measure_every == 0 else 0
            if threshold is not None and policy.due(state.count):
                t = time.perf_counter()
                state = state.rebuilt()
                rebuilt, extra = True, _ms(t)
                policy.rebuilt(state.count)
            log.add(f"{mode}/batch={batch}", i, scratch.count(step), r.after, minimum[i], r.splits, r.merges, rebuilt, ms, extra)
    return log


def layered_updates(spark: SparkSession, g: DataGraph, ks, pairs: int, batch: int, threshold: float | None = 0.05, draw: str = "ranked", seed: int = 1, methods=("split_merge", "rescan")) -> RunLog:
    """Split+merge (content ids) against rescan with or without triggered rebuilds, for each k. Split+merge is at the minimum, which
    ``test_graphs`` and the SQL oracles show, so its block count serves as the minimum of both."""
    log, scratch = RunLog(), Scratch(spark, "layered")
    base, ops = _drawn(g, pairs, draw, seed, scratch)
    for k in ks:
        start = C.build_layered(base, k, scratch)
        state = LA.LayeredState.open(base, start, scratch)
        rescan_g, top = base, start.top()
        policy = BL.RebuildPolicy(threshold or 0.0, C.block_count(top))
        for i, step in enumerate(FU.batches(ops, batch)):
            step = scratch.pin(step)
            n, t = scratch.count(step), time.perf_counter()
            state = state.apply(state.normalise(step))
            ms, least = _ms(t), C.block_count(state.summary().top())
            log.add(f"split_merge/k={k}/batch={batch}", i, n, least, least, 0, 0, False, ms, 0.0)
            if "rescan" not in methods:
                continue
            t = time.perf_counter()
            rescan_g, top = BL.rescan(rescan_g, top, scratch.save(U.normalise(rescan_g.edges, step), "net"), k, scratch)
            ms, blocks, rebuilt, extra = _ms(t), C.block_count(top), False, 0.0
            if threshold is not None and policy.due(blocks):
                t = time.perf_counter()
                top = C.build_layered(rescan_g, k, scratch).top()
                rebuilt, extra = True, _ms(t)
                policy.rebuilt(C.block_count(top))
            log.add(f"rescan/k={k}/batch={batch}", i, n, blocks, least, 0, 0, rebuilt, ms, extra)
    return log


def subgraph_additions(spark: SparkSession, g: DataGraph, roots: DataFrame, count: int, modes=("split_merge", "split_only", "rebuild"), measure_every: int = 1) -> RunLog:
    """Takes out ``count`` subgraphs (tree descendants of ``roots``), then adds them back one by one, per mode; ``rebuild`` builds anew after each.
    The minimum is built every ``measure_every`` additions and after the last one."""
    log, scratch = RunLog(), Scratch(spark, "subgraphs")
    g = _pinned(g, scratch)
    few = scratch.save(roots.orderBy("oid").limit(count), "roots")
    chosen = [r["oid"] for r in few.orderBy("oid").collect()]
    one = lambda r: scratch.here(pa.table({"oid": [r]}))
    inside = scratch.save(FU.descendants(g.edges, few, scratch), "inside")
    out_of = lambda e: e.join(inside.withColumnRenamed("oid", "src"), "src", "left_anti").join(inside.withColumnRenamed("oid", "dst"), "dst", "left_anti")
    rest = _pinned(DataGraph(g.nodes.join(inside, "oid", "left_anti"), out_of(g.edges)), scratch)
    start = FU.FullState.open(rest, C.build_full(rest, scratch).assign, scratch)
    parts, there = [], rest.nodes.select("oid")
    for r in chosen:
        mine = scratch.pin(FU.descendants(g.edges, one(r), scratch))
        sub, cross = FU.cut(g, mine)
        there = there.unionByName(mine)
        # Edges to subgraphs that come later enter with them.
        cross = cross.join(there.withColumnRenamed("oid", "src"), "src", "left_semi").join(there.withColumnRenamed("oid", "dst"), "dst", "left_semi")
        parts.append((r, DataGraph(scratch.pin(sub.nodes), scratch.pin(sub.edges)), scratch.pin(cross, "cross")))
    minimum: dict[int, int] = {}
    for mode in modes:
        state = start
        for i, (r, sub, cross) in enumerate(parts):
            t = time.perf_counter()
            if mode == "rebuild":
                whole = state.add(sub.nodes, sub.edges, C.build_full(sub, scratch).assign)
                whole.edges = whole.edges.change(scratch.mark(scratch.pin(cross.select("src", "dst", "kind")), gone=False))
                built = C.build_full(whole.graph(), scratch)
                ms, state, blocks = _ms(t), whole, built.blocks
            else:
                state = FU.attach(state, sub, cross, one(r), mode)
                ms, blocks = _ms(t), state.count
            if i not in minimum:
                measured = (i + 1) % measure_every == 0 or i + 1 == len(parts)
                minimum[i] = C.build_full(_pinned(state.graph(), scratch), scratch).blocks if measured else 0
            log.add(f"add/{mode}", i, 1, blocks, minimum[i], 0, 0, mode == "rebuild", ms, 0.0)
    return log


def twin_subtrees(spark: SparkSession, size: int) -> tuple[DataGraph, DataFrame]:
    """Three equal chains of ``size`` nodes under the root, one of them also under p; the update links p to a second one.
    Between split and merge the summary is larger by ``size``, before and after it is the same."""
    chain = lambda j: spark.range(size).select((F.lit(1000 * (j + 1) * 1000) + F.col("id")).alias("oid"), F.concat(F.lit("t"), F.col("id").cast("string")).alias("label"))
    nodes = spark.createDataFrame([(ROOT, "ROOT"), (1, "p")], "oid long, label string")
    edges = spark.createDataFrame([(ROOT, 1, "tree")], "src long, dst long, kind string")
    for j in range(3):
        c = chain(j)
        first = 1000 * (j + 1) * 1000
        nodes = nodes.unionByName(c)
        edges = edges.unionByName(c.where(F.col("oid") > first).select((F.col("oid") - 1).alias("src"), F.col("oid").alias("dst"), F.lit("tree").alias("kind")))
        edges = edges.unionByName(spark.createDataFrame([(ROOT, first, "tree")], "src long, dst long, kind string"))
    edges = edges.unionByName(spark.createDataFrame([(1, 3_000_000, "ref")], "src long, dst long, kind string"))
    update = spark.createDataFrame([(0, "+", 1, 1_000_000, "ref")], "seq long, op string, src long, dst long, kind string")
    return DataGraph(nodes, edges), update


def availability(spark: SparkSession, g: DataGraph, k: int) -> DataFrame:
    """``write_ms, swap_ms``: time to write a new version beside the current one, and time in which readers change over."""
    from graphsum.streaming.feed import VersionedState

    scratch = Scratch(spark, "availability")
    g = _pinned(g, scratch)
    s = C.build_layered(g, k, scratch)
    state = VersionedState(spark, scratch.path("state"), k)
    t = time.perf_counter()
    swap = state.commit(1, g, s)
    return spark.createDataFrame([((time.perf_counter() - t) * 1000, swap)], "write_ms double, swap_ms double")
