"""Baselines: rebuilds, triggered rebuilds, and the local rescan of k-summaries."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators.full import block_graph
from graphsum.operators.updates import apply_net
from graphsum.sources.graphs import DataGraph
from graphsum.sources.scratch import Scratch


def rebuild_via_summary(edges: DataFrame, assign: DataFrame, scratch: Scratch) -> DataFrame:
    """Builds on the block graph of a stable partition and substitutes extents; exact because a summary edge holds for every member."""
    blocks, pairs = block_graph(edges, assign)
    small = DataGraph(scratch.save(blocks.select(F.col("block").alias("oid"), "label"), "blocks"), scratch.save(pairs.select(F.col("parent").alias("src"), F.col("block").alias("dst"), F.lit("tree").alias("kind")), "pairs"))
    built = C.build_full(small, scratch).assign.select(F.col("oid").alias("block"), F.col("block").alias("name"))
    return assign.join(built, "block").select("oid", "label", F.col("name").alias("block"))


def rebuild_full(g: DataGraph, scratch: Scratch, assign: DataFrame | None = None, via: str = "graph") -> DataFrame:
    return rebuild_via_summary(g.edges, assign, scratch) if via == "summary" else C.build_full(g, scratch).assign


@dataclass
class RebuildPolicy:
    """Rebuild when the summary exceeds its size at the last rebuild by more than ``threshold``."""

    threshold: float = 0.05
    base: int = 0
    rebuilds: int = 0

    def due(self, blocks: int) -> bool:
        if not self.base:
            self.base = blocks
        return blocks > self.base * (1 + self.threshold)

    def rebuilt(self, blocks: int) -> None:
        self.base, self.rebuilds = blocks, self.rebuilds + 1


def unfolded(nodes: DataFrame, edges: DataFrame, k: int) -> DataFrame:
    """``oid, block``: k-bisimilarity by definition, comparing ancestor trees unfolded to depth k (exponential in k)."""
    now = nodes.select("oid", "label", F.col("label").alias("t"))
    for _ in range(k):
        up = edges.select("src", "dst").join(now.select(F.col("oid").alias("src"), "t"), "src").groupBy(F.col("dst").alias("oid")).agg(F.array_sort(F.collect_set("t")).alias("ts"))
        now = now.select("oid", "label").join(up, "oid", "left").select("oid", "label", F.concat("label", F.lit("("), F.coalesce(F.array_join("ts", ","), F.lit("")), F.lit(")")).alias("t"))
    return now.select("oid", F.sha2("t", 256).alias("block"))


def rescan(g: DataGraph, top: DataFrame, net: DataFrame, k: int, scratch: Scratch, bisim: str = "signature") -> tuple[DataGraph, DataFrame]:
    """Blocks that hold a node within k-1 hops of a sink (after the change) are re-partitioned by k-bisimilarity computed from the
    data graph; nothing is merged across blocks. ``top`` is (oid, label, block)."""
    after = apply_net(g, net)
    edges = scratch.save(after.edges.select("src", "dst", "kind"), "edges")
    held = new = scratch.save(net.select(F.col("dst").alias("oid")).distinct(), "reach")
    for _ in range(k - 1):
        new = edges.join(new.select(F.col("oid").alias("src")), "src", "left_semi").select(F.col("dst").alias("oid")).distinct().join(held, "oid", "left_anti")
        new = scratch.save(new, "hop")
        held = scratch.save(held.unionByName(new), "reach")
    touched = scratch.save(top.join(held, "oid", "left_semi").select("block").distinct(), "touched")
    members = scratch.save(top.join(touched, "block", "left_semi").select("oid", "label"), "members")
    # Only the members' ancestors up to depth k are needed.
    need = members.select("oid")
    for _ in range(k):
        need = need.unionByName(edges.join(need.withColumnRenamed("oid", "dst"), "dst", "left_semi").select(F.col("src").alias("oid"))).distinct()
    nodes = scratch.save(g.nodes.select("oid", "label").join(need, "oid", "left_semi"), "ancestors")
    if bisim == "unfold":
        inner = edges.join(nodes.select(F.col("oid").alias("src")), "src", "left_semi").join(nodes.select(F.col("oid").alias("dst")), "dst", "left_semi")
        fresh = unfolded(nodes, inner, k)
    else:
        inner = edges.join(nodes.select(F.col("oid").alias("src")), "src", "left_semi").join(nodes.select(F.col("oid").alias("dst")), "dst", "left_semi")
        fresh = C.build_layered(DataGraph(nodes, inner), k, scratch).top().select("oid", "block")
    fresh = fresh.join(members.select("oid"), "oid", "left_semi").select("oid", F.col("block").alias("fresh"))
    out = top.join(fresh, "oid", "left").select("oid", "label", F.when(F.col("fresh").isNull(), F.col("block")).otherwise(F.xxhash64("block", "fresh")).alias("block"))
    return after.with_edges(edges), scratch.save(out, "rescanned")
