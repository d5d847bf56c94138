"""Updates of a graph: net effect, pools of reference edges, and the state after a number of draws."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsum.sources.graphs import DataGraph

POOL_PERCENT = 20


def normalise(edges: DataFrame, updates: DataFrame) -> DataFrame:
    """Net effect per (src, dst): the last operation by ``seq``, unless the graph is that way already. ``op, src, dst, kind``."""
    last = updates.groupBy("src", "dst").agg(F.max_by(F.struct("op", "kind"), "seq").alias("l")).select("src", "dst", "l.op", "l.kind")
    have = edges.select("src", "dst", F.lit(True).alias("have"))
    both = last.join(have, ["src", "dst"], "left")
    return both.where((F.col("op") == "+") == F.col("have").isNull()).select("op", "src", "dst", "kind")


def apply_net(g: DataGraph, net: DataFrame) -> DataGraph:
    """The graph after net updates; unchanged edges are kept by an anti join, new ones appended."""
    gone = net.where("op = '-'").select("src", "dst")
    return g.with_edges(g.edges.select("src", "dst", "kind").join(gone, ["src", "dst"], "left_anti").unionByName(net.where("op = '+'").select("src", "dst", "kind")))


def draw(a: int) -> Column:
    return (F.col("src") * 7919 + F.col("dst") * 104729 + a * 1299709) % 1000003


def pool_split(g: DataGraph, percent: int = POOL_PERCENT) -> tuple[DataGraph, DataFrame]:
    """The graph without the pool, and the pool: reference edges chosen by hash."""
    chosen = (F.col("kind") == "ref") & (draw(1) % 100 < percent)
    return g.with_edges(g.edges.where(~chosen)), g.edges.where(chosen)


def ranked_updates(g: DataGraph, pool: DataFrame, n: int, ops: str = "+-") -> DataFrame:
    """The first ``n`` ranked inserts from the pool and deletes from the graph, in turns: ``seq, op, src, dst, kind``."""
    def first(df: DataFrame, a: int, op: str, shift: int) -> DataFrame:
        few = df.withColumn("h", draw(a)).orderBy("h", "src", "dst").limit(n)
        rank = F.row_number().over(Window.orderBy("h", "src", "dst"))
        return few.select((2 * rank + shift).cast("long").alias("seq"), F.lit(op).alias("op"), "src", "dst", "kind")

    parts = []
    if "+" in ops:
        parts.append(first(pool, 2, "+", 0))
    if "-" in ops:
        parts.append(first(g.edges.where("kind = 'ref'"), 3, "-", 1))
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
