"""Connected components by alternating star contraction, as DataFrame rounds.

A large star hangs the larger neighbours of each node under the smallest node of its
neighbourhood; a small star does so with the smaller ones. The edge list turns into stars whose
centre is the smallest id of the component. Hot centres only meet partial aggregates and
joins that adaptive execution can split. Every round is a written table. Edge lists of at most ``SMALL`` rows
are joined up by the driver, as rounds of small tables cost their tasks only.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.sources.scratch import SMALL, Scratch


def _star(edges: DataFrame, scratch: Scratch, large: bool) -> DataFrame:
    """Edges are (u, v) with u > v."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges
    least = scratch.save(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "least")
    joined = both.join(least, "u")
    if large:
        out = joined.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        out = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").unionByName(least.select("u", F.col("m").alias("v")))
    out = scratch.save(out.where("u > v").distinct(), "star")
    scratch.drop(least)
    return out


def _mark(edges: DataFrame):
    return edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()


def _joined(edges: pa.Table) -> pa.Table:
    """``id, component`` of an edge list (u, v) that the driver holds."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    for u, v in zip(edges.column("u").to_pylist(), edges.column("v").to_pylist(), strict=True):
        a, b = root(u), root(v)
        parent[max(a, b)] = min(a, b)
    return pa.table({"id": pa.array(list(parent), pa.int64()), "component": pa.array([root(x) for x in list(parent)], pa.int64())})


def connected_components(edges: DataFrame, scratch: Scratch, max_rounds: int = 60) -> DataFrame:
    """``id, component`` for every id that some edge names; ``component`` is the smallest id reachable.

    ``edges`` has two long columns ``a, b``; loops, repeats, both directions and nulls are allowed (loops and nulls are ignored).
    """
    now = scratch.save(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    mark = _mark(now)
    if mark[0] <= SMALL:
        return scratch.here(_joined(now.toArrow()))
    for _ in range(max_rounds):
        if not mark[0]:
            break
        grown = _star(now, scratch, large=True)
        after = _star(grown, scratch, large=False)
        scratch.drop(now, grown)
        now, before, mark = after, mark, _mark(after)
        if mark == before:
            break
    else:
        raise RuntimeError(f"components did not settle within {max_rounds} rounds")
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
