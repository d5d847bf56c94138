"""Quality, size, storage and run measures."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators.construct import LayeredSummary
from graphsum.sources.graphs import DataGraph
from graphsum.sources.scratch import Scratch


def quality(assign: DataFrame, minimum: DataFrame) -> DataFrame:
    """``blocks, min_blocks, quality``: relative excess over the minimum; 0 is best."""
    a = assign.agg(F.count_distinct("block").alias("blocks"))
    b = minimum.agg(F.count_distinct("block").alias("min_blocks"))
    return a.crossJoin(b).withColumn("quality", F.col("blocks") / F.col("min_blocks") - 1)


def size_report(g: DataGraph, minimum: DataFrame) -> DataFrame:
    """``nodes, min_blocks, share`` of a graph and its minimum."""
    n = g.nodes.agg(F.count(F.lit(1)).alias("nodes"))
    return n.crossJoin(minimum.agg(F.count_distinct("block").alias("min_blocks"))).withColumn("share", F.col("min_blocks") / F.col("nodes"))


def mergeable(assign: DataFrame, edges: DataFrame) -> DataFrame:
    """``label, parents, n``: groups of blocks with one label and one set of parent blocks (any member's parents count); empty iff minimal."""
    blocks = assign.groupBy("block").agg(F.min("label").alias("label"))
    pairs = C.summary_edges(edges, assign).select("isrc", F.col("idst").alias("block"))
    sets = blocks.join(pairs.groupBy("block").agg(F.array_sort(F.collect_set("isrc")).alias("parents")), "block", "left")
    return sets.groupBy("label", "parents").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("label", F.size(F.coalesce("parents", F.array().cast("array<long>"))).cast("long").alias("n_parents"), "n")


def mergeable_layered(s: LayeredSummary, edges: DataFrame) -> DataFrame:
    """``level, n``: number of groups of level-i blocks with one label and one set of level-(i-1) parents; empty iff minimal."""
    out = None
    for i in range(1, s.k + 1):
        blocks = s.levels.groupBy(F.col(f"c{i}").alias("block")).agg(F.min("label").alias("label"))
        pairs = C.summary_edges(edges, s.level(i - 1), s.level(i)).select("isrc", F.col("idst").alias("block"))
        sets = blocks.join(pairs.groupBy("block").agg(F.array_sort(F.collect_set("isrc")).alias("parents")), "block", "left")
        t = sets.groupBy("label", "parents").agg(F.count(F.lit(1)).alias("c")).where("c > 1").agg(F.count(F.lit(1)).alias("n")).where("n > 0").select(F.lit(i).alias("level"), "n")
        out = t if out is None else out.unionByName(t)
    return out


def storage_words(g: DataGraph, s: LayeredSummary) -> DataFrame:
    """``k, standalone, extra, overhead``: words of 4 bytes. Standalone: 3 per node, 1 per block, 2 per summary edge of level k;
    extra: blocks below k, one per tree edge, two per inter-level edge."""
    n = g.nodes.agg(F.count(F.lit(1)).alias("n"))
    counts = s.levels.agg(*(F.count_distinct(f"c{i}").alias(f"b{i}") for i in range(s.k + 1)))
    intra = C.summary_edges(g.edges, s.top()).agg(F.count(F.lit(1)).alias("intra"))
    inter = C.inter_edges(g, s).agg(F.count(F.lit(1)).alias("inter"))
    row = n.crossJoin(counts).crossJoin(intra).crossJoin(inter)
    lower = sum((F.col(f"b{i}") for i in range(s.k)), F.lit(0))
    tree = sum((F.col(f"b{i}") for i in range(1, s.k + 1)), F.lit(0))
    out = row.select(F.lit(s.k).alias("k"), (3 * F.col("n") + F.col(f"b{s.k}") + 2 * F.col("intra")).alias("standalone"), (lower + tree + 2 * F.col("inter")).alias("extra"))
    return out.withColumn("overhead", F.col("extra") / F.col("standalone"))


def storage_series(g: DataGraph, s: LayeredSummary, scratch: Scratch, ks: range, extra: bool = True) -> list[tuple[int, int, int | None, float | None]]:
    """``storage_words`` for every k of ``ks`` (up to ``s.k``) from one summary, as its levels 0..k are those of the summary for k.

    All nodes of a block of level i + 1 lie in one block of level i and have parents in the same blocks of level i, so the edges into
    one node of each block of the top level give every summary edge below the top. Edges inside the top level are counted on all edges.
    """
    distinct = lambda df, a, b: df.select(a, b).distinct().count()
    blocks = [s.levels.select(f"c{i}").distinct().count() for i in range(s.k + 1)]
    one = scratch.save(s.levels.groupBy(f"c{s.k}").agg(F.min("oid").alias("oid")).select("oid"), "one")
    side = lambda end: s.levels.select(F.col("oid").alias(end), *(F.col(f"c{i}").alias(f"{end}{i}") for i in range(s.k + 1)))
    into = scratch.save(g.edges.select("src", "dst").join(one.withColumnRenamed("oid", "dst"), "dst", "left_semi"), "into")
    into = scratch.save(into.join(side("dst").join(one.withColumnRenamed("oid", "dst"), "dst", "left_semi"), "dst").join(side("src"), "src"), "into")
    intra = {k: distinct(into, f"src{k}", f"dst{k}") for k in ks if k < s.k}
    if s.k in ks:
        top = s.top()
        named = g.edges.select("src", "dst").join(top.select(F.col("oid").alias("src"), F.col("block").alias("isrc")), "src").join(top.select(F.col("oid").alias("dst"), F.col("block").alias("idst")), "dst")
        intra[s.k] = distinct(named, "isrc", "idst")
    inter = [distinct(into, f"src{i}", f"dst{i + 1}") for i in range(max(ks))] if extra else []
    n, out = s.levels.count(), []
    for k in ks:
        alone = 3 * n + blocks[k] + 2 * intra[k]
        more = sum(blocks[:k]) + sum(blocks[1 : k + 1]) + 2 * sum(inter[:k]) if extra else None
        out.append((k, alone, more, more / alone if extra else None))
    return out


def cyclicity(edges: DataFrame, every: DataFrame) -> DataFrame:
    """``kept, possible, cyclicity``: share of the cycle-making edges that a graph keeps."""
    k = edges.agg(F.count(F.lit(1)).alias("kept"))
    return k.crossJoin(every.agg(F.count(F.lit(1)).alias("possible"))).withColumn("cyclicity", F.col("kept") / F.col("possible"))


@dataclass
class Step:
    """One line of a run log."""

    algo: str
    step: int
    updates: int
    blocks: int
    min_blocks: int
    splits: int
    merges: int
    rebuilt: bool
    millis: float
    rebuild_millis: float


STEP = "algo string, step int, updates int, blocks int, min_blocks int, splits int, merges int, rebuilt boolean, millis double, rebuild_millis double"


class RunLog:
    def __init__(self) -> None:
        self.steps: list[Step] = []

    def add(self, *values) -> None:
        self.steps.append(Step(*values))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([tuple(asdict(s).values()) for s in self.steps], STEP)


def time_per_update(log: DataFrame) -> DataFrame:
    """``algo, updates, ms, amortised_ms``: without and with the rebuilds spread over all updates."""
    return log.groupBy("algo").agg(F.sum("updates").alias("updates"), (F.sum("millis") / F.sum("updates")).alias("ms"), (F.sum(F.col("millis") + F.col("rebuild_millis")) / F.sum("updates")).alias("amortised_ms"))


def rebuild_gaps(log: DataFrame) -> DataFrame:
    """``algo, rebuilds, mean_gap``: updates between consecutive rebuilds (the first counts from the start)."""
    w = Window.partitionBy("algo").orderBy("step")
    at = log.withColumn("done", F.sum("updates").over(w)).where("rebuilt")
    return at.withColumn("gap", F.col("done") - F.coalesce(F.lag("done").over(w), F.lit(0))).groupBy("algo").agg(F.count(F.lit(1)).alias("rebuilds"), F.avg("gap").alias("mean_gap"))


def quality_series(log: DataFrame) -> DataFrame:
    """``algo, step, done, quality`` over the number of updates."""
    w = Window.partitionBy("algo").orderBy("step")
    return log.select("algo", "step", F.sum("updates").over(w).alias("done"), (F.col("blocks") / F.col("min_blocks") - 1).alias("quality"))
