"""Path expressions over data graphs and summaries.

Grammar: steps ``/label`` (child) and ``//label`` (any depth), ``*`` for any label. A leading ``/`` starts below the root; a leading ``//``
starts anywhere. Length counts the edges that must be matched; an inner ``//`` is unbounded.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.operators.construct import LayeredSummary, summary_edges
from graphsum.operators.full import FullState
from graphsum.sources.graphs import ROOT, DataGraph
from graphsum.sources.keyed import KeyedTable
from graphsum.sources.scratch import Scratch


@dataclass(frozen=True)
class Path:
    steps: tuple[tuple[str, str], ...]

    @property
    def anchored(self) -> bool:
        return self.steps[0][0] == "child"

    @property
    def unbounded(self) -> bool:
        return any(axis == "any" for axis, _ in self.steps[1:])

    @property
    def length(self) -> int:
        """Edges to be matched: the step from the root counts."""
        return len(self.steps) if self.anchored else len(self.steps) - 1

    def exact_on(self, k: int) -> bool:
        return not self.unbounded and self.length <= k


def parse_path(text: str) -> Path:
    found = re.findall(r"(//?)([^/]+)", text)
    if not found or "".join(a + b for a, b in found) != text:
        raise ValueError(f"not a path: {text!r}")
    return Path(tuple(("any" if a == "//" else "child", b) for a, b in found))


def _matching(nodes: DataFrame, label: str) -> DataFrame:
    return nodes if label == "*" else nodes.where(F.col("label") == label)


def _closure(edges: DataFrame, start: DataFrame, scratch: Scratch) -> DataFrame:
    """Nodes reachable by one edge or more: ``edges`` (s, d), ``start`` (id)."""
    new = scratch.save(edges.join(start.select(F.col("id").alias("s")), "s", "left_semi").select(F.col("d").alias("id")).distinct(), "reach")
    held = new
    while True:
        new = scratch.save(edges.join(new.select(F.col("id").alias("s")), "s", "left_semi").select(F.col("d").alias("id")).distinct().join(held, "id", "left_anti"), "reach")
        if new.isEmpty():
            return held
        held = scratch.save(held.unionByName(new), "held")


def evaluate(nodes: DataFrame, edges: DataFrame, root: DataFrame, path: Path, scratch: Scratch) -> DataFrame:
    """``id`` of the matches; ``nodes`` (id, label), ``edges`` (s, d), ``root`` (id)."""
    now = None
    for axis, label in path.steps:
        here = _matching(nodes, label).select("id")
        if now is None and axis == "any":
            now = here
        else:
            start = root if now is None else now
            step = _closure(edges, start, scratch) if axis == "any" else edges.join(start.select(F.col("id").alias("s")), "s", "left_semi").select(F.col("d").alias("id")).distinct()
            now = step.join(here, "id", "left_semi")
    return now


def eval_path_graph(g: DataGraph, path: str, scratch: Scratch) -> DataFrame:
    """``oid``: matches on the data graph itself."""
    nodes = g.nodes.select(F.col("oid").alias("id"), "label")
    edges = scratch.save(g.edges.select(F.col("src").alias("s"), F.col("dst").alias("d")), "edges")
    return evaluate(nodes, edges, nodes.where(F.col("id") == ROOT).select("id"), parse_path(path), scratch).select(F.col("id").alias("oid"))


@dataclass
class PathIndex:
    """A stored summary to evaluate paths on: blocks (block, label, size), summary edges by source block, extents by block, and the root's block."""

    blocks: KeyedTable
    iedges: KeyedTable
    extents: KeyedTable
    root: DataFrame
    scratch: Scratch

    @classmethod
    def build(cls, g: DataGraph, assign: DataFrame, scratch: Scratch) -> PathIndex:
        """The index of any partition (oid, label, block)."""
        assign = scratch.save(assign.select("oid", "label", "block"), "assign")
        blocks = assign.groupBy("block").agg(F.min("label").alias("label"), F.count(F.lit(1)).alias("size"))
        tables = [(blocks, ["block"], ["block"], "blocks"), (summary_edges(g.edges, assign), ["isrc", "idst"], ["isrc"], "iedges"), (assign, ["oid"], ["block"], "extents")]
        return cls(*(KeyedTable(scratch, *t) for t in tables), scratch.pin(assign.where(F.col("oid") == ROOT).select("block")), scratch)

    @classmethod
    def of(cls, state: FullState) -> PathIndex:
        """The index that a maintained full summary is anyway."""
        root = state.scratch.here(pa.table({"oid": [ROOT]}))
        return cls(state.blocks, state.iedges, state.assign, state.scratch.pin(state.assign.at("oid", root).select("block")), state.scratch)

    def _next(self, blocks: DataFrame) -> DataFrame:
        return self.scratch.distinct(self.iedges.at("isrc", self.scratch.distinct(blocks, "block", "isrc")), "idst", "block")

    def _reach(self, blocks: DataFrame) -> DataFrame:
        """Blocks reachable by one edge or more."""
        held = new = self._next(blocks)
        while not self.scratch.empty(new):
            new = self.scratch.pin(self._next(new).join(held, "block", "left_anti"), "new")
            held = self.scratch.distinct([(held, "block"), (new, "block")], "block")
        return held

    def matches(self, path: str) -> DataFrame:
        """``block, label, size`` of the blocks at which the path ends, pinned. Each step reads the edges of its frontier only."""
        now = None
        for axis, label in parse_path(path).steps:
            if now is None and axis == "any":
                found = self.blocks.frame()
            else:
                start = self.root if now is None else now
                found = self.blocks.at("block", self._reach(start) if axis == "any" else self._next(start))
            now = self.scratch.pin(_matching(found, label).select("block", "label", "size"), "matches")
        return now

    def evaluate(self, path: str) -> DataFrame:
        """``oid``: union of the extents of the matching blocks; safe always, precise on the full summary."""
        return self.extents.at("block", self.scratch.distinct(self.matches(path), "block")).select("oid")

    def estimate(self, path: str) -> DataFrame:
        """``estimate``: sum of the sizes of the matching blocks."""
        return self.matches(path).agg(F.coalesce(F.sum("size"), F.lit(0)).alias("estimate"))


def eval_path_summary(g: DataGraph, assign: DataFrame, path: str, scratch: Scratch) -> DataFrame:
    """``oid``: the path on the summary of ``assign``, whose index is built first."""
    return PathIndex.build(g, assign, scratch).evaluate(path)


def validate(g: DataGraph, candidates: DataFrame, path: Path, scratch: Scratch) -> DataFrame:
    """The candidates (oid) that the data graph confirms: the nodes that can lie on a match are found backward from the candidates, step by step,
    and the path is evaluated among them."""
    back = scratch.save(g.edges.select(F.col("dst").alias("s"), F.col("src").alias("d")), "back")
    layers = [candidates.select(F.col("oid").alias("id"))]
    for axis, _ in reversed(path.steps[1:] if not path.anchored else path.steps):
        now = layers[-1]
        layers.append(_closure(back, now, scratch) if axis == "any" else back.join(now.select(F.col("id").alias("s")), "s", "left_semi").select(F.col("d").alias("id")).distinct())
    keep = layers[0]
    for layer in layers[1:]:
        keep = keep.unionByName(layer)
    keep = scratch.save(keep.distinct(), "on_path")
    nodes = g.nodes.select(F.col("oid").alias("id"), "label").join(keep, "id", "left_semi")
    edges = back.select(F.col("d").alias("s"), F.col("s").alias("d")).join(keep.withColumnRenamed("id", "s"), "s", "left_semi").join(keep.withColumnRenamed("id", "d"), "d", "left_semi")
    found = evaluate(nodes, scratch.save(edges, "inner"), nodes.where(F.col("id") == ROOT).select("id"), path, scratch)
    return found.join(layers[0], "id", "left_semi").select(F.col("id").alias("oid")).distinct()


def level_indexes(g: DataGraph, s: LayeredSummary, scratch: Scratch) -> dict[int, PathIndex]:
    """Stored indexes of the levels whose summary edges ``s`` keeps (``keep_intra`` keeps them all)."""
    return {i: PathIndex.build(g, s.level(i), scratch) for i in s.intra_levels}


def level_for(s: LayeredSummary, path: Path, kept: tuple[int, ...]) -> int:
    """The lowest kept level that is exact for the path, else the top."""
    return min((i for i in kept if path.exact_on(i)), default=s.k)


def eval_path_layered(
    g: DataGraph, s: LayeredSummary, path: str, scratch: Scratch, validated: bool = True, level: int | str = "top", indexes: dict[int, PathIndex] | None = None
) -> DataFrame:
    """``oid``: matches through a k-summary. ``level='auto'`` takes the lowest kept level that is exact for the path; longer paths are validated on the graph.
    ``indexes`` are those of ``level_indexes``; without them that of the level taken is built."""
    p = parse_path(path)
    i = s.k if level == "top" else level_for(s, p, tuple(indexes) if indexes else s.intra_levels) if level == "auto" else int(level)
    found = (indexes[i] if indexes and i in indexes else PathIndex.build(g, s.level(i), scratch)).evaluate(path)
    return validate(g, scratch.save(found, "candidates"), p, scratch) if validated and not p.exact_on(i) else found


def estimate_path_count(g: DataGraph, assign: DataFrame, path: str, scratch: Scratch) -> DataFrame:
    """``estimate``: sum of the sizes of the matching blocks."""
    return PathIndex.build(g, assign, scratch).estimate(path)


def answer_errors(truth: DataFrame, answer: DataFrame) -> DataFrame:
    """``missing, false_positives`` of an answer (oid) against the truth (oid)."""
    both = truth.select("oid", F.lit(1).alias("t")).join(answer.select("oid", F.lit(1).alias("a")), "oid", "full")
    return both.agg(F.count_if(F.col("a").isNull()).alias("missing"), F.count_if(F.col("t").isNull()).alias("false_positives"))
