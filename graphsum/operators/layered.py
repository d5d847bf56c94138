"""Maintenance of layered summaries under batches of edge updates.

The state (``LayeredState``) holds edges and levels as tables that are looked up and overridden by small changes (``KeyedTable``), and on request the refinement
tree, inter-level and intra-level edges with their supports.

``apply``: a node's level-i id is a hash of (label, set of level i-1 ids of its parents), so a node moves to the right block
without a search. Only sinks, and at each level the children of nodes that changed one level below, are looked at.

``phases``: the same update as explicit split and merge phases. Split, lowest level first: an affected sink leaves its block from the level
above the largest one at which it keeps the parents' blocks; at every level the children of nodes that moved one level below are regrouped, the largest
fragment keeps the id, the others move on. Merge, lowest level first: one representative of each fragment and of each block with a changed parent
gives its key (label, merged parents), and equal keys fuse.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators.construct import LayeredSummary
from graphsum.operators.full import batches, moving_parts
from graphsum.operators.updates import normalise
from graphsum.sources.graphs import DataGraph
from graphsum.sources.keyed import KeyedTable
from graphsum.sources.scratch import Scratch

TRACKED = ("tree", "inter", "intra")


def tree_edges(s: LayeredSummary) -> DataFrame:
    """Refinement tree with supports: ``level, block, parent_block, members``."""
    parts = [s.levels.groupBy(F.col(f"c{i}").alias("block"), F.col(f"c{i - 1}").alias("parent_block")).agg(F.count(F.lit(1)).alias("members")).select(F.lit(i).cast("long").alias("level"), "block", "parent_block", "members") for i in range(1, s.k + 1)]
    return reduce(DataFrame.unionByName, parts)


class LayeredState:
    """``edges(src, dst, kind)`` and ``levels(oid, label, c0..ck)`` of a layered summary; tracked tables are ``tree(level, block, parent_block, members)``,
    ``inter`` and ``intra`` ``(level, isrc, idst, support)``."""

    def __init__(self, scratch: Scratch, k: int, intra_levels: tuple[int, ...], edges: KeyedTable, levels: KeyedTable, tracked: dict[str, KeyedTable]):
        self.scratch, self.k, self.intra_levels, self.edges, self.levels, self.tracked = scratch, k, intra_levels, edges, levels, tracked

    @classmethod
    def open(cls, g: DataGraph, s: LayeredSummary, scratch: Scratch, track: tuple[str, ...] = (), extents: bool = False) -> LayeredState:
        """``track`` names the tables to be kept up; ``extents`` makes levels readable by block, which ``phases`` needs."""
        cols = ["oid", "label", *(f"c{i}" for i in range(s.k + 1))]
        edges = KeyedTable(scratch, g.edges.select("src", "dst", "kind"), ["src", "dst"], ["src", "dst"], "edges")
        levels = KeyedTable(scratch, s.levels.select(*cols), ["oid"], ["oid", *(f"c{i}" for i in range(1, s.k + 1) if extents)], "levels")
        here = DataGraph(levels.frame().select("oid", "label"), edges.frame())
        made = LayeredSummary(s.k, levels.frame(), s.intra_levels)
        long = lambda df: df.withColumn("level", F.col("level").cast("long"))
        tables = {
            "tree": lambda: KeyedTable(scratch, tree_edges(made), ["level", "block", "parent_block"], ["block"], "tree"),
            "inter": lambda: KeyedTable(scratch, long(C.inter_edges(here, made)), ["level", "isrc", "idst"], ["isrc", "idst"], "inter"),
            "intra": lambda: KeyedTable(scratch, long(C.intra_edges(here, made)), ["level", "isrc", "idst"], ["isrc", "idst"], "intra"),
        }
        return cls(scratch, s.k, s.intra_levels, edges, levels, {name: tables[name]() for name in track})

    def graph(self) -> DataGraph:
        return DataGraph(self.levels.frame().select("oid", "label"), self.edges.frame())

    def summary(self) -> LayeredSummary:
        return LayeredSummary(self.k, self.levels.frame(), self.intra_levels)

    def normalise(self, updates: DataFrame) -> DataFrame:
        """Net updates, pinned: ``op, src, dst, kind``."""
        updates = self.scratch.pin(updates.select("seq", "op", "src", "dst", "kind"), "updates")
        return self.scratch.pin(normalise(self.scratch.pin(self.edges.at_keys(updates), "known"), updates), "net")

    def _children(self, edges: KeyedTable, moved: DataFrame) -> DataFrame:
        return self.scratch.distinct(edges.at("src", self.scratch.distinct(moved, "oid", "src")), "dst", "oid")

    def _replace(self, rows: DataFrame, i: int, new: str) -> DataFrame:
        return rows.select(*(F.col(new).alias(c) if c == f"c{i}" else F.col(c) for c in self.levels.columns))

    def _after(self, edges: KeyedTable, levels: KeyedTable, net: DataFrame, moved: list[DataFrame]) -> LayeredState:
        out = LayeredState(self.scratch, self.k, self.intra_levels, edges, levels, dict(self.tracked))
        if self.tracked:
            out._track(self, net, moved)
        return out

    def apply(self, net: DataFrame) -> LayeredState:
        """The state after pinned net updates, by content ids."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        edges = self.edges.change(net.select("src", "dst", "kind", (F.col("op") == "-").alias("gone")))
        sinks, levels, path = distinct(net, "dst", "oid"), self.levels, []
        for i in range(1, self.k + 1):
            frontier = distinct([(sinks, "oid"), (self._children(edges, path[-1]), "oid")], "oid") if path else sinks
            into = pin(edges.at("dst", distinct(frontier, "oid", "dst")).select("src", "dst"), "into")
            rows = pin(levels.at("oid", distinct([(frontier, "oid"), (into, "src")], "oid")), "rows")
            sig = C.parent_signatures(into, rows.select("oid", F.col(f"c{i - 1}").alias("block")))
            new = rows.join(frontier, "oid", "left_semi").join(sig, "oid", "left").withColumn("new", C.content_id()).where(F.col("new") != F.col(f"c{i}"))
            path.append(pin(self._replace(new, i, "new"), "changed"))
            levels = levels.change(self.scratch.mark(path[-1], gone=False))
        return self._after(edges, levels, net, path)

    def _affected(self, edges: KeyedTable, net: DataFrame) -> DataFrame:
        """``oid, first``: sinks and the lowest level at which they leave their block, pinned."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        now = pin(edges.at("dst", distinct(net, "dst")).select("src", "dst"), "in")
        plus, minus = (net.where(F.col("op") == op).select("src", "dst") for op in "+-")
        was = now.join(plus, ["src", "dst"], "left_anti").unionByName(minus)
        rows = pin(self.levels.at("oid", distinct([(now, "src"), (net, "src"), (net, "dst")], "oid")), "ends")
        out, sinks = None, distinct(net, "dst", "oid")
        for i in range(1, self.k + 1):
            below = rows.select("oid", F.col(f"c{i - 1}").alias("block"))
            old, new = (C.parent_signatures(e, below).select("oid", F.struct("sig_a", "sig_b", "n_par").alias(c)) for e, c in ((was, "was"), (now, "now")))
            hit = sinks.join(old, "oid", "left").join(new, "oid", "left").where(~F.col("was").eqNullSafe(F.col("now"))).select("oid", F.lit(i).alias("first"))
            out = hit if out is None else out.unionByName(hit)
        return pin(out.groupBy("oid").agg(F.min("first").alias("first")), "affected")

    def _split(self, edges: KeyedTable, net: DataFrame) -> list[tuple[DataFrame, int]]:
        """Per level the nodes that moved (``oid, new``), and the number of fragments they make."""
        pin, distinct, count = self.scratch.pin, self.scratch.distinct, self.scratch.count
        affected, out = self._affected(edges, net), []
        for i in range(1, self.k + 1):
            own = pin(affected.where(F.col("first") <= i), "own")
            touched = distinct([(own, "oid"), (self._children(edges, out[-1][0]), "oid")], "oid") if out else distinct(own, "oid")
            into = pin(edges.at("dst", distinct(touched, "oid", "dst")).select("src", "dst"), "into")
            rows = pin(self.levels.at("oid", distinct([(touched, "oid"), (into, "src")], "oid")), "rows")
            below = rows.select("oid", F.col(f"c{i - 1}").alias("block"))
            if out:
                below = below.join(out[-1][0], "oid", "left").select("oid", F.coalesce("new", "block").alias("block"))
            mine = rows.join(touched, "oid", "left_semi").select("oid", F.col(f"c{i}").alias("block")).join(own.select("oid", F.lit(True).alias("single")), "oid", "left")
            key = F.xxhash64("block", "sig_a", "sig_b", "n_par", F.when(F.col("single"), F.col("oid")))
            mine = pin(mine.join(C.parent_signatures(into, below), "oid", "left").select("oid", "block", key.alias("part")), "parts")
            size = self.levels.at(f"c{i}", distinct(mine, "block", f"c{i}")).groupBy(F.col(f"c{i}").alias("block")).agg(F.count(F.lit(1)).alias("size"))
            parts = mine.groupBy("block", "part").agg(F.count(F.lit(1)).alias("n"))
            rest = mine.groupBy("block").agg(F.count(F.lit(1)).alias("n")).join(pin(size, "sizes"), "block").where("n < size").select("block", F.lit(None).cast("long").alias("part"), (F.col("size") - F.col("n")).alias("n"))
            moving = pin(moving_parts(parts.unionByName(rest)), "moving")
            moved = mine.join(moving, ["block", "part"]).select("oid", F.xxhash64("part", F.lit(i)).alias("new"))
            left = pin(moving.where("part is null").select(F.col("block").alias(f"c{i}")), "left")
            if not self.scratch.empty(left):
                others = self.levels.at(f"c{i}", left).join(mine.select("oid"), "oid", "left_anti")
                moved = moved.unionByName(others.select("oid", F.xxhash64(f"c{i}", F.lit("rest"), F.lit(i)).alias("new")))
            out.append((pin(moved, "moved"), count(moving)))
        return out

    def phases(self, net: DataFrame) -> tuple[LayeredState, DataFrame]:
        """The state after pinned net updates, and ``level, before, split, after``: block counts around the phases."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        edges = self.edges.change(net.select("src", "dst", "kind", (F.col("op") == "-").alias("gone")))
        split, sinks, levels, path = self._split(edges, net), distinct(net, "dst", "oid"), self.levels, []
        for i in range(1, self.k + 1):
            moved = split[i - 1][0]
            frontier = distinct([(sinks, "oid"), (moved, "oid"), *([(self._children(edges, path[-1]), "oid")] if path else [])], "oid")
            rows = pin(levels.at("oid", frontier), "rows")
            # Fragments and blocks, one representative each.
            parts = pin(rows.join(moved, "oid", "left").select("oid", "label", F.coalesce("new", f"c{i}").alias("part")), "parts")
            heads = pin(parts.groupBy("part").agg(F.min("oid").alias("oid"), F.min("label").alias("label")), "heads")
            into = pin(edges.at("dst", distinct(heads, "oid", "dst")).select("src", "dst"), "into")
            below = pin(levels.at("oid", distinct(into, "src", "oid")), "below").select("oid", F.col(f"c{i - 1}").alias("block"))
            merged = heads.join(C.parent_signatures(into, below), "oid", "left").select("part", C.content_id().alias("merged"))
            new = rows.join(parts.select("oid", "part"), "oid").join(merged, "part").where(F.col("merged") != F.col(f"c{i}"))
            path.append(pin(self._replace(new, i, "merged"), "changed"))
            levels = levels.change(self.scratch.mark(path[-1], gone=False))
        after = self._after(edges, levels, net, path)
        count = lambda table, name: table.frame().agg(*(F.count_distinct(f"c{i}").alias(f"{name}{i}") for i in range(1, self.k + 1)))
        both = count(self.levels, "b").crossJoin(count(levels, "a"))
        cell = lambda i: F.struct(F.lit(i).alias("level"), F.col(f"b{i}").alias("before"), (F.col(f"b{i}") + split[i - 1][1]).alias("split"), F.col(f"a{i}").alias("after"))
        return after, both.select(F.explode(F.array(*(cell(i) for i in range(1, self.k + 1)))).alias("x")).select("x.*")

    def _track(self, before: LayeredState, net: DataFrame, path: list[DataFrame]) -> None:
        """Tree, inter and intra supports after an update: moved nodes leave their old paths and join the new ones, edges at moved nodes and
        net updates are taken out under the old ids and put back under the new ones. A leaf without members and an ancestor without children go."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        moved = distinct([(m, "oid") for m in path], "oid")
        plus, minus = (net.where(F.col("op") == op).select("src", "dst") for op in "+-")
        near = [self.edges.at(end, distinct(moved, "oid", end)).select("src", "dst") for end in ("src", "dst")]
        now = pin(reduce(DataFrame.unionByName, near, plus).distinct(), "touched")
        was = now.join(plus, ["src", "dst"], "left_anti").unionByName(minus)
        ends = distinct([(now, "src"), (now, "dst"), (net, "src"), (net, "dst"), (moved, "oid")], "oid")
        ids = F.array(*(f"c{i}" for i in range(self.k + 1)))
        sides = [(pin(state.levels.at("oid", ends), "ends").select("oid", ids.alias("ids")), e, sign) for state, e, sign in ((before, was, -1), (self, now, 1))]
        if "tree" in self.tracked:
            paths = [rows.join(moved, "oid", "left_semi").select(F.posexplode("ids").alias("level", "block"), "ids", F.lit(sign).cast("long").alias("d")).where("level > 0") for rows, _, sign in sides]
            delta = reduce(DataFrame.unionByName, paths).select(F.col("level").cast("long").alias("level"), "block", F.get("ids", F.col("level") - 1).alias("parent_block"), "d")
            self.tracked["tree"] = self.tracked["tree"].add(delta, "members")[0]
        for name, shift in (("inter", 1), ("intra", 0)):
            if name not in self.tracked:
                continue
            parts = []
            for rows, e, sign in sides:
                pairs = e.join(rows.toDF("src", "x"), "src").join(rows.toDF("dst", "y"), "dst")
                parts.append(pairs.select(F.posexplode("x").alias("level", "isrc"), "y", F.lit(sign).cast("long").alias("d")))
            delta = reduce(DataFrame.unionByName, parts).select(F.col("level").cast("long").alias("level"), "isrc", F.get("y", F.col("level") + shift).alias("idst"), "d")
            delta = delta.where("idst is not null") if shift else delta.where(F.col("level").isin(*self.intra_levels))
            self.tracked[name] = self.tracked[name].add(delta, "support")[0]

    def add(self, sub: DataGraph) -> LayeredState:
        """The state with a separate graph beside it."""
        part = LayeredState.open(sub, C.build_layered(sub, self.k, self.scratch), self.scratch, tuple(self.tracked))
        keep = lambda table: table.frame().withColumn("gone", F.lit(False))
        out = LayeredState(self.scratch, self.k, self.intra_levels, self.edges.change(keep(part.edges)), self.levels.change(keep(part.levels)), dict(self.tracked))
        for name, table in part.tracked.items():
            value = table.columns[-1]
            out.tracked[name] = out.tracked[name].add(table.frame().withColumnRenamed(value, "d"), value)[0]
        return out


def maintain_layered(g: DataGraph, s: LayeredSummary, updates: DataFrame, scratch: Scratch, mode: str = "content", batch: int | None = None) -> tuple[DataGraph, LayeredSummary]:
    """Applies ``updates`` (seq, op, src, dst, kind) in batches of ``batch`` operations by seq (all at once by default)."""
    state = LayeredState.open(g, s, scratch, extents=mode == "phases")
    for step in batches(updates, batch):
        net = state.normalise(step)
        state = state.apply(net) if mode == "content" else state.phases(net)[0]
    return state.graph(), state.summary()


def add_subgraph_layered(g: DataGraph, s: LayeredSummary, sub: DataGraph, cross: DataFrame, scratch: Scratch) -> tuple[DataGraph, LayeredSummary]:
    """Summarise the subgraph alone, union level by level, then one frontier update from the sinks of the cross edges."""
    state = LayeredState.open(g, s, scratch).add(sub)
    state = state.apply(scratch.pin(cross.select(F.lit("+").alias("op"), "src", "dst", "kind"), "net"))
    return state.graph(), state.summary()
