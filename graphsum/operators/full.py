"""Maintenance of the full summary: split phase, merge phase, batches, subgraphs.

The state (``FullState``) is a stable partition with its extents, its blocks and its summary edges with supports, each a table that is looked up by its columns
and overridden by small changes (``KeyedTable``), so a batch reads what it touches and writes what it moves. A batch of net updates goes through:

1. affected sinks: those whose set of parent blocks differs between the old and the new edges (who is alone in a block cannot be split off);
2. split: affected sinks leave their blocks, then children of moved nodes are regrouped by parent blocks; of the fragments of a block, what was
   not touched among them, the largest keeps the id and only the others move on, so a node moves a logarithmic number of times;
3. supports of the summary edges at moved nodes are shifted; a pair that appears or disappears changes the signature of its target block by XOR;
4. merge: blocks of equal label and equal parents fuse into the largest of them, starting at the blocks whose signature changed and going on to those whose
   signature changes by that; the lookup is by signature, so blocks without parents find each other too. Extents are renamed once at the end;
5. on request, blocks that only cycles keep apart fuse too, by a build on the block graph: merging alone promises a minimal summary there, not the minimum.

``split_phase`` and ``merge_phase`` run one phase over a whole graph, from any partition.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators.updates import normalise
from graphsum.sources.graphs import DataGraph
from graphsum.sources.keyed import KeyedTable
from graphsum.sources.scratch import Scratch


@dataclass
class Report:
    """Block counts before, after the split phase and at the end; rounds of each phase."""

    before: int
    split: int
    after: int
    split_rounds: int
    merge_rounds: int
    affected: int

    @property
    def splits(self) -> int:
        return self.split - self.before

    @property
    def merges(self) -> int:
        return self.split - self.after


def affected_sinks(old: DataFrame, new: DataFrame, net: DataFrame, assign: DataFrame) -> DataFrame:
    """``oid`` of sinks whose own set of parent blocks changes. (A surviving edge between the same two blocks does not help a
    sink that lost its only parent there, so the test is per sink.)"""
    sinks = net.select(F.col("dst").alias("oid")).distinct()
    def side(edges: DataFrame, name: str) -> DataFrame:
        inner = edges.join(sinks.withColumnRenamed("oid", "dst"), "dst", "left_semi")
        return C.parent_signatures(inner, assign).select("oid", F.struct("sig_a", "sig_b", "n_par").alias(name))

    both = sinks.join(side(old, "was"), "oid", "left").join(side(new, "now"), "oid", "left")
    return both.where(~F.col("was").eqNullSafe(F.col("now"))).select("oid")


def moving_parts(parts: DataFrame) -> DataFrame:
    """Of ``block, part, n`` all parts but the largest of each block (untouched members, whose part is null, win ties): they get new ids."""
    order = [F.desc("n"), F.col("part").asc_nulls_first()]
    return parts.withColumn("r", F.row_number().over(Window.partitionBy("block").orderBy(*order))).where("r > 1").select("block", "part")


def split_phase(edges: DataFrame, assign: DataFrame, alone: DataFrame, scratch: Scratch, max_rounds: int = 500) -> tuple[DataFrame, int]:
    """Coarsest stable refinement after the nodes of ``alone`` left their blocks. A node that is its whole block stays as it is but is looked at."""
    assign = assign.select("oid", "label", "block")
    own = assign.join(alone, "oid", "left_semi")
    new = scratch.save(own.select("oid", F.xxhash64("block", "oid", F.lit("alone")).alias("new")), "moved")
    rounds = 0
    while True:
        assign = scratch.save(assign.join(new, "oid", "left").select("oid", "label", F.coalesce("new", "block").alias("block")), "assign")
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError("the split phase did not end")
        children = scratch.save(edges.join(new.select(F.col("oid").alias("src")), "src", "left_semi").select(F.col("dst").alias("oid")).distinct(), "children")
        inner = edges.join(children.withColumnRenamed("oid", "dst"), "dst", "left_semi")
        sig = C.parent_signatures(inner, assign)
        touched = assign.join(sig, "oid").withColumn("part", F.xxhash64("block", "sig_a", "sig_b", "n_par"))
        touched = scratch.save(touched.select("oid", "block", "part"), "touched")
        size = assign.join(touched.select("block").distinct(), "block", "left_semi").groupBy("block").agg(F.count(F.lit(1)).alias("size"))
        parts = touched.groupBy("block", "part").agg(F.count(F.lit(1)).alias("n"))
        rest = parts.groupBy("block").agg(F.sum("n").alias("n")).join(size, "block").where("n < size").select("block", F.lit(None).cast("long").alias("part"), (F.col("size") - F.col("n")).alias("n"))
        moving = scratch.save(moving_parts(parts.unionByName(rest)), "moving")
        left = assign.join(moving.where("part is null").select("block"), "block", "left_semi").join(touched.select("oid"), "oid", "left_anti")
        new = touched.join(moving, ["block", "part"]).select("oid", F.xxhash64("part", F.lit(rounds)).alias("new"))
        new = scratch.save(new.unionByName(left.select("oid", F.xxhash64("block", F.lit("rest"), F.lit(rounds)).alias("new"))), "moved")
        if new.isEmpty():
            return assign, rounds


def block_graph(edges: DataFrame, assign: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``block, label`` and the distinct ``parent, block`` pairs of a stable partition, from one representative per block."""
    blocks = assign.groupBy("block").agg(F.min_by("label", "oid").alias("label"), F.min("oid").alias("rep"))
    inner = edges.select("src", "dst").join(blocks.select(F.col("rep").alias("dst"), "block"), "dst")
    pairs = inner.join(assign.select(F.col("oid").alias("src"), F.col("block").alias("parent")), "src").select("parent", "block").distinct()
    return blocks.select("block", "label"), pairs


def mergeable_groups(blocks: DataFrame, pairs: DataFrame) -> DataFrame:
    """``block, name, n``: blocks that share label and parent blocks with others; ``name`` is the smallest of the group."""
    sig = pairs.groupBy("block").agg(*C.set_signature("parent"))
    keyed = blocks.join(sig, "block", "left").withColumn("key", F.struct("label", *(F.coalesce(c, F.lit(0).cast("long")).alias(c) for c in ("sig_a", "sig_b", "n_par"))))
    groups = keyed.groupBy("key").agg(F.min("block").alias("name"), F.count(F.lit(1)).alias("n")).where("n > 1")
    return keyed.join(groups, "key").select("block", "name", "n")


def _self_aware_groups(blocks: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs of equal label whose parents are equal once the two themselves are taken for one. ``block, name, n``."""
    label = blocks.select("block", "label")
    inside = pairs.join(label, "block").join(label.select(F.col("block").alias("parent"), F.col("label").alias("pl")), "parent").where("label = pl")
    loops = inside.where("parent = block").select("block")
    cross = inside.where("parent <> block").select(F.least("parent", "block").alias("i"), F.greatest("parent", "block").alias("j"))
    strip = pairs.where("parent <> block").groupBy("block").agg(*C.set_signature("parent"))
    looped = label.join(loops, "block").join(strip, "block", "left").groupBy("label", "sig_a", "sig_b", "n_par").agg(F.array_sort(F.collect_list("block")).alias("bs")).where(F.size("bs") > 1)
    pair = cross.unionByName(looped.select(F.get("bs", 0).alias("i"), F.explode(F.slice("bs", 2, F.size("bs"))).alias("j"))).distinct()
    rest = {}
    for side in ("i", "j"):
        p = pair.join(pairs.select(F.col("block").alias(side), "parent"), side)
        rest[side] = p.groupBy("i", "j").agg(F.max(((F.col("parent") == F.col("i")) | (F.col("parent") == F.col("j"))).cast("int")).alias(f"in_{side}"), F.array_sort(F.collect_set(F.when((F.col("parent") != F.col("i")) & (F.col("parent") != F.col("j")), F.col("parent")))).alias(f"set_{side}"))
    same = rest["i"].join(rest["j"], ["i", "j"]).where("in_i = in_j and set_i = set_j").select("i", "j")
    first = same.groupBy("j").agg(F.min("i").alias("i"))
    ok = first.join(first.select(F.col("j").alias("i")), "i", "left_anti")
    return ok.select(F.col("j").alias("block"), F.col("i").alias("name"), F.lit(2).cast("long").alias("n")).unionByName(ok.select(F.col("i").alias("block"), F.col("i").alias("name"), F.lit(2).cast("long").alias("n")).distinct())


def merge_phase(edges: DataFrame, assign: DataFrame, candidates: DataFrame, scratch: Scratch, self_aware: bool = False, max_rounds: int | None = None) -> tuple[DataFrame, int]:
    """Fuses blocks, first those of ``candidates`` (block) and then the successors of fused ones, until none can be; fails if ``max_rounds`` are given and not enough."""
    blocks, pairs = block_graph(edges, assign)
    blocks, pairs = scratch.save(blocks, "blocks"), scratch.save(pairs, "pairs")
    names = None
    cand = scratch.save(candidates.select("block").distinct(), "candidates")
    for rounds in itertools.count(1):
        if max_rounds is not None and rounds > max_rounds:
            raise RuntimeError(f"merging did not settle within {max_rounds} rounds")
        groups = mergeable_groups(blocks, pairs)
        if self_aware:
            plain = scratch.save(groups, "groups")
            groups = plain if not plain.isEmpty() else _self_aware_groups(blocks, pairs)
        live = groups.join(cand, "block", "left_semi").select("name").distinct()
        step = scratch.save(groups.join(live, "name").where("block <> name").select("block", "name"), "fused")
        if step.isEmpty():
            break
        to = lambda c: F.coalesce("name", c).alias(c)
        moved = step.select("name").distinct()
        pairs = scratch.save(pairs.join(step, "block", "left").select("parent", to("block")).join(step.withColumnRenamed("block", "parent"), "parent", "left").select(to("parent"), "block").distinct(), "pairs")
        blocks = scratch.save(blocks.join(step, "block", "left_anti"), "blocks")
        names = step if names is None else names.select("block", F.col("name").alias("mid")).join(step.select(F.col("block").alias("mid"), "name"), "mid", "left").select("block", F.coalesce("name", "mid").alias("name")).unionByName(step)
        names = scratch.save(names, "names")
        cand = scratch.save(pairs.join(moved.select(F.col("name").alias("parent")), "parent", "left_semi").select("block").unionByName(moved.select(F.col("name").alias("block"))).distinct(), "candidates")
    if names is None:
        return assign, rounds
    return scratch.save(assign.join(names, "block", "left").select("oid", "label", F.coalesce("name", "block").alias("block")), "merged"), rounds


SIGNED = ["block", "label", "size", "sig_a", "sig_b", "n_par", "sig"]


def _signed(blocks: DataFrame) -> DataFrame:
    """Blocks with ``sig``, the hash by which blocks of equal label and parents find each other."""
    return blocks.withColumn("sig", F.xxhash64("label", "sig_a", "sig_b", "n_par")).select(*SIGNED)


class FullState:
    """A graph and its stable partition: ``edges(src, dst, kind)``, ``assign(oid, label, block)``, ``blocks`` with sizes and parent signatures, ``iedges(isrc, idst, support)``.

    ``count`` is the number of blocks. States share their tables; an update makes a new state.
    """

    def __init__(self, scratch: Scratch, edges: KeyedTable, assign: KeyedTable, blocks: KeyedTable, iedges: KeyedTable, count: int):
        self.scratch, self.edges, self.assign, self.blocks, self.iedges, self.count = scratch, edges, assign, blocks, iedges, count

    @classmethod
    def open(cls, g: DataGraph, assign: DataFrame, scratch: Scratch) -> FullState:
        """The state of a stable partition (oid, label, block) of a graph."""
        edges = scratch.save(g.edges.select("src", "dst", "kind"), "edges")
        assign = scratch.save(assign.select("oid", "label", "block"), "assign")
        iedges = scratch.save(C.summary_edges(edges, assign), "iedges")
        sig = iedges.withColumnRenamed("isrc", "parent").groupBy(F.col("idst").alias("block")).agg(*C.set_signature("parent"))
        zero = lambda c: F.coalesce(c, F.lit(0).cast("long")).alias(c)
        blocks = assign.groupBy("block").agg(F.min("label").alias("label"), F.count(F.lit(1)).alias("size")).join(sig, "block", "left")
        blocks = scratch.save(_signed(blocks.select("block", "label", "size", zero("sig_a"), zero("sig_b"), zero("n_par"))), "blocks")
        tables = [KeyedTable(scratch, *x) for x in (
            (edges, ["src", "dst"], ["src", "dst"], "edges"), (assign, ["oid"], ["oid", "block"], "assign"),
            (blocks, ["block"], ["block", "sig"], "blocks"), (iedges, ["isrc", "idst"], ["isrc", "idst"], "iedges"),
        )]
        return cls(scratch, *tables, blocks.count())

    def graph(self) -> DataGraph:
        return DataGraph(self.assign.frame().select("oid", "label"), self.edges.frame())

    def _copy(self) -> FullState:
        return FullState(self.scratch, self.edges, self.assign, self.blocks, self.iedges, self.count)

    def normalise(self, updates: DataFrame) -> DataFrame:
        """Net updates, pinned: ``op, src, dst, kind``."""
        updates = self.scratch.pin(updates.select("seq", "op", "src", "dst", "kind"), "updates")
        return self.scratch.pin(normalise(self.scratch.pin(self.edges.at_keys(updates), "known"), updates), "net")

    def affected(self, after: KeyedTable, net: DataFrame) -> DataFrame:
        """The sinks (``oid, label, block, size``) whose set of parent blocks changes and that are not alone in their block, pinned. A surviving edge between the
        same two blocks does not help a sink that lost its only parent there, so the test is per sink."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        sinks = pin(self.assign.at("oid", distinct(net, "dst", "oid")), "sinks")
        sinks = pin(sinks.join(pin(self.blocks.at("block", distinct(sinks, "block")).where("size > 1").select("block", "size"), "sizes"), "block"), "sinks")
        if self.scratch.empty(sinks):
            return sinks.select("oid", "label", "block", "size")
        now = pin(after.at("dst", distinct(sinks, "oid", "dst")).select("src", "dst"), "in")
        plus, minus = (net.where(F.col("op") == op).select("src", "dst") for op in "+-")
        was = now.join(plus, ["src", "dst"], "left_anti").unionByName(minus)
        parents = pin(self.assign.at("oid", distinct([(now, "src"), (net, "src")], "oid")), "parents")
        old, new = (C.parent_signatures(e, parents).select("oid", F.struct("sig_a", "sig_b", "n_par").alias(c)) for e, c in ((was, "was"), (now, "now")))
        both = sinks.join(old, "oid", "left").join(new, "oid", "left")
        return pin(both.where(~F.col("was").eqNullSafe(F.col("now"))).select("oid", "label", "block", "size"), "affected")

    def _resize(self, shift: DataFrame) -> None:
        """Adds ``d`` to the sizes of blocks: ``block, label, d``; blocks without members go, unknown ones are new."""
        shift = self.scratch.pin(shift.groupBy("block").agg(F.min("label").alias("label"), F.sum("d").alias("d")), "sizes")
        known = self.scratch.pin(self.blocks.at("block", self.scratch.distinct(shift, "block")), "known").withColumnRenamed("label", "l")
        of = lambda c: F.coalesce(c, F.lit(0).cast("long"))
        rows = shift.join(known, "block", "left").select("block", "label", (of("size") + F.col("d")).alias("size"), *(of(c).alias(c) for c in ("sig_a", "sig_b", "n_par")), F.col("l").isNull().alias("fresh"))
        rows = self.scratch.pin(rows.withColumn("sig", F.xxhash64("label", "sig_a", "sig_b", "n_par")).withColumn("gone", F.col("size") == 0), "sized")
        self.count += self.scratch.true(rows, "fresh") - self.scratch.true(rows, "gone")
        self.blocks = self.blocks.change(rows)

    def _shift(self, delta: DataFrame) -> DataFrame:
        """Adds ``d`` to the supports of ``isrc, idst, d``; pairs that appear or disappear change the signature of their target. Returns these targets."""
        pin = self.scratch.pin
        self.iedges, rows = self.iedges.add(delta, "support")
        turn = rows.where("(was = 0) <> (support = 0)").withColumn("s", F.when(F.col("was") == 0, 1).otherwise(-1).cast("long"))
        turn = pin(turn.groupBy(F.col("idst").alias("block")).agg(F.bit_xor(F.xxhash64("isrc")).alias("xa"), F.bit_xor(F.xxhash64(F.lit(1), "isrc")).alias("xb"), F.sum("s").alias("xn")), "turned")
        blocks = pin(self.blocks.at("block", self.scratch.distinct(turn, "block")), "known").join(turn, "block")
        blocks = blocks.select("block", "label", "size", F.col("sig_a").bitwiseXOR(F.col("xa")).alias("sig_a"), F.col("sig_b").bitwiseXOR(F.col("xb")).alias("sig_b"), (F.col("n_par") + F.col("xn")).alias("n_par"))
        signed = pin(_signed(blocks), "signed")
        self.blocks = self.blocks.change(self.scratch.mark(signed, gone=False))
        return signed

    def _split(self, alone: DataFrame) -> tuple[list[DataFrame], int]:
        """Splits from the nodes of ``alone`` (oid, label, block); returns the nodes that moved (``oid, was, block``) in each round and the number of rounds."""
        pin, distinct, empty, mark = self.scratch.pin, self.scratch.distinct, self.scratch.empty, self.scratch.mark
        # Where every member is to be alone, one keeps the id.
        ranked = alone.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("block"))).withColumn("r", F.row_number().over(Window.partitionBy("block").orderBy("oid")))
        moved = pin(ranked.where("n < size or r > 1").select("oid", "label", F.col("block").alias("was"), F.xxhash64("block", "oid", F.lit(self.scratch.path("alone"))).alias("block")), "moved")
        path, rounds = [], 0
        while not empty(moved):
            rounds += 1
            path.append(moved)
            self.assign = self.assign.change(mark(moved, gone=False))
            self._resize(moved.select("block", "label", F.lit(1).cast("long").alias("d")).unionByName(moved.select(F.col("was").alias("block"), "label", F.lit(-1).cast("long").alias("d"))))
            children = pin(self.assign.at("oid", distinct(self.edges.at("src", distinct(moved, "oid", "src")), "dst", "oid")), "children")
            many = pin(self.blocks.at("block", distinct(children, "block")).where("size > 1").select("block", "size"), "many")
            touched = pin(children.join(many, "block"), "touched")
            if empty(touched):
                break
            into = pin(self.edges.at("dst", distinct(touched, "oid", "dst")).select("src", "dst"), "into")
            sig = C.parent_signatures(into, pin(self.assign.at("oid", distinct(into, "src", "oid")), "parents"))
            touched = pin(touched.join(sig, "oid").select("oid", "label", "block", "size", F.xxhash64("block", "sig_a", "sig_b", "n_par").alias("part")), "parts")
            parts = touched.groupBy("block", "part").agg(F.count(F.lit(1)).alias("n"))
            rest = touched.groupBy("block").agg((F.min("size") - F.count(F.lit(1))).alias("n")).where("n > 0").select("block", F.lit(None).cast("long").alias("part"), "n")
            moving = pin(moving_parts(parts.unionByName(rest)), "moving")
            salt = F.lit(self.scratch.path("round"))
            moved = touched.join(moving, ["block", "part"]).select("oid", "label", F.col("block").alias("was"), F.xxhash64("part", salt).alias("block"))
            left = pin(moving.where("part is null").select("block"), "left")
            if not empty(left):
                others = self.assign.at("block", left).join(touched.select("oid"), "oid", "left_anti")
                moved = moved.unionByName(others.select("oid", "label", F.col("block").alias("was"), F.xxhash64("block", salt).alias("block")))
            moved = pin(moved, "moved")
        return path, rounds

    def _supports(self, before: FullState, net: DataFrame, path: list[DataFrame]) -> DataFrame:
        """Shifts supports for net updates and for the edges at moved nodes; returns the blocks whose parents changed."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        plus, minus = (net.where(F.col("op") == op).select("src", "dst") for op in "+-")
        now = plus
        if path:
            near = (self.edges.at(end, distinct([(moved, "oid") for moved in path], end)).select("src", "dst") for end in ("src", "dst"))
            now = pin(reduce(DataFrame.unionByName, near, plus).distinct(), "touched")
        was = now.join(plus, ["src", "dst"], "left_anti").unionByName(minus)
        ends = distinct([(now, "src"), (now, "dst"), (net, "src"), (net, "dst")], "oid")
        shifts = [C.summary_edges(e, pin(state.assign.at("oid", ends), "ends")).select("isrc", "idst", (sign * F.col("support")).alias("d")) for e, state, sign in ((was, before, -1), (now, self, 1))]
        return self._shift(reduce(DataFrame.unionByName, shifts))

    def _merge(self, candidates: DataFrame) -> int:
        """Fuses blocks, first those of ``candidates`` (block) and then those whose parents changed, until none can be; returns the rounds."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        names, sigs = None, distinct(pin(self.blocks.at("block", candidates), "candidates"), "sig")
        alike = Window.partitionBy("label", "sig_a", "sig_b", "n_par")
        head = -F.max(F.struct("size", (-F.col("block")).alias("b"))).over(alike)["b"]
        for rounds in itertools.count(1):
            peers = pin(self.blocks.at("sig", sigs), "peers").withColumn("name", head)
            step = pin(peers.where("block <> name").select("block", "label", "size", "sig", "name"), "fused")
            if self.scratch.empty(step):
                break
            to, turned = step.select("block", "name"), self._fuse(step)
            if names is None:
                names = to
            else:
                names = names.select("block", F.col("name").alias("mid")).join(to.toDF("mid", "name"), "mid", "left").select("block", F.coalesce("name", "mid").alias("name")).unionByName(to)
            names = pin(names, "names")
            sigs = distinct([(turned, "sig"), (step, "sig")], "sig")
        if names is not None:
            self._rename(names)
        return rounds

    def _fuse(self, step: DataFrame) -> DataFrame:
        """Takes blocks for others of equal label (pinned ``block, label, size, name``) in the sizes and summary edges; returns the blocks whose parents changed."""
        pin, distinct = self.scratch.pin, self.scratch.distinct
        pairs = self.iedges.at("isrc", distinct(step, "block", "isrc")).unionByName(self.iedges.at("idst", distinct(step, "block", "idst")))
        pairs = pin(pairs.distinct(), "pairs")
        to = step.select("block", "name")
        renamed = pairs.join(to.toDF("isrc", "i"), "isrc", "left").join(to.toDF("idst", "j"), "idst", "left")
        renamed = renamed.select(F.coalesce("i", "isrc").alias("isrc"), F.coalesce("j", "idst").alias("idst"), F.col("support").alias("d"))
        self._resize(step.select("block", "label", (-F.col("size")).alias("d")).unionByName(step.select(F.col("name").alias("block"), "label", F.col("size").alias("d"))))
        return self._shift(renamed.unionByName(pairs.select("isrc", "idst", (-F.col("support")).alias("d"))))

    def _rename(self, names: DataFrame) -> None:
        """Moves the members of pinned blocks (``block, name``)."""
        moved = self.assign.at("block", self.scratch.distinct(names, "block")).join(names, "block")
        self.assign = self.assign.change(moved.select("oid", "label", F.col("name").alias("block"), F.lit(False).alias("gone")))

    def _classes(self) -> DataFrame:
        """``block, name`` of all blocks, where ``name`` stands for the blocks that are one in the minimum: refinement of the block graph from its
        labels, which is exact because a summary edge holds for every member of a block."""
        blocks = self.blocks.frame().select(F.col("block").alias("oid"), "label")
        pairs = self.iedges.frame().select(F.col("isrc").alias("src"), F.col("idst").alias("dst"), F.lit("tree").alias("kind"))
        small = C.build_full(DataGraph(self.scratch.save(blocks, "blocks"), self.scratch.save(pairs, "pairs")), self.scratch).assign
        return small.select(F.col("oid").alias("block"), F.col("block").alias("name"))

    def _fuse_cycles(self) -> None:
        """Fuses the blocks that cycles keep apart: equal up to each other, so that no pair of them has equal parents and no step of ``_merge`` can start."""
        alike = Window.partitionBy("class")
        members = self.blocks.frame().select("block", "label", "size").join(self._classes().withColumnRenamed("name", "class"), "block")
        head = -F.max(F.struct("size", (-F.col("block")).alias("b"))).over(alike)["b"]
        step = self.scratch.pin(members.withColumn("name", head).where("block <> name").select("block", "label", "size", "name"), "fused")
        if not self.scratch.empty(step):
            self._fuse(step)
            self._rename(step.select("block", "name"))

    def apply(self, net: DataFrame, mode: str = "split_merge", extra: DataFrame | None = None, cycles: bool = False) -> tuple[FullState, Report]:
        """The state after pinned net updates; ``extra`` (block) adds merge candidates. On a graph with cycles merging ends at a minimal summary,
        which need not be the minimum; ``cycles`` goes on to the minimum, at the cost of a build on the block graph if the update changed that."""
        out = self._copy()
        out.edges = self.edges.change(net.select("src", "dst", "kind", (F.col("op") == "-").alias("gone")))
        alone = self.affected(out.edges, net)
        n = self.scratch.count(alone)
        path, r1 = out._split(alone) if n else ([], 0)
        turned = out._supports(self, net, path)
        mid, r2 = out.count, 0
        if mode == "split_merge":
            own = [(turned, "block"), *([(self.scratch.pin(extra), "block")] if extra is not None else [])]
            r2 = out._merge(self.scratch.distinct(own, "block"))
            if cycles and (path or not self.scratch.empty(turned)):
                out._fuse_cycles()
        return out, Report(self.count, mid, out.count, r1, r2, n)

    def rebuilt(self) -> FullState:
        """The state of the minimum of the same graph, built on the block graph."""
        assign = self.assign.frame().join(self._classes(), "block").select("oid", "label", F.col("name").alias("block"))
        return FullState.open(self.graph(), assign, self.scratch)

    def add(self, nodes: DataFrame, edges: DataFrame, assign: DataFrame) -> FullState:
        """The state with a separate graph beside it whose stable partition (oid, label, block) shares no block id with this one."""
        out, part = self._copy(), FullState.open(DataGraph(nodes, edges), assign, self.scratch)
        keep = F.lit(False).alias("gone")
        for name in ("edges", "assign", "blocks", "iedges"):
            mine, its = getattr(out, name), getattr(part, name).frame()
            setattr(out, name, mine.change(its.select(*mine.columns, keep)))
        out.count += part.count
        return out

    def remove(self, inside: DataFrame) -> FullState:
        """The state without the nodes ``inside`` (oid), which no edge connects with the others."""
        pin, distinct, out = self.scratch.pin, self.scratch.distinct, self._copy()
        inside = pin(inside, "inside")
        rows = pin(self.assign.at("oid", inside), "inside")
        edges = pin(self.edges.at("src", distinct(inside, "oid", "src")), "inner")
        gone = F.lit(True).alias("gone")
        out._shift(C.summary_edges(edges, rows).select("isrc", "idst", (-F.col("support")).alias("d")))
        out._resize(rows.select("block", "label", F.lit(-1).cast("long").alias("d")))
        out.edges = self.edges.change(edges.select(*self.edges.columns, gone))
        out.assign = self.assign.change(rows.select(*self.assign.columns, gone))
        return out


def batches(updates: DataFrame, batch: int | None) -> Iterator[DataFrame]:
    """Runs of ``batch`` operations by seq (all at once if None)."""
    if batch is None:
        yield updates
        return
    after = updates
    while True:
        last = after.orderBy("seq").limit(batch).agg(F.max("seq")).first()[0]
        if last is None:
            return
        yield after.where(F.col("seq") <= last)
        after = updates.where(F.col("seq") > last)


def maintain_full(
    g: DataGraph, assign: DataFrame, updates: DataFrame, scratch: Scratch, mode: str = "split_merge", batch: int | None = None, self_aware: bool = False, count: bool = False
) -> tuple[DataGraph, DataFrame, list[Report]]:
    """Applies ``updates`` (seq, op, src, dst, kind) in batches by seq; modes ``split_merge`` and ``split_only``."""
    state, reports = FullState.open(g, assign, scratch), []
    for step in batches(updates, batch):
        state, report = state.apply(state.normalise(step), mode)
        if self_aware:
            now = state.graph()
            merged = merge_phase(now.edges, state.assign.frame(), state.assign.frame().select("block"), scratch, True)[0]
            state = FullState.open(now, merged, scratch)
            report.after = state.count
        reports.append(report)
    return state.graph(), state.assign.frame(), reports


def _net(scratch: Scratch, edges: DataFrame, op: str) -> DataFrame:
    return scratch.pin(edges.select(F.lit(op).alias("op"), "src", "dst", "kind"), "net")


def attach(state: FullState, sub: DataGraph, cross: DataFrame, root: DataFrame | None = None, mode: str = "split_merge", batched: bool = True) -> FullState:
    """``state`` with the graph ``sub`` and ``cross`` edges (src, dst, kind) between both; ``root`` (oid) names the subgraph roots.

    The subgraphs (any number at once) are summarised alone; edges into roots are added together with one merge phase from their blocks; the other cross
    edges follow as one batch, or one by one.
    """
    scratch = state.scratch
    alone = C.build_full(sub, scratch).assign
    fresh = scratch.save(alone.select("oid", "label", F.xxhash64("block", F.lit(scratch.path("sub"))).alias("block")), "alone")
    parentless = scratch.pin(fresh.join(sub.edges.select(F.col("dst").alias("oid")), "oid", "left_anti").select("block").distinct(), "parentless")
    state = state.add(sub.nodes, sub.edges, fresh)
    cross = scratch.pin(cross.select("src", "dst", "kind"), "cross")
    to_root = root.select(F.col("oid").alias("dst")) if root is not None else cross.select("dst").limit(0)
    state = state.apply(_net(scratch, cross.join(to_root, "dst", "left_semi"), "+"), mode, parentless)[0]
    rest = scratch.pin(cross.join(to_root, "dst", "left_anti"), "rest")
    if batched:
        return state.apply(_net(scratch, rest, "+"), mode)[0]
    one_by_one = rest.withColumn("seq", F.row_number().over(Window.orderBy("src", "dst")))
    for step in batches(scratch.pin(one_by_one, "rest"), 1):
        state = state.apply(_net(scratch, step, "+"), mode)[0]
    return state


def add_subgraph(
    g: DataGraph, assign: DataFrame, sub: DataGraph, cross: DataFrame, scratch: Scratch, root: DataFrame | None = None, mode: str = "split_merge", batched: bool = True
) -> tuple[DataGraph, DataFrame]:
    """As ``attach``, from a graph and its partition. ``split_only`` leaves the merges out, ``rebuild`` builds anew."""
    if mode == "rebuild":
        whole = DataGraph(g.nodes.select("oid", "label").unionByName(sub.nodes.select("oid", "label")), _union_edges(g.edges, sub.edges, cross))
        whole = DataGraph(scratch.save(whole.nodes, "nodes"), scratch.save(whole.edges, "edges"))
        return whole, C.build_full(whole, scratch).assign
    state = attach(FullState.open(g, assign, scratch), sub, cross, root, mode, batched)
    return state.graph(), state.assign.frame()


def _union_edges(*edges: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, (e.select("src", "dst", "kind") for e in edges))


def descendants(edges: DataFrame, roots: DataFrame, scratch: Scratch, kind: str | None = "tree", max_rounds: int | None = None) -> DataFrame:
    """``oid`` of everything reachable from ``roots`` (oid), themselves included, over edges of one kind (all kinds if None); fails if ``max_rounds`` are given and not enough."""
    e = edges if kind is None else edges.where(F.col("kind") == kind)
    held = new = scratch.save(roots.select("oid").distinct(), "reached")
    for rounds in itertools.count(1):
        if max_rounds is not None and rounds > max_rounds:
            raise RuntimeError(f"the descendants did not end within {max_rounds} rounds")
        new = scratch.save(e.join(new.select(F.col("oid").alias("src")), "src", "left_semi").select(F.col("dst").alias("oid")).distinct().join(held, "oid", "left_anti"), "new")
        if new.isEmpty():
            break
        held = scratch.save(held.unionByName(new), "reached")
    return held


def cut(g: DataGraph, inside: DataFrame) -> tuple[DataGraph, DataFrame]:
    """The part of ``g`` on ``inside`` (oid) and the cross edges both ways."""
    a, b = inside.select(F.col("oid").alias("src"), F.lit(True).alias("s")), inside.select(F.col("oid").alias("dst"), F.lit(True).alias("d"))
    e = g.edges.select("src", "dst", "kind").join(a, "src", "left").join(b, "dst", "left")
    sub = DataGraph(g.nodes.select("oid", "label").join(inside, "oid", "left_semi"), e.where("s and d").select("src", "dst", "kind"))
    return sub, e.where("coalesce(s, false) <> coalesce(d, false)").select("src", "dst", "kind")


#: Fixed value: the label of the node that marks a subgraph for deletion.
MARKER = "DELETE"


def delete_subgraph(g: DataGraph, assign: DataFrame, roots: DataFrame, scratch: Scratch, mode: str = "split_merge", marker: int | None = None) -> tuple[DataGraph, DataFrame]:
    """Removes everything contained in ``roots`` (tree edges). Cross edges both ways go first, as one batch, so that nothing outside is
    isolated with it; then the part is disconnected and its rows drop out of graph, extents, blocks and supports.

    With ``marker`` (an oid of no node) a node labelled ``MARKER`` is put above the roots in the same batch: what is marked shares no block with
    the rest any more, so whole blocks drop, and the marker with them.
    """
    inside = descendants(g.edges, roots, scratch)
    _, cross = cut(g, inside)
    state = FullState.open(g, assign, scratch)
    net = _net(scratch, cross, "-")
    if marker is not None:
        node = scratch.here(pa.table({"oid": [marker], "label": [MARKER]}))
        own = node.select("oid", "label", F.xxhash64("oid", F.lit(scratch.path("marker"))).alias("block"))
        state = state.add(node, g.edges.limit(0), own)
        net = scratch.pin(net.unionByName(roots.select(F.lit("+").alias("op"), F.lit(marker).alias("src"), F.col("oid").alias("dst"), F.lit("tree").alias("kind"))), "net")
        inside = inside.unionByName(node.select("oid"))
    state = state.apply(net, mode)[0].remove(inside)
    return state.graph(), state.assign.frame()


def add_node(g: DataGraph, assign: DataFrame, node: DataFrame, cross: DataFrame, scratch: Scratch) -> tuple[DataGraph, DataFrame]:
    """A one-node subgraph (``node``: oid, label) with its edges."""
    return add_subgraph(g, assign, DataGraph(node, g.edges.limit(0)), cross, scratch, node.select("oid"))


def delete_node(g: DataGraph, assign: DataFrame, node: DataFrame, scratch: Scratch) -> tuple[DataGraph, DataFrame]:
    """Deletes the incident edges of ``node`` (oid), then the isolated node."""
    state = FullState.open(g, assign, scratch)
    node = scratch.distinct(node, "oid")
    near = state.edges.at("src", node.withColumnRenamed("oid", "src")).unionByName(state.edges.at("dst", scratch.distinct(node, "oid", "dst"))).distinct()
    state = state.apply(_net(scratch, near, "-"))[0].remove(node)
    return state.graph(), state.assign.frame()
