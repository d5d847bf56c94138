"""Summary construction: rounds of (join, distinct, group) over a graph.

The minimum layered summary has one block at level i for each pair (label, set of level i-1 blocks of the parents); the
full summary is the fixpoint. A set of blocks is kept as a signature of constant size: two independently seeded XORs of hashes and the
size. Block ids are content hashes while a build runs and become the smallest oid of the extent on output (``canonical``).
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsum.sources.graphs import DataGraph
from graphsum.sources.scratch import Scratch


def set_signature(parent: str) -> list[Column]:
    """Order-free signature of the distinct values of a column; XOR cannot overflow and needs constant state."""
    return [F.bit_xor(F.xxhash64(parent)).alias("sig_a"), F.bit_xor(F.xxhash64(F.lit(1), parent)).alias("sig_b"), F.count(F.lit(1)).alias("n_par")]


def parent_signatures(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """``oid, sig_a, sig_b, n_par`` of every node with parents; ``assign`` is (oid, block)."""
    pairs = edges.select("src", "dst").join(assign.select(F.col("oid").alias("src"), "block"), "src").select(F.col("dst").alias("oid"), "block").distinct()
    return pairs.groupBy("oid").agg(*set_signature("block"))


def hashed(*values: str | Column, wide: bool = False) -> Column:
    """Block id of some values: a 64-bit hash, or 16 bytes of two hashes with different seeds (for more than some 10^8 blocks)."""
    if not wide:
        return F.xxhash64(*values)
    half = lambda *v: F.lpad(F.hex(F.xxhash64(*v)), 16, "0")
    return F.unhex(F.concat(half(*values), half(F.lit("wide"), *values)))


def content_id(label: str | Column = "label", wide: bool = False) -> Column:
    """Id of (label, parent set); nodes without parents have the zero signature."""
    z = lambda c: F.coalesce(F.col(c), F.lit(0).cast("long"))
    return hashed(label, z("sig_a"), z("sig_b"), z("n_par"), wide=wide)


def refine(nodes: DataFrame, edges: DataFrame, assign: DataFrame, key: str = "label", wide: bool = False) -> DataFrame:
    """One round: ``oid, <key>, block`` where block is the id of (key, blocks of the parents under ``assign``)."""
    return nodes.join(parent_signatures(edges, assign), "oid", "left").select("oid", key, content_id(key, wide).alias("block"))


def label_partition(g: DataGraph) -> DataFrame:
    """Level 0: one block per label."""
    return g.nodes.select("oid", "label", F.xxhash64("label").alias("block"))


def identity_summary(g: DataGraph) -> DataFrame:
    """Every node its own block: valid and as large as can be."""
    return g.nodes.select("oid", "label", F.col("oid").alias("block"))


def canonical(assign: DataFrame, block: str = "block") -> DataFrame:
    """``oid, block`` with the smallest oid of each extent as its name."""
    name = assign.groupBy(block).agg(F.min("oid").alias("_name"))
    return assign.join(name, block).select("oid", F.col("_name").alias("block"))


@dataclass
class LayeredSummary:
    """Levels 0..k of a graph: ``levels(oid, label, c0, ..., ck)`` with content ids."""

    k: int
    levels: DataFrame
    intra_levels: tuple[int, ...] = field(default=())

    def level(self, i: int) -> DataFrame:
        return self.levels.select("oid", "label", F.col(f"c{i}").alias("block"))

    def top(self) -> DataFrame:
        """The standalone k-summary, without its lower levels."""
        return self.level(self.k)


def build_layered(g: DataGraph, k: int, scratch: Scratch, keep_intra: bool = False, wide: bool = False, verify: bool = False) -> LayeredSummary:
    """All levels in order, one written table per round; each round is one shuffle by src and one by dst. ``wide`` takes 128-bit ids, which the
    maintained states do not hold; ``verify`` checks every level by ``verify_blocks``, at the cost of about one more round for each."""
    levels = scratch.save(g.nodes.select("oid", "label", hashed("label", wide=wide).alias("c0")), "level")
    edges = scratch.save(g.edges.select("src", "dst"), "edges")
    for i in range(1, k + 1):
        sig = parent_signatures(edges, levels.select("oid", F.col(f"c{i - 1}").alias("block")))
        made = levels.join(sig, "oid", "left").withColumn(f"c{i}", content_id(wide=wide)).drop("sig_a", "sig_b", "n_par")
        levels = scratch.save(made, "level")
    made = LayeredSummary(k, levels, tuple(range(k + 1)) if keep_intra else (k,))
    for i in range(k + 1 if verify else 0):
        verify_blocks(edges, made.level(i), made.level(i - 1) if i else None)
    return made


def verify_blocks(edges: DataFrame, fine: DataFrame, coarse: DataFrame | None, key: str = "label") -> None:
    """Fails loudly if equal ids have put nodes together that differ: a block of ``fine`` (oid, <key>, block) with two keys, or with members of
    which only some have a parent in a block of ``coarse``. Counts rows instead of comparing hashes, so no hash can hide a collision."""
    mixed = fine.groupBy("block").agg((F.min(key) != F.max(key)).alias("mixed")).where("mixed")
    if not mixed.isEmpty() or (coarse is not None and not unstable_pairs(edges, fine, coarse).isEmpty()):
        raise RuntimeError("block ids collide: nodes of different labels or parents share one")


def check_ids(g: DataGraph, s: LayeredSummary, scratch: Scratch) -> None:
    """Fails loudly if two blocks share a 64-bit id: the levels are built again from salted labels, so the second ids are independent,
    and a level is sound only if neither kind of id tells fewer blocks apart than both together."""
    salted = DataGraph(g.nodes.select("oid", F.concat("label", F.lit("\x00salt")).alias("label")), g.edges)
    twin = build_layered(salted, s.k, scratch).levels.select("oid", *(F.col(f"c{i}").alias(f"t{i}") for i in range(s.k + 1)))
    both = s.levels.join(twin, "oid")
    for i in range(s.k + 1):
        n = both.agg(F.count_distinct(f"c{i}"), F.count_distinct(f"t{i}"), F.count_distinct(f"c{i}", f"t{i}")).first()
        if len(set(n)) > 1:
            raise RuntimeError(f"block ids collide at level {i}: {n[0]} and {n[1]} ids, {n[2]} pairs")


def block_count(assign: DataFrame, block: str = "block") -> int:
    return assign.agg(F.count_distinct(block)).first()[0]


@dataclass
class FullSummary:
    """``assign(oid, label, block)``; ``exact`` says that the fixpoint was reached."""

    assign: DataFrame
    blocks: int
    rounds: int
    exact: bool


def build_full(g: DataGraph, scratch: Scratch, start: DataFrame | None = None, max_rounds: int | None = None, wide: bool = False, verify: bool = False) -> FullSummary:
    """Coarsest stable refinement of ``start`` (oid, block), by default of the labels: rounds until the block count stops growing, which
    any graph reaches. Fails if ``max_rounds`` are given and not enough. ``wide`` takes 128-bit ids, which the maintained states do not hold;
    ``verify`` checks the result by ``verify_blocks``, at the cost of about one more round."""
    nodes = g.nodes.select("oid", "label") if start is None else g.nodes.select("oid", "label").join(start.select("oid", F.col("block").alias("start")), "oid")
    key = "label" if start is None else "start"
    nodes, edges = scratch.save(nodes, "nodes"), scratch.save(g.edges.select("src", "dst"), "edges")
    now = scratch.save(nodes.select("oid", key, hashed(key, wide=wide).alias("block")), "round")
    n = block_count(now)
    for rounds in count(1):
        if max_rounds is not None and rounds > max_rounds:
            raise RuntimeError(f"the summary did not settle within {max_rounds} rounds")
        after = scratch.save(refine(nodes, edges, now, key, wide), "round")
        m = block_count(after)
        scratch.drop(now)
        now, settled, n = after, m == n, m
        if settled:
            break
    if verify:
        verify_blocks(edges, now, now, key)
    out = now.select("oid", "block").join(nodes.select("oid", "label"), "oid") if start is not None else now.select("oid", "label", "block")
    return FullSummary(out, n, rounds, True)


def build_topological(g: DataGraph, scratch: Scratch, max_rounds: int = 200) -> FullSummary:
    """Acyclic graphs: nodes in order of longest distance from the top; each edge is used once, when its sink's depth comes up."""
    nodes, edges = scratch.save(g.nodes.select("oid", "label"), "nodes"), scratch.save(g.edges.select("src", "dst"), "edges")
    depth = scratch.save(nodes.select("oid", F.lit(0).alias("depth")), "depth")
    moved = depth
    for d in range(1, max_rounds + 1):
        moved = scratch.save(edges.join(moved.select(F.col("oid").alias("src")), "src", "left_semi").select(F.col("dst").alias("oid")).distinct(), "deeper")
        if moved.isEmpty():
            break
        depth = scratch.save(depth.join(moved.withColumn("m", F.lit(True)), "oid", "left").select("oid", F.when(F.col("m"), d).otherwise(F.col("depth")).alias("depth")), "depth")
    else:
        raise ValueError("the graph has a cycle or is deeper than max_rounds")
    deepest = depth.agg(F.max("depth")).first()[0] or 0
    placed = scratch.save(nodes.join(depth, "oid"), "placed")
    inner = scratch.save(edges.join(depth.select(F.col("oid").alias("dst"), "depth"), "dst"), "by_depth", ["depth"])
    done = scratch.save(placed.where("depth = 0").select("oid", "label", F.xxhash64("label", F.lit(0).cast("long"), F.lit(0).cast("long"), F.lit(0).cast("long")).alias("block")), "done")
    for d in range(1, deepest + 1):
        mine = refine(placed.where(F.col("depth") == d).select("oid", "label"), inner.where(F.col("depth") == d), done)
        done = done.unionByName(scratch.save(mine, "layer"))
    done = scratch.save(done, "topological")
    return FullSummary(done, block_count(done), deepest, True)


def summary_edges(edges: DataFrame, assign: DataFrame, target: DataFrame | None = None) -> DataFrame:
    """``isrc, idst, support``: summary edges with the number of node edges behind each; ``target`` is the partition of the sinks."""
    a = assign.select(F.col("oid").alias("src"), F.col("block").alias("isrc"))
    b = (target if target is not None else assign).select(F.col("oid").alias("dst"), F.col("block").alias("idst"))
    return edges.select("src", "dst").join(a, "src").join(b, "dst").groupBy("isrc", "idst").agg(F.count(F.lit(1)).alias("support"))


def summary_from_partition(g: DataGraph, assign: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Blocks (block, label, size) and summary edges of any partition with pure labels."""
    blocks = g.nodes.join(assign.select("oid", "block"), "oid").groupBy("block").agg(F.min("label").alias("label"), F.count(F.lit(1)).alias("size"))
    return blocks, summary_edges(g.edges, assign)


def unstable_pairs(edges: DataFrame, fine: DataFrame, coarse: DataFrame) -> DataFrame:
    """``block, parent, hit, size``: blocks of ``fine`` of which some but not all members have a parent in a block of ``coarse``."""
    hit = (
        edges.select("src", "dst").join(coarse.select(F.col("oid").alias("src"), F.col("block").alias("parent")), "src").select("dst", "parent").distinct()
        .join(fine.select(F.col("oid").alias("dst"), "block"), "dst").groupBy("block", "parent").agg(F.count(F.lit(1)).alias("hit"))
    )
    size = fine.groupBy("block").agg(F.count(F.lit(1)).alias("size"))
    return hit.join(size, "block").where("hit < size").select("block", "parent", "hit", "size")


def split_by_successors(edges: DataFrame, assign: DataFrame, splitter: DataFrame) -> DataFrame:
    """``oid, block, inside``: whether a node has a parent in ``splitter`` (oid); blocks split into the two values."""
    hit = edges.join(splitter.select(F.col("oid").alias("src")), "src", "left_semi").select(F.col("dst").alias("oid")).distinct().withColumn("inside", F.lit(True))
    return assign.select("oid", "block").join(hit, "oid", "left").select("oid", "block", F.coalesce("inside", F.lit(False)).alias("inside"))


def three_way_split(edges: DataFrame, assign: DataFrame, part: DataFrame, rest: DataFrame) -> DataFrame:
    """``oid, block, side``: 2 parents in ``part`` and in ``rest`` (oid), 1 in ``part`` only, 0 not in ``part``; both sides in one scan of the edges."""
    both = part.select(F.col("oid").alias("src"), F.lit(1).alias("p"), F.lit(0).alias("r")).unionByName(rest.select(F.col("oid").alias("src"), F.lit(0).alias("p"), F.lit(1).alias("r")))
    hit = edges.select("src", "dst").join(both, "src").groupBy(F.col("dst").alias("oid")).agg(F.max("p").alias("p"), F.max("r").alias("r"))
    side = F.when(F.coalesce("p", F.lit(0)) == 0, 0).otherwise(1 + F.col("r"))
    return assign.select("oid", "block").join(hit, "oid", "left").select("oid", "block", side.alias("side"))


def refinement_violations(fine: DataFrame, coarse: DataFrame) -> DataFrame:
    """``block, n``: blocks of ``fine`` that lie in several blocks of ``coarse``."""
    both = fine.select("oid", "block").join(coarse.select("oid", F.col("block").alias("c")), "oid")
    return both.groupBy("block").agg(F.count_distinct("c").alias("n")).where("n > 1")


def refinement_tree(s: LayeredSummary) -> DataFrame:
    """``level, block, parent_block`` for levels 1..k."""
    out = None
    for i in range(1, s.k + 1):
        t = s.levels.select(F.lit(i).alias("level"), F.col(f"c{i}").alias("block"), F.col(f"c{i - 1}").alias("parent_block")).distinct()
        out = t if out is None else out.unionByName(t)
    return out


def extent_at_level(top: DataFrame, tree: DataFrame, k: int, i: int) -> DataFrame:
    """``oid, block`` at level i from the extents of level k and the tree alone."""
    now = top.select("oid", "block")
    for level in range(k, i, -1):
        now = now.join(tree.where(F.col("level") == level).select("block", "parent_block"), "block").select("oid", F.col("parent_block").alias("block"))
    return now


def inter_edges(g: DataGraph, s: LayeredSummary) -> DataFrame:
    """``level, isrc, idst, support``: from level-i blocks to the level-(i+1) blocks that hold their children, i < k."""
    out = None
    for i in range(s.k):
        e = summary_edges(g.edges, s.level(i), s.level(i + 1)).select(F.lit(i).alias("level"), "isrc", "idst", "support")
        out = e if out is None else out.unionByName(e)
    return out


def intra_edges(g: DataGraph, s: LayeredSummary, levels: tuple[int, ...] | None = None) -> DataFrame:
    """``level, isrc, idst, support`` inside the given levels (by default those that the summary keeps)."""
    out = None
    for i in levels or s.intra_levels:
        e = summary_edges(g.edges, s.level(i)).select(F.lit(i).alias("level"), "isrc", "idst", "support")
        out = e if out is None else out.unionByName(e)
    return out
