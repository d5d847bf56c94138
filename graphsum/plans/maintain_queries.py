"""Queries over maintained summaries, with oracles that build on the updated graph."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsum.operators import baselines as BL
from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import layered as LA
from graphsum.operators import measures as M
from graphsum.operators import updates as U
from graphsum.plans import graph_sql as S
from graphsum.plans.registry import register
from graphsum.sources import graphs
from graphsum.sources.scratch import Scratch

PAIRS = 50
COARSE, MEDIUM1 = S.trade(0.0, "coarse"), S.trade(1.0, "medium")
FIX = 6


def _h(a: int) -> str:
    return f"((src * 7919 + dst * 104729 + {a * 1299709}) % 1000003)"


def updated(ops: str, n: int = PAIRS) -> str:
    """CTEs e0 (graph without the pool) and e1 (after the draws) over ``edges``."""
    ins = f"SELECT src, dst, kind FROM pool ORDER BY {_h(2)}, src, dst LIMIT {n if '+' in ops else 0}"
    dele = f"SELECT src, dst, kind FROM e0 WHERE kind = 'ref' ORDER BY {_h(3)}, src, dst LIMIT {n if '-' in ops else 0}"
    return f"""
pool AS MATERIALIZED (SELECT * FROM edges WHERE kind = 'ref' AND {_h(1)} % 100 < {U.POOL_PERCENT}),
e0 AS MATERIALIZED (SELECT * FROM edges WHERE NOT (kind = 'ref' AND {_h(1)} % 100 < {U.POOL_PERCENT})),
ins AS MATERIALIZED ({ins}), del AS MATERIALIZED ({dele}),
e1 AS MATERIALIZED (SELECT * FROM e0 ANTI JOIN del USING (src, dst) UNION ALL SELECT * FROM ins)"""


def coarse(s, d):
    return graphs.trade(s, d, 0.0, "coarse")


def setup(s, d, build, ops, n=PAIRS):
    scratch = Scratch(s, "maintain")
    g = build(s, d)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    base, pool = U.pool_split(g)
    return base, scratch.save(U.ranked_updates(base, pool, n, ops), "updates"), scratch


def full_after(s, d, ops, mode="split_merge", batch=None, count=False):
    g, up, scratch = setup(s, d, coarse, ops)
    start = C.build_full(g, scratch).assign
    return (*FU.maintain_full(g, start, up, scratch, mode, batch, count=count), scratch)


for _name, _ops in (("insert_full", "+"), ("delete_full", "-"), ("mixed_full", "+-")):
    register(_name, lambda s, d, o=_ops: C.canonical(full_after(s, d, o)[1]), f"WITH {COARSE}, {updated(_ops)}, {S.rounds(FIX, edges='e1')} SELECT oid, block FROM l{FIX}")
register("batch_equals_sequence", lambda s, d: C.canonical(full_after(s, d, "+-", batch=25)[1]), f"WITH {COARSE}, {updated('+-')}, {S.rounds(FIX, edges='e1')} SELECT oid, block FROM l{FIX}")

SPLIT_ONLY = f"""WITH {COARSE}, {updated('+-')}, {S.rounds(FIX, out='o', edges='e0')},
s0 AS (SELECT e.dst AS oid, list_sort(list(DISTINCT o.block)) AS ps FROM e0 e JOIN o{FIX} o ON o.oid = e.src GROUP BY e.dst),
s1 AS (SELECT e.dst AS oid, list_sort(list(DISTINCT o.block)) AS ps FROM e1 e JOIN o{FIX} o ON o.oid = e.src GROUP BY e.dst),
sk AS (SELECT DISTINCT dst AS oid FROM (SELECT dst FROM ins UNION ALL SELECT dst FROM del)),
af AS MATERIALIZED (SELECT sk.oid FROM sk LEFT JOIN s0 USING (oid) LEFT JOIN s1 USING (oid) WHERE s0.ps IS DISTINCT FROM s1.ps),
st AS MATERIALIZED (SELECT o.oid, CASE WHEN af.oid IS NULL THEN o.block ELSE -o.oid END AS block FROM o{FIX} o LEFT JOIN af ON af.oid = o.oid),
{S.rounds(FIX, edges='e1', start='st')}"""
register("split_only_full", lambda s, d: C.canonical(full_after(s, d, "+-", "split_only")[1]), f"{SPLIT_ONLY} SELECT oid, block FROM l{FIX}")


def q_split_phase(s, d):
    g, up, scratch = setup(s, d, coarse, "+-")
    start = C.build_full(g, scratch).assign
    state = FU.FullState.open(g, start, scratch)
    net = state.normalise(up)
    alone = state.affected(state.edges.change(net.select("src", "dst", "kind", (F.col("op") == "-").alias("gone"))), net)
    return C.canonical(FU.split_phase(scratch.save(U.apply_net(g, net).edges, "after"), start, alone.select("oid"), scratch)[0])


def q_merge_phase(s, d):
    """The identity summary of a small acyclic part, merged from everywhere, is the minimum."""
    scratch = Scratch(s, "merge")
    g = graphs.corpus(s, d)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    start = scratch.save(C.identity_summary(g), "identity")
    return C.canonical(FU.merge_phase(g.edges, start, start.select("block"), scratch)[0])


def q_merge_self_aware(s, d):
    scratch = Scratch(s, "self")
    g = graphs.neighbour(s, d, 1)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    start = scratch.save(C.identity_summary(g), "identity")
    return C.canonical(FU.merge_phase(g.edges, start, start.select("block"), scratch, self_aware=True)[0])


def q_merge_step(s, d):
    """One merge step over all blocks of the split-only state."""
    g, assign, _, scratch = full_after(s, d, "+-", "split_only")
    blocks, pairs = FU.block_graph(g.edges, assign)
    step = FU.mergeable_groups(blocks, pairs).select("block", "name")
    return C.canonical(assign.join(step, "block", "left").select("oid", F.coalesce("name", "block").alias("block")))


register("split_phase", q_split_phase, f"{SPLIT_ONLY} SELECT oid, block FROM l{FIX}")
register("merge_phase", q_merge_phase, f"WITH {S.corpus()}, {S.rounds(FIX)} SELECT oid, block FROM l{FIX}")
register("merge_self_aware", q_merge_self_aware)
register("merge_step", q_merge_step, f"{SPLIT_ONLY}, pp AS (SELECT e.dst AS oid, list_sort(list(DISTINCT l.block)) AS ps FROM e1 e JOIN l{FIX} l ON l.oid = e.src GROUP BY e.dst) SELECT l.oid, min(l.oid) OVER (PARTITION BY l.label, pp.ps) AS block FROM l{FIX} l LEFT JOIN pp USING (oid)")


def q_normalise(s, d):
    """Ranked draws, each twice and the deletes undone at once: only the inserts are left."""
    g, up, _ = setup(s, d, coarse, "+-")
    undo = up.where("op = '-'").select((F.col("seq") + 1000).alias("seq"), F.lit("+").alias("op"), "src", "dst", "kind")
    return U.normalise(g.edges, up.unionByName(up.withColumn("seq", F.col("seq") + 500)).unionByName(undo))


register("normalise_updates", q_normalise, f"WITH {COARSE}, {updated('+')} SELECT '+' AS op, src, dst, kind FROM ins")


def medium1(s, d):
    return graphs.trade(s, d, 1.0, "medium")


def layered_after(s, d, k, ops, mode="content", n=PAIRS):
    g, up, scratch = setup(s, d, medium1, ops, n)
    start = C.build_layered(g, k, scratch)
    return g, start, *LA.maintain_layered(g, start, up, scratch, mode), scratch


for _k in range(2, 6):
    for _name, _ops in (("insert", "+"), ("delete", "-")):
        register(f"{_name}_k{_k}", lambda s, d, k=_k, o=_ops: C.canonical(layered_after(s, d, k, o)[3].top()), f"WITH {MEDIUM1}, {updated(_ops)}, {S.rounds(_k, edges='e1')} SELECT oid, block FROM l{_k}")
register("mixed_k3", lambda s, d: C.canonical(layered_after(s, d, 3, "+-")[3].top()), f"WITH {MEDIUM1}, {updated('+-')}, {S.rounds(3, edges='e1')} SELECT oid, block FROM l3")
for _k in range(2, 6):
    register(f"mixed_k{_k}_phases", lambda s, d, k=_k: C.canonical(layered_after(s, d, k, "+-", "phases")[3].top()), f"WITH {MEDIUM1}, {updated('+-')}, {S.rounds(_k, edges='e1')} SELECT oid, block FROM l{_k}")


def tracked_after(s, d, k, ops, track):
    """The state after a batch of ranked draws, with one table kept up beside it."""
    g, up, scratch = setup(s, d, medium1, ops)
    state = LA.LayeredState.open(g, C.build_layered(g, k, scratch, keep_intra=True), scratch, (track,))
    return state.apply(state.normalise(up))


def q_phase_counts(s, d):
    """Blocks per level before and after the phases; between them there are at least as many."""
    g, up, scratch = setup(s, d, medium1, "+-")
    state = LA.LayeredState.open(g, C.build_layered(g, 3, scratch), scratch, extents=True)
    counts = state.phases(state.normalise(up))[1]
    return counts.select("level", "before", (F.col("split") >= F.greatest("before", "after")).alias("grows_between"), "after")


register("layered_phase_counts", q_phase_counts, f"""WITH {MEDIUM1}, {updated('+-')}, {S.rounds(3, out='o', edges='e0')}, {S.rounds(3, edges='e1')}
""" + " UNION ALL ".join(f"(SELECT {i} AS level, (SELECT count(DISTINCT block) FROM o{i}) AS before, true AS grows_between, (SELECT count(DISTINCT block) FROM l{i}) AS after)" for i in range(1, 4)))


def q_tree_after(s, d, ops):
    """Members per tree edge after a batch, kept up by deltas, under canonical names."""
    state = tracked_after(s, d, 3, ops, "tree")
    tree, after = state.tracked["tree"].frame(), state.summary()
    names = None
    for i in range(4):
        n = after.levels.groupBy(F.col(f"c{i}").alias("b")).agg(F.min("oid").alias("name")).select(F.lit(i).alias("lv"), "b", "name")
        names = n if names is None else names.unionByName(n)
    own = names.select(F.col("lv").alias("level"), F.col("b").alias("block"), F.col("name").alias("own"))
    up = names.select((F.col("lv") + 1).alias("level"), F.col("b").alias("parent_block"), F.col("name").alias("above"))
    rows = tree.join(own, ["level", "block"]).join(up, ["level", "parent_block"])
    return rows.select(F.col("level").cast("int").alias("level"), F.col("own").alias("block"), F.col("above").alias("parent_block"), "members")


def q_edges_after(s, d, which):
    """Number and support of tracked summary edges per level after a batch."""
    kept = tracked_after(s, d, 2, "+-", which).tracked[which].frame()
    return kept.groupBy(F.col("level").cast("int").alias("level")).agg(F.count(F.lit(1)).alias("edges"), F.sum("support").alias("support"))


def edges_sql(levels: range, shift: int) -> str:
    """Distinct block pairs over ``e1`` per level, from level i to level i + shift."""
    one = lambda i: f"(SELECT {i} AS level, a.block AS p, b.block AS q, count(*) AS n FROM e1 e JOIN l{i} a ON a.oid = e.src JOIN l{i + shift} b ON b.oid = e.dst GROUP BY ALL)"
    return f"WITH {MEDIUM1}, {updated('+-')}, {S.rounds(2, edges='e1')}, x AS ({' UNION ALL '.join(map(one, levels))}) SELECT level, count(*) AS edges, sum(n)::BIGINT AS support FROM x GROUP BY level"


for _name, _ops in (("insert", "+"), ("delete", "-")):
    _tree = " UNION ALL ".join(f"(SELECT {i} AS level, a.block AS block, b.block AS parent_block, count(*) AS members FROM l{i} a JOIN l{i - 1} b USING (oid) GROUP BY ALL)" for i in range(1, 4))
    register(f"tree_after_{_name}", lambda s, d, o=_ops: q_tree_after(s, d, o), f"WITH {MEDIUM1}, {updated(_ops)}, {S.rounds(3, edges='e1')} {_tree}")
register("inter_after_updates", lambda s, d: q_edges_after(s, d, "inter"), edges_sql(range(2), 1))
register("intra_after_updates", lambda s, d: q_edges_after(s, d, "intra"), edges_sql(range(3), 0))


def rescanned(s, d, k, bisim="signature"):
    g, up, scratch = setup(s, d, medium1, "+", 1)
    start = scratch.save(C.build_layered(g, k, scratch).top(), "top")
    return BL.rescan(g, start, scratch.save(U.normalise(g.edges, up), "net"), k, scratch, bisim)[1]


def rescan_sql(k: int) -> str:
    hops = "r0 AS (SELECT dst AS oid FROM ins)" + "".join(f", r{i} AS (SELECT oid FROM r{i - 1} UNION SELECT e.dst FROM e1 e JOIN r{i - 1} r ON r.oid = e.src)" for i in range(1, k))
    return f"""WITH {MEDIUM1}, {updated('+', 1)}, {S.rounds(k, out='o', edges='e0')}, {S.rounds(k, edges='e1')}, {hops},
t AS (SELECT DISTINCT block FROM o{k} JOIN r{k - 1} USING (oid))
SELECT o.oid, min(o.oid) OVER (PARTITION BY o.block, CASE WHEN t.block IS NULL THEN -1 ELSE l.block END) AS block
FROM o{k} o JOIN l{k} l USING (oid) LEFT JOIN t ON t.block = o.block"""


for _k in range(2, 6):
    register(f"rescan_k{_k}", lambda s, d, k=_k: C.canonical(rescanned(s, d, k)), rescan_sql(_k))
register("rescan_unfold_k2", lambda s, d: C.canonical(rescanned(s, d, 2, "unfold")), rescan_sql(2))


def q_rebuild_via_summary(s, d):
    g, assign, _, scratch = full_after(s, d, "+-", "split_only")
    return C.canonical(BL.rebuild_full(g, scratch, assign, "summary"))


register("rebuild_via_summary", q_rebuild_via_summary, f"WITH {COARSE}, {updated('+-')}, {S.rounds(FIX, edges='e1')} SELECT oid, block FROM l{FIX}")


def parts(s, d, what):
    scratch = Scratch(s, "subgraph")
    g = coarse(s, d)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    c = graphs.KIND["customer"] * graphs.BASE
    roots = scratch.save(g.nodes.where((F.col("oid") > c) & (F.col("oid") < c + graphs.BASE) & ((F.col("oid") - c) % 50 == 7)).select("oid"), "roots")
    inside = FU.descendants(g.edges, roots, scratch)
    sub, cross = FU.cut(g, inside)
    sub = graphs.DataGraph(scratch.save(sub.nodes, "subnodes"), scratch.save(sub.edges, "subedges"))
    cross = scratch.save(cross, "cross")
    rest = graphs.DataGraph(scratch.save(g.nodes.join(inside, "oid", "left_anti"), "restnodes"), scratch.save(g.edges.join(inside.withColumnRenamed("oid", "src"), "src", "left_anti").join(inside.withColumnRenamed("oid", "dst"), "dst", "left_anti"), "restedges"))
    return g, rest, sub, cross, roots, scratch


def q_add(s, d, mode="split_merge"):
    g, rest, sub, cross, roots, scratch = parts(s, d, "add")
    start = C.build_full(rest, scratch).assign
    return C.canonical(FU.add_subgraph(rest, start, sub, cross, scratch, roots, mode)[1])


def q_delete(s, d, marker=None):
    g, _, _, _, roots, scratch = parts(s, d, "delete")
    return C.canonical(FU.delete_subgraph(g, C.build_full(g, scratch).assign, roots, scratch, marker=marker)[1])


INSIDE = f"""roots AS (SELECT oid FROM nodes WHERE oid > {S.B['customer']} AND oid < {S.B['customer']} + 1000000000000 AND (oid - {S.B['customer']}) % 50 = 7),
ins1 AS (SELECT dst AS oid FROM edges JOIN roots ON src = oid WHERE kind = 'tree'), ins2 AS (SELECT dst AS oid FROM edges JOIN ins1 ON src = oid WHERE kind = 'tree'),
inside AS MATERIALIZED (SELECT * FROM roots UNION SELECT * FROM ins1 UNION SELECT * FROM ins2),
n1 AS MATERIALIZED (SELECT * FROM nodes ANTI JOIN inside USING (oid)),
g1 AS MATERIALIZED (SELECT * FROM edges WHERE src NOT IN (SELECT oid FROM inside) AND dst NOT IN (SELECT oid FROM inside))"""
register("add_subgraph", q_add, f"WITH {COARSE}, {S.rounds(FIX)} SELECT oid, block FROM l{FIX}")
register("add_subgraph_rebuild", lambda s, d: q_add(s, d, "rebuild"), f"WITH {COARSE}, {S.rounds(FIX)} SELECT oid, block FROM l{FIX}")
register("add_subgraph_split_only", lambda s, d: q_add(s, d, "split_only"))
register("delete_subgraph_marker", lambda s, d: q_delete(s, d, graphs.BASE * 10**6), f"WITH {COARSE}, {INSIDE}, {S.rounds(FIX, nodes='n1', edges='g1')} SELECT oid, block FROM l{FIX}")
register("delete_subgraph", q_delete, f"WITH {COARSE}, {INSIDE}, {S.rounds(FIX, nodes='n1', edges='g1')} SELECT oid, block FROM l{FIX}")


def q_add_layered(s, d):
    g, rest, sub, cross, roots, scratch = parts(s, d, "add")
    return C.canonical(LA.add_subgraph_layered(rest, C.build_layered(rest, 3, scratch), sub, cross, scratch)[1].top())


register("add_subgraph_k3", q_add_layered, f"WITH {COARSE}, {S.rounds(3)} SELECT oid, block FROM l3")


def one_node(s, d):
    scratch = Scratch(s, "node")
    g = coarse(s, d)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    node = scratch.save(g.nodes.where(F.col("label") == "supplier").orderBy("oid").limit(1), "node")
    near = g.edges.join(node.select(F.col("oid").alias("src")), "src", "left_semi").unionByName(g.edges.join(node.select(F.col("oid").alias("dst")), "dst", "left_semi")).select("src", "dst", "kind")
    return g, node, scratch.save(near, "near"), scratch


def q_delete_node(s, d):
    g, node, _, scratch = one_node(s, d)
    return C.canonical(FU.delete_node(g, C.build_full(g, scratch).assign, node, scratch)[1])


def q_add_node(s, d):
    g, node, near, scratch = one_node(s, d)
    rest = graphs.DataGraph(g.nodes.join(node.select("oid"), "oid", "left_anti"), g.edges.join(near.select("src", "dst"), ["src", "dst"], "left_anti"))
    return C.canonical(FU.add_node(rest, C.build_full(rest, scratch).assign, node, near, scratch)[1])


register("add_node", q_add_node, f"WITH {COARSE}, {S.rounds(FIX)} SELECT oid, block FROM l{FIX}")
register("delete_node", q_delete_node, f"""WITH {COARSE}, dn AS (SELECT min(oid) AS oid FROM nodes WHERE label = 'supplier'), n1 AS MATERIALIZED (SELECT * FROM nodes ANTI JOIN dn USING (oid)),
g1 AS MATERIALIZED (SELECT * FROM edges WHERE src NOT IN (SELECT oid FROM dn) AND dst NOT IN (SELECT oid FROM dn)), {S.rounds(FIX, nodes='n1', edges='g1')} SELECT oid, block FROM l{FIX}""")


# Measures.
def q_quality(s, d):
    g, only, _, scratch = full_after(s, d, "+-", "split_only")
    return M.quality(only, C.build_full(g, scratch).assign)


register("quality", q_quality, f"""{SPLIT_ONLY}, {S.rounds(FIX, out='m', edges='e1')}
SELECT a AS blocks, b AS min_blocks, a / b - 1 AS quality FROM (SELECT count(DISTINCT block) AS a FROM l{FIX}), (SELECT count(DISTINCT block) AS b FROM m{FIX})""")


def q_split_merge_counts(s, d):
    _, _, reports, scratch = full_after(s, d, "+-", count=True)
    return s.createDataFrame([(r.before, r.split, r.after, r.splits, r.merges) for r in reports], "before long, split long, after long, splits long, merges long")


register("split_merge_counts", q_split_merge_counts, f"""{SPLIT_ONLY}, {S.rounds(FIX, out='m', edges='e1')}
SELECT a AS before, b AS split, c AS after, b - a AS splits, b - c AS merges FROM (SELECT count(DISTINCT block) AS a FROM o{FIX}), (SELECT count(DISTINCT block) AS b FROM l{FIX}), (SELECT count(DISTINCT block) AS c FROM m{FIX})""")


def q_size(s, d):
    g = graphs.trade(s, d, 1.0)
    return M.size_report(g, C.build_full(g, Scratch(s, "size")).assign)


register("size_report", q_size, f"WITH {S.trade(1.0)}, {S.rounds(10)} SELECT n AS nodes, b AS min_blocks, b / n AS share FROM (SELECT count(*) AS n FROM nodes), (SELECT count(DISTINCT block) AS b FROM l10)")


def q_minimality(s, d):
    """The split-only state tested for minimality."""
    g, only, _, scratch = full_after(s, d, "+-", "split_only")
    return M.mergeable(only, g.edges)


register("minimality_check", q_minimality, f"""{SPLIT_ONLY}, x AS (SELECT b.block, min(b.label) AS label, list_sort(list(DISTINCT a.block) FILTER (a.block IS NOT NULL)) AS ps
  FROM l{FIX} b LEFT JOIN e1 e ON e.dst = b.oid LEFT JOIN l{FIX} a ON a.oid = e.src GROUP BY b.block)
SELECT label, coalesce(len(ps), 0) AS n_parents, count(*) AS n FROM x GROUP BY label, ps HAVING count(*) > 1""")


def q_layered_minimality(s, d):
    """Rescanned levels on lower levels of the new graph: groups that the rescan left unmerged, none on maintained levels."""
    g, _, after_g, after, scratch = layered_after(s, d, 2, "+-")
    levels = after.levels.withColumn("c1", F.col("oid"))
    return M.mergeable_layered(C.LayeredSummary(2, scratch.save(levels, "identity")), after_g.edges)


register("layered_minimality", q_layered_minimality, f"""WITH {MEDIUM1}, {updated('+-')}, {S.rounds(2, edges='e1')},
p1 AS (SELECT e.dst AS oid, list_sort(list(DISTINCT l.block)) AS ps FROM e1 e JOIN l0 l ON l.oid = e.src GROUP BY e.dst),
x1 AS (SELECT count(*) AS c FROM nodes n LEFT JOIN p1 USING (oid) GROUP BY n.label, ps HAVING c > 1),
b2 AS (SELECT l.block, min(l.label) AS label, list_sort(list(DISTINCT e.src)) AS ps FROM l2 l LEFT JOIN e1 e ON e.dst = l.oid GROUP BY l.block),
x2 AS (SELECT count(*) AS c FROM b2 GROUP BY label, ps HAVING c > 1),
r AS (SELECT 1 AS level, count(*) AS n FROM x1 UNION ALL SELECT 2, count(*) FROM x2) SELECT level, n FROM r WHERE n > 0""")


def q_storage(s, d, extra=True):
    """All k from one build of the largest."""
    ks, scratch = range(2, 6), Scratch(s, "storage")
    g = graphs.trade(s, d, 1.0)
    g = graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges"))
    return s.createDataFrame(M.storage_series(g, C.build_layered(g, max(ks), scratch), scratch, ks, extra), "k int, standalone long, extra long, overhead double")


def storage_sql() -> str:
    intra = ", ".join(f"i{k} AS (SELECT count(*) AS c FROM (SELECT DISTINCT a.block, b.block AS b2 FROM edges e JOIN l{k} a ON a.oid = e.src JOIN l{k} b ON b.oid = e.dst))" for k in range(2, 6))
    inter = ", ".join(f"x{k} AS (SELECT count(*) AS c FROM (SELECT DISTINCT a.block, b.block AS b2 FROM edges e JOIN l{k} a ON a.oid = e.src JOIN l{k + 1} b ON b.oid = e.dst))" for k in range(5))
    size = ", ".join(f"z{k} AS (SELECT count(DISTINCT block) AS c FROM l{k})" for k in range(6))
    c = lambda t: f"(SELECT c FROM {t})"
    rows = []
    for k in range(2, 6):
        extra = " + ".join([c(f"z{i}") for i in range(k)] + [c(f"z{i}") for i in range(1, k + 1)] + [f"2 * {c(f'x{i}')}" for i in range(k)])
        rows.append(f"SELECT {k} AS k, 3 * (SELECT count(*) FROM nodes) + {c(f'z{k}')} + 2 * {c(f'i{k}')} AS standalone, {extra} AS extra")
    return f"WITH {S.trade(1.0)}, {S.rounds(5)}, {intra}, {inter}, {size} SELECT k, standalone, extra, extra / standalone AS overhead FROM ({' UNION ALL '.join(rows)})"


register("storage_overhead", q_storage, storage_sql())
register("storage_standalone", lambda s, d: q_storage(s, d, False).select("k", "standalone"), f"SELECT k, standalone FROM ({storage_sql()})")


def q_cyclicity(s, d):
    lines = graphs.read(s, d, "lineitem")
    return M.cyclicity(graphs.claims(lines, 0.2), graphs.claims(lines, 1.0))


_CLAIM = "SELECT DISTINCT l_suppkey, l_orderkey FROM lineitem WHERE l_returnflag = 'R'"
register("cyclicity", q_cyclicity, f"SELECT a AS kept, b AS possible, a / b AS cyclicity FROM (SELECT count(*) AS a FROM ({_CLAIM} AND (l_orderkey * 31 + l_suppkey * 17) % 100 < 20)), (SELECT count(*) AS b FROM ({_CLAIM}))")


def q_trigger(s, d):
    """Would the split-only state trigger a rebuild at 5 per cent?"""
    g, only, _, scratch = full_after(s, d, "+-", "split_only")
    g0, _, scratch0 = setup(s, d, coarse, "+-")
    base = C.build_full(g0, scratch0).blocks
    policy = BL.RebuildPolicy(0.05, base)
    n = C.block_count(only)
    return s.createDataFrame([(base, n, policy.due(n))], "base long, blocks long, due boolean")


register("rebuild_trigger", q_trigger, f"{SPLIT_ONLY} SELECT a AS base, b AS blocks, b > a * 1.05 AS due FROM (SELECT count(DISTINCT block) AS a FROM o{FIX}), (SELECT count(DISTINCT block) AS b FROM l{FIX})")
