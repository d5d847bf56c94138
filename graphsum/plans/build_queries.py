"""Queries over built summaries: graphs, levels, full summaries, tree, edges, stability."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.plans import graph_sql as S
from graphsum.plans.registry import register
from graphsum.sources import graphs
from graphsum.sources.scratch import Scratch

GRAPHS = {
    "trade": (lambda s, d: graphs.trade(s, d, 1.0), S.trade(1.0)),
    "dialog": (graphs.dialog, S.dialog()),
    "corpus": (graphs.corpus, S.corpus()),
    "activity": (graphs.activity, S.activity()),
}
for _name, (_build, _sql) in GRAPHS.items():
    register(f"{_name}_edges", lambda s, d, b=_build: b(s, d).edges.select("src", "dst", "kind"), f"WITH {_sql} SELECT src, dst, kind FROM edges")
register("trade_nodes", lambda s, d: graphs.trade(s, d).nodes, f"WITH {S.trade()} SELECT oid, label FROM nodes")
register("web_links", lambda s, d: graphs.web(s, d, True).edges.select("src", "dst", "kind"), f"WITH {S.web(True)} SELECT src, dst, kind FROM edges")
register("neighbour_edges", lambda s, d: graphs.neighbour(s, d, 2).edges, f"WITH {S.neighbour(2)} SELECT src, dst, kind FROM edges")
register("cyclic_choice", lambda s, d: graphs.with_cyclicity(graphs.trade(s, d, 1.0), 0.2).edges.where("kind = 'ref'").select("src", "dst"), f"WITH {S.trade(0.2)} SELECT src, dst FROM edges WHERE kind = 'ref'")

MEDIUM = S.trade(0.2, "medium")


def wide(what):
    """Summaries with 128-bit ids, every level checked for false merges."""
    return lambda s, d: C.canonical(what(graphs.dialog(s, d), Scratch(s, "wide")))


register("ksummary_wide_k3", wide(lambda g, scratch: C.build_layered(g, 3, scratch, wide=True, verify=True).top()), f"WITH {S.dialog()}, {S.rounds(3)} SELECT oid, block FROM l3")
register("full_wide", wide(lambda g, scratch: C.build_full(g, scratch, wide=True, verify=True).assign), f"WITH {S.dialog()}, {S.rounds(40)} SELECT oid, block FROM l40")


def medium(s, d):
    return graphs.trade(s, d, 0.2, "medium")


def layered(s, d, k, **kw):
    g, scratch = medium(s, d), Scratch(s, "layered")
    return g, C.build_layered(g, k, scratch, **kw), scratch


register("level0", lambda s, d: C.canonical(C.label_partition(medium(s, d))), f"WITH {MEDIUM}, {S.rounds(0)} SELECT oid, block FROM l0")
for _k in range(1, 6):
    register(f"ksummary_k{_k}", lambda s, d, k=_k: C.canonical(layered(s, d, k)[1].top()), f"WITH {MEDIUM}, {S.rounds(_k)} SELECT oid, block FROM l{_k}")

FULL_ROUNDS = 10
FULLS = {
    "c0": (lambda s, d: graphs.trade(s, d, 0.0), S.trade(0.0)),
    "c02": (lambda s, d: graphs.trade(s, d, 0.2), S.trade(0.2)),
    "c05": (lambda s, d: graphs.trade(s, d, 0.5), S.trade(0.5)),
    "c1": (lambda s, d: graphs.trade(s, d, 1.0), S.trade(1.0)),
}
FULLS = {f"full_trade_{k}": v for k, v in FULLS.items()} | {
    "full_dialog": (graphs.dialog, S.dialog()),
    "full_corpus": (graphs.corpus, S.corpus()),
    "full_web": (lambda s, d: graphs.web(s, d, True), S.web(True)),
}
for _name, (_build, _sql) in FULLS.items():
    register(_name, lambda s, d, b=_build: C.canonical(C.build_full(b(s, d), Scratch(s, "full")).assign), f"WITH {_sql}, {S.rounds(FULL_ROUNDS)} SELECT oid, block FROM l{FULL_ROUNDS}")
register("full_topological", lambda s, d: C.canonical(C.build_topological(graphs.trade(s, d), Scratch(s, "topological")).assign), f"WITH {S.trade()}, {S.rounds(FULL_ROUNDS)} SELECT oid, block FROM l{FULL_ROUNDS}")
register("identity_summary", lambda s, d: C.identity_summary(medium(s, d)).select("oid", "block"), f"WITH {MEDIUM} SELECT oid, oid AS block FROM nodes")


def _named(s, d, k):
    """Canonical levels: oid, label, c0..ck with smallest oids."""
    g, l, scratch = layered(s, d, k)
    levels = g.nodes.select("oid", "label")
    for i in range(k + 1):
        levels = levels.join(C.canonical(l.level(i)).withColumnRenamed("block", f"c{i}"), "oid")
    return g, C.LayeredSummary(k, scratch.save(levels, "named"))


def q_summary_edges(s, d):
    g, l = _named(s, d, 3)
    return C.summary_edges(g.edges, l.top())


def q_intra(s, d):
    g, l = _named(s, d, 3)
    return C.intra_edges(g, l, (0, 1, 2, 3))


def q_inter(s, d):
    g, l = _named(s, d, 3)
    return C.inter_edges(g, l)


def q_tree(s, d):
    return C.refinement_tree(_named(s, d, 3)[1])


def q_extent(s, d):
    _, l = _named(s, d, 3)
    return C.extent_at_level(l.top(), C.refinement_tree(l), 3, 2)


L3 = f"WITH {MEDIUM}, {S.rounds(3)}"
register("summary_edges", q_summary_edges, f"{L3} SELECT a.block AS isrc, b.block AS idst, count(*) AS support FROM edges e JOIN l3 a ON a.oid = e.src JOIN l3 b ON b.oid = e.dst GROUP BY ALL")
register("intra_edges", q_intra, f"{L3} " + " UNION ALL ".join(f"(SELECT {i} AS level, a.block AS isrc, b.block AS idst, count(*) AS support FROM edges e JOIN l{i} a ON a.oid = e.src JOIN l{i} b ON b.oid = e.dst GROUP BY ALL)" for i in range(4)))
register("inter_edges", q_inter, f"{L3} " + " UNION ALL ".join(f"(SELECT {i} AS level, a.block AS isrc, b.block AS idst, count(*) AS support FROM edges e JOIN l{i} a ON a.oid = e.src JOIN l{i + 1} b ON b.oid = e.dst GROUP BY ALL)" for i in range(3)))
register("refinement_tree", q_tree, f"{L3} " + " UNION ALL ".join(f"(SELECT DISTINCT {i} AS level, a.block AS block, b.block AS parent_block FROM l{i} a JOIN l{i - 1} b USING (oid))" for i in range(1, 4)))
register("extent_at_level2", q_extent, f"{L3} SELECT oid, block FROM l2")


def q_stability(s, d):
    """Level 1 tested against itself: it is not stable."""
    g, l = _named(s, d, 1)
    return C.unstable_pairs(g.edges, l.top(), l.top())


L1 = f"WITH {MEDIUM}, {S.rounds(1)}"
register("stability_violations", q_stability, f"""{L1}, h AS (SELECT DISTINCT e.dst, a.block AS parent FROM edges e JOIN l1 a ON a.oid = e.src),
x AS (SELECT b.block, h.parent, count(*) AS hit FROM h JOIN l1 b ON b.oid = h.dst GROUP BY ALL), z AS (SELECT block, count(*) AS size FROM l1 GROUP BY block)
SELECT block, parent, hit, size FROM x JOIN z USING (block) WHERE hit < size""")


def q_split(s, d):
    """Blocks of level 0 split by the successors of the suppliers."""
    g = medium(s, d)
    return C.split_by_successors(g.edges, C.canonical(C.label_partition(g)), g.nodes.where("label = 'supplier'").select("oid"))


register("split_by_successors", q_split, f"""WITH {MEDIUM}, {S.rounds(0)}, h AS (SELECT DISTINCT e.dst FROM edges e JOIN nodes n ON n.oid = e.src WHERE n.label = 'supplier')
SELECT oid, block, h.dst IS NOT NULL AS inside FROM l0 LEFT JOIN h ON h.dst = oid""")


def q_three_way(s, d):
    """The lines of returned goods against all other lines."""
    g = medium(s, d)
    return C.three_way_split(g.edges, C.canonical(C.label_partition(g)), g.nodes.where("label = 'line:R'").select("oid"), g.nodes.where("label in ('line:A', 'line:N')").select("oid"))


register("three_way_split", q_three_way, f"""WITH {MEDIUM}, {S.rounds(0)}, h AS (
  SELECT e.dst, max(CASE WHEN n.label = 'line:R' THEN 1 ELSE 0 END) AS p, max(CASE WHEN n.label IN ('line:A', 'line:N') THEN 1 ELSE 0 END) AS r
  FROM edges e JOIN nodes n ON n.oid = e.src WHERE n.label LIKE 'line:%' GROUP BY e.dst)
SELECT oid, block, CASE WHEN coalesce(p, 0) = 0 THEN 0 ELSE 1 + r END AS side FROM l0 LEFT JOIN h ON h.dst = oid""")


def q_refinement(s, d):
    """Level 1 tested as a refinement of level 2: it is not one."""
    _, l = _named(s, d, 2)
    return C.refinement_violations(l.level(1), l.level(2))


register("refinement_check", q_refinement, f"WITH {MEDIUM}, {S.rounds(2)} SELECT a.block, count(DISTINCT b.block) AS n FROM l1 a JOIN l2 b USING (oid) GROUP BY a.block HAVING n > 1")
