"""Path queries on graphs and summaries."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import measures as M
from graphsum.operators import paths as P
from graphsum.plans import graph_sql as S
from graphsum.plans import maintain_queries as MQ
from graphsum.plans.registry import register
from graphsum.sources import graphs
from graphsum.sources.scratch import Scratch

ANCHORED, SHORT, LONG, CYCLIC, CHAIN, WILD = (
    "/ASIA/nation/supplier",
    "//order:F/line:R/part:PROMO",
    "/ASIA/nation/customer:BUILDING/order:O/line:N/supplier",
    "//supplier//line:R",
    "//user/assistant/user/assistant",
    "//page:en/*",
)


def path_sql(path: str, out: str = "m", nodes: str = "nodes", edges: str = "edges", root: str = "SELECT 0::BIGINT AS oid") -> str:
    """CTEs that end in ``<out>`` (oid): matches of a path over (oid, label) and (src, dst)."""
    p, ctes, last = P.parse_path(path), [], None
    for i, (axis, label) in enumerate(p.steps):
        ok = "" if label == "*" else f" AND n.label = '{label}'"
        name = f"{out}{i}"
        if last is None and axis == "any":
            ctes.append(f"{name} AS MATERIALIZED (SELECT n.oid FROM {nodes} n WHERE true{ok})")
        else:
            start = f"({root})" if last is None else last
            if axis == "any":
                ctes.append(f"{name}r AS (SELECT e.dst AS oid FROM {edges} e JOIN {start} x ON x.oid = e.src UNION SELECT e.dst FROM {name}r r JOIN {edges} e ON e.src = r.oid)")
                ctes.append(f"{name} AS MATERIALIZED (SELECT DISTINCT n.oid FROM {name}r r JOIN {nodes} n USING (oid) WHERE true{ok})")
            else:
                ctes.append(f"{name} AS MATERIALIZED (SELECT DISTINCT n.oid FROM {edges} e JOIN {start} x ON x.oid = e.src JOIN {nodes} n ON n.oid = e.dst WHERE true{ok})")
        last = name
    return ", ".join(ctes) + f", {out} AS (SELECT oid FROM {last})"


def _saved(s, build, *a):
    scratch = Scratch(s, "paths")
    g = build(s, *a)
    return graphs.DataGraph(scratch.save(g.nodes, "nodes"), scratch.save(g.edges, "edges")), scratch


GRAPH_PATHS = {
    "path_graph": (graphs.trade, S.trade(), LONG, 0.0),
    "path_graph_short": (graphs.trade, S.trade(0.2), SHORT, 0.2),
    "path_graph_cyclic": (graphs.trade, S.trade(1.0), CYCLIC, 1.0),
}
for _name, (_build, _sql, _path, _c) in GRAPH_PATHS.items():
    register(_name, lambda s, d, p=_path, c=_c: P.eval_path_graph((x := _saved(s, graphs.trade, d, c))[0], p, x[1]), f"WITH RECURSIVE {_sql}, {path_sql(_path)} SELECT oid FROM m")


def q_full(build, path):
    def run(s, d):
        g, scratch = _saved(s, build, d)
        return P.eval_path_summary(g, C.build_full(g, scratch).assign, path, scratch)

    return run


register("path_full_summary", q_full(graphs.trade, ANCHORED), f"WITH RECURSIVE {S.trade()}, {path_sql(ANCHORED)} SELECT oid FROM m")
register("path_full_chain", q_full(graphs.dialog, CHAIN), f"WITH RECURSIVE {S.dialog()}, {path_sql(CHAIN)} SELECT oid FROM m")
register("path_full_wildcard", q_full(graphs.web, WILD), f"WITH RECURSIVE {S.web()}, {path_sql(WILD)} SELECT oid FROM m")


MAINTAINED = "/region/nation/customer/order:F/line:N"


def q_maintained(s, d):
    """A path on the summary that a batch of updates left, without building anything."""
    g, up, scratch = MQ.setup(s, d, MQ.coarse, "+-")
    state = FU.FullState.open(g, C.build_full(g, scratch).assign, scratch)
    return P.PathIndex.of(state.apply(state.normalise(up))[0]).evaluate(MAINTAINED)


register("path_on_maintained", q_maintained, f"WITH RECURSIVE {MQ.COARSE}, {MQ.updated('+-')}, {path_sql(MAINTAINED, edges='e1')} SELECT oid FROM m")


def layered(s, d, path, k, c=0.0, **kw):
    g, scratch = _saved(s, graphs.trade, d, c)
    return P.eval_path_layered(g, C.build_layered(g, k, scratch, keep_intra=True), path, scratch, **kw)


K2 = f"""WITH RECURSIVE {S.trade()}, {S.rounds(2)}, bn AS MATERIALIZED (SELECT DISTINCT block AS oid, label FROM l2),
be AS MATERIALIZED (SELECT DISTINCT a.block AS src, b.block AS dst FROM edges e JOIN l2 a ON a.oid = e.src JOIN l2 b ON b.oid = e.dst),
{path_sql(LONG, out='q', nodes='bn', edges='be', root='SELECT block AS oid FROM l2 WHERE oid = 0')}"""
register("path_k2_raw", lambda s, d: layered(s, d, LONG, 2, validated=False), f"{K2} SELECT l2.oid FROM l2 JOIN q ON q.oid = l2.block")
register("path_k2_validated", lambda s, d: layered(s, d, LONG, 2), f"WITH RECURSIVE {S.trade()}, {path_sql(LONG)} SELECT oid FROM m")
register("path_on_level", lambda s, d: layered(s, d, SHORT, 4, 0.2, level="auto"), f"WITH RECURSIVE {S.trade(0.2)}, {path_sql(SHORT)} SELECT oid FROM m")


def q_selectivity(s, d):
    g, scratch = _saved(s, graphs.trade, d)
    return P.estimate_path_count(g, C.build_full(g, scratch).assign, ANCHORED, scratch)


register("path_selectivity", q_selectivity, f"WITH RECURSIVE {S.trade()}, {path_sql(ANCHORED)} SELECT count(*) AS estimate FROM m")


def q_errors(s, d):
    """Errors of the 2-summary, unvalidated, on the long path."""
    g, scratch = _saved(s, graphs.trade, d)
    answer = P.eval_path_layered(g, C.build_layered(g, 2, scratch), LONG, scratch, validated=False)
    return P.answer_errors(P.eval_path_graph(g, LONG, scratch), answer)


register("path_errors", q_errors, f"{K2}, {path_sql(LONG)}, a AS (SELECT l2.oid FROM l2 JOIN q ON q.oid = l2.block) SELECT (SELECT count(*) FROM m ANTI JOIN a USING (oid)) AS missing, (SELECT count(*) FROM a ANTI JOIN m USING (oid)) AS false_positives")


def q_precision(s, d):
    """The full summary is precise: no errors on any of the trade paths."""
    g, scratch = _saved(s, graphs.trade, d)
    full = scratch.save(C.build_full(g, scratch).assign, "full")
    out = None
    for p in (ANCHORED, SHORT, LONG):
        e = P.answer_errors(P.eval_path_graph(g, p, scratch), P.eval_path_summary(g, full, p, scratch)).select(F.lit(p).alias("path"), "missing", "false_positives")
        out = e if out is None else out.unionByName(e)
    return out


register("path_precision", q_precision, " UNION ALL ".join(f"SELECT '{p}' AS path, 0 AS missing, 0 AS false_positives" for p in (ANCHORED, SHORT, LONG)))


def q_descendants(s, d):
    g, scratch = _saved(s, graphs.trade, d)
    asia = g.nodes.where("label = 'ASIA'").select("oid")
    return FU.descendants(g.edges, asia, scratch, None)


register("descendants", q_descendants, f"WITH RECURSIVE {S.trade()}, r AS (SELECT oid FROM nodes WHERE label = 'ASIA' UNION SELECT e.dst FROM r JOIN edges e ON e.src = r.oid) SELECT oid FROM r")


#: The engine's limits on recursion (100 levels, a million rows), lifted while the recursive query runs.
NO_LIMITS = {"spark.sql.cteRecursionLevelLimit": "-1", "spark.sql.cteRecursionRowLimit": "-1"}


def q_descendants_sql(s, d):
    """The same closure as recursive SQL over temporary views; the graph without claims is acyclic, so it ends by itself, and each node is
    reached once for each of its paths. The result is written while the engine's limits on recursion are lifted, then they are put back."""
    g, scratch = _saved(s, graphs.trade, d)
    g.nodes.createOrReplaceTempView("gs_nodes")
    g.edges.createOrReplaceTempView("gs_edges")
    before = {k: s.conf.get(k) for k in NO_LIMITS}
    for k, v in NO_LIMITS.items():
        s.conf.set(k, v)
    try:
        return scratch.save(s.sql("""WITH RECURSIVE r(oid, depth) AS (
      SELECT oid, 0 FROM gs_nodes WHERE label = 'ASIA' UNION ALL
      SELECT e.dst, r.depth + 1 FROM r JOIN gs_edges e ON e.src = r.oid ) SELECT oid, min(depth) AS depth FROM r GROUP BY oid"""), "descendants")
    finally:
        for k, v in before.items():
            s.conf.set(k, v)


register("descendants_recursive_sql", q_descendants_sql, f"WITH RECURSIVE {S.trade()}, r AS (SELECT oid, 0 AS depth FROM nodes WHERE label = 'ASIA' UNION ALL SELECT e.dst, r.depth + 1 FROM r JOIN edges e ON e.src = r.oid) SELECT oid, min(depth) AS depth FROM r GROUP BY oid")
