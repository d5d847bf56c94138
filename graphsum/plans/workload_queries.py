"""Experiment workloads at a size that a query may take; ``bench.py`` runs them larger.

Draws are ranked, so the graph after every batch is plain SQL and so is its minimum. ``minimal`` says whether split+merge is at the minimum (null for other methods), ``sound`` that no
method is below it.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import measures as M
from graphsum.operators import workloads as W
from graphsum.plans import graph_sql as S
from graphsum.plans import maintain_queries as MQ
from graphsum.plans.registry import register
from graphsum.sources import graphs
from graphsum.sources.scratch import Scratch

STEPS, BATCH = 2, 20
PAIRS = STEPS * BATCH // 2


def _steps(s, log):
    is_sm = F.col("algo").startswith("split_merge") | F.col("algo").startswith("add/split_merge")
    return log.frame(s).select("algo", "step", "updates", "min_blocks", F.when(is_sm, F.col("blocks") == F.col("min_blocks")).alias("minimal"), (F.col("blocks") >= F.col("min_blocks")).alias("sound"))


def steps_sql(graph: str, rounds: int, algos: dict[str, bool]) -> str:
    """Rows of ``_steps`` when the methods marked true are at the minimum at every step."""
    ctes, rows = [f"WITH {graph}, {MQ.updated('+-', 0)}"], []
    for t in range(1, STEPS + 1):
        n = t * BATCH // 2
        ctes.append(f"""ins{t} AS MATERIALIZED (SELECT src, dst, kind FROM pool ORDER BY {MQ._h(2)}, src, dst LIMIT {n}),
del{t} AS MATERIALIZED (SELECT src, dst, kind FROM e0 WHERE kind = 'ref' ORDER BY {MQ._h(3)}, src, dst LIMIT {n}),
g{t} AS MATERIALIZED (SELECT * FROM e0 ANTI JOIN del{t} USING (src, dst) UNION ALL SELECT * FROM ins{t}), {S.rounds(rounds, out=f'r{t}_', edges=f'g{t}')}""")
        for algo, minimal in algos.items():
            rows.append(f"(SELECT '{algo}' AS algo, {t - 1} AS step, {BATCH} AS updates, (SELECT count(DISTINCT block) FROM r{t}_{rounds}) AS min_blocks, {'true' if minimal else 'CAST(NULL AS BOOLEAN)'} AS minimal, true AS sound)")
    return ", ".join(ctes) + " " + " UNION ALL ".join(rows)


def _mixed(c, labels):
    return lambda s, d: _steps(s, W.mixed_updates(s, graphs.trade(s, d, c, labels), PAIRS, BATCH, cycles=c > 0))


MIXED = {f"split_merge/batch={BATCH}": True, f"split_only/batch={BATCH}": False}
# Acyclic: split+merge is the minimum. With cycles it is minimal and not always the minimum, so these runs fuse on cycles too.
# Uniform draws show split+merge without that; they have no SQL, rows only.
register("workload_mixed_uniform", lambda s, d: _steps(s, W.mixed_updates(s, graphs.neighbour(s, d, 2), PAIRS, BATCH, draw="uniform")))
NEAR = 24  # rounds that settle the graphs of nearest vectors
for _name, _c, _labels in (("c0", 0.0, "coarse"), ("c02", 0.2, "medium"), ("c05", 0.5, "medium"), ("c1", 1.0, "medium")):
    register(f"workload_mixed_{_name}", _mixed(_c, _labels), steps_sql(S.trade(_c, _labels), 12, MIXED))
register("workload_mixed_movies", lambda s, d: _steps(s, W.mixed_updates(s, graphs.neighbour(s, d, 1), PAIRS, BATCH, cycles=True)), steps_sql(S.neighbour(1), NEAR, MIXED))
register("workload_mixed_movies2", lambda s, d: _steps(s, W.mixed_updates(s, graphs.neighbour(s, d, 2), PAIRS, BATCH, cycles=True)), steps_sql(S.neighbour(2), NEAR, MIXED))
register("workload_mixed_web", lambda s, d: _steps(s, W.mixed_updates(s, graphs.web(s, d, True), PAIRS, BATCH, cycles=True)), steps_sql(S.web(True), 12, MIXED))
for _k in range(2, 6):
    _algos = {f"split_merge/k={_k}/batch={BATCH}": True, f"rescan/k={_k}/batch={BATCH}": False}
    register(f"workload_layered_k{_k}", lambda s, d, k=_k: _steps(s, W.layered_updates(s, graphs.trade(s, d, 1.0, "medium"), (k,), PAIRS, BATCH)), steps_sql(S.trade(1.0, "medium"), _k, _algos))
    register(f"workload_layered_movies_k{_k}", lambda s, d, k=_k: _steps(s, W.layered_updates(s, graphs.neighbour(s, d, 1), (k,), PAIRS, BATCH)), steps_sql(S.neighbour(1), _k, _algos))

# Measures of runs: their values are times, or depend on triggers; rows only.
register("time_per_update", lambda s, d: M.time_per_update(W.mixed_updates(s, graphs.web(s, d, True), PAIRS, BATCH, measure_every=100).frame(s)))
register("rebuild_gaps", lambda s, d: M.rebuild_gaps(W.layered_updates(s, graphs.neighbour(s, d, 1), (2, 3), 40, 8).frame(s)))
register("quality_series", lambda s, d: M.quality_series(W.mixed_updates(s, graphs.neighbour(s, d, 1), 40, 20, threshold=None).frame(s)))

SUBGRAPHS = 4


def q_subgraphs(s, d):
    """Customer subtrees taken out and added back one by one; the last step of each method."""
    g = graphs.trade(s, d, 0.0, "coarse")
    c = graphs.KIND["customer"] * graphs.BASE
    roots = g.nodes.where((F.col("oid") > c) & (F.col("oid") < c + graphs.BASE)).select("oid")
    return _steps(s, W.subgraph_additions(s, g, roots, SUBGRAPHS, measure_every=SUBGRAPHS)).where(F.col("step") == SUBGRAPHS - 1)


register("workload_subgraphs", q_subgraphs, f"""WITH {S.trade(0.0, 'coarse')}, {S.rounds(MQ.FIX)}, n AS (SELECT count(DISTINCT block) AS c FROM l{MQ.FIX})
""" + " UNION ALL ".join(f"(SELECT 'add/{m}' AS algo, {SUBGRAPHS - 1} AS step, 1 AS updates, c AS min_blocks, {minimal} AS minimal, true AS sound FROM n)" for m, minimal in (("split_merge", "true"), ("split_only", "CAST(NULL AS BOOLEAN)"), ("rebuild", "CAST(NULL AS BOOLEAN)"))))


def q_twins(s, d):
    """Before, between the phases and after, for twin chains of 12 nodes."""
    scratch = Scratch(s, "twins")
    g, up = W.twin_subtrees(s, 12)
    start = C.build_full(g, scratch).assign
    r = FU.maintain_full(g, start, up, scratch)[2][0]
    return s.createDataFrame([(r.before, r.split, r.after)], "before long, split long, after long")


register("workload_twin_subtrees", q_twins, "SELECT 26 AS before, 38 AS split, 26 AS after")


def snowball_sql(size: int, rounds: int = 8) -> str:
    """Rounds past the wanted size add nothing."""
    ctes = [f"WITH {S.trade()}, hop AS MATERIALIZED (SELECT src, dst FROM edges UNION ALL SELECT dst, src FROM edges), h0 AS (SELECT {S.B['part']} + 1 AS oid)"]
    for i in range(1, rounds + 1):
        ctes.append(f"""m{i} AS (SELECT DISTINCT dst AS oid FROM hop SEMI JOIN h{i - 1} ON src = oid WHERE dst <> 0 AND dst NOT IN (SELECT oid FROM h{i - 1})),
h{i} AS MATERIALIZED (SELECT oid FROM h{i - 1} UNION ALL SELECT oid FROM (SELECT oid, row_number() OVER (ORDER BY oid) AS r FROM m{i}) WHERE r <= {size} - (SELECT count(*) FROM h{i - 1}))""")
    return ", ".join(ctes) + f" SELECT oid, label FROM nodes WHERE oid = 0 OR oid IN (SELECT oid FROM h{rounds})"


register("workload_snowball", lambda s, d: graphs.snowball(graphs.trade(s, d), s.range(1).select((F.lit(5 * graphs.BASE) + F.col("id") + 1).alias("oid")), 500, Scratch(s, "snowball")).nodes, snowball_sql(500))
register("availability", lambda s, d: W.availability(s, graphs.dialog(s, d), 2))
