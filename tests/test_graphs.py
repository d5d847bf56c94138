"""Worked examples, invariants and random graphs against plain-Python refinement."""

import random

import pytest
from brute import minimal, partition, stable
from pyspark.sql import functions as F

from graphsum.operators import baselines as BL
from graphsum.operators import construct as C
from graphsum.operators import full as FU
from graphsum.operators import layered as LA
from graphsum.operators import measures as M
from graphsum.operators import paths as P
from graphsum.operators import updates as U
from graphsum.operators import workloads as W
from graphsum.sources import graphs
from graphsum.sources.graphs import DataGraph
from graphsum.sources.scratch import Scratch


def graph(spark, nodes, edges):
    return DataGraph(
        spark.createDataFrame(list(nodes.items()), "oid long, label string"),
        spark.createDataFrame([(u, v, "tree") for u, v in edges], "src long, dst long, kind string"),
    )


def ops(spark, updates):
    return spark.createDataFrame([(i, o, u, v, "tree") for i, (o, u, v) in enumerate(updates)], "seq long, op string, src long, dst long, kind string")


def as_dict(df):
    return {r["oid"]: r["block"] for r in C.canonical(df).collect()}


def groups(block):
    out = {}
    for v, b in block.items():
        out.setdefault(b, set()).add(v)
    return {frozenset(x) for x in out.values()}


def maintained(spark, nodes, edges, updates, start=None, **kw):
    s = Scratch(spark, "test")
    g = graph(spark, nodes, edges)
    first = C.build_full(g, s).assign if start is None else spark.createDataFrame([(v, nodes[v], b) for v, b in start.items()], "oid long, label string, block long")
    return FU.maintain_full(g, first, ops(spark, updates), s, **kw)


INSERTION = ({1: "ROOT", 2: "a", 3: "b", 4: "b", 5: "b", 6: "c", 7: "c", 8: "c"}, [(1, 2), (1, 3), (1, 4), (1, 5), (2, 5), (3, 6), (4, 7), (5, 8)])


def test_worked_insertion(spark):
    _, out, reports = maintained(spark, *INSERTION, [("+", 2, 4)], count=True)
    assert groups(as_dict(out)) >= {frozenset({3}), frozenset({4, 5}), frozenset({6}), frozenset({7, 8})}
    assert (reports[0].splits, reports[0].merges) == (2, 2)


def test_non_unique_minimal(spark):
    nodes, edges = {0: "ROOT", 1: "a", 2: "a", 3: "b", 4: "b"}, [(0, 1), (0, 2), (1, 3), (2, 4), (3, 1)]
    g, out, _ = maintained(spark, nodes, edges, [("+", 4, 2)])
    assert len(groups(as_dict(out))) == 5
    least = C.build_full(g, Scratch(spark, "test")).assign
    assert M.quality(out, least).first()["quality"] == pytest.approx(2 / 3)


def test_deletion_of_the_only_own_parent(spark):
    _, out, _ = maintained(spark, {0: "ROOT", 1: "u", 2: "u", 3: "v", 4: "v"}, [(0, 1), (0, 2), (1, 3), (2, 4)], [("-", 1, 3)])
    assert {frozenset({3}), frozenset({4})} <= groups(as_dict(out))


def test_orphans_merge(spark):
    _, out, _ = maintained(spark, {0: "ROOT", 1: "a", 2: "a", 3: "x", 4: "y"}, [(0, 3), (0, 4), (3, 1), (4, 2)], [("-", 3, 1), ("-", 4, 2)])
    assert frozenset({1, 2}) in groups(as_dict(out))


def test_self_pointing_blocks(spark):
    nodes, edges = {0: "ROOT", 1: "a", 2: "a"}, [(0, 1), (0, 2), (1, 2)]
    _, out, _ = maintained(spark, nodes, edges, [("+", 2, 1)])
    assert groups(as_dict(out)) == {frozenset({0}), frozenset({1}), frozenset({2})}
    _, out, _ = maintained(spark, nodes, edges, [("+", 2, 1)], self_aware=True)
    assert frozenset({1, 2}) in groups(as_dict(out))


def test_intermediate_growth(spark):
    g, up = W.twin_subtrees(spark, 5)
    s = Scratch(spark, "test")
    r = FU.maintain_full(g, C.build_full(g, s).assign, up, s, count=True)[2][0]
    assert (r.before, r.split, r.after) == (12, 17, 12)


def test_updates_without_effect(spark):
    _, out, _ = maintained(spark, *INSERTION, [("+", 1, 2), ("-", 6, 7), ("+", 2, 3), ("-", 2, 3)])
    assert as_dict(out) == partition(*INSERTION)


def random_graph(rnd, n, acyclic):
    nodes = {0: "ROOT"} | {i: rnd.choice("abc") for i in range(1, n)}
    edges = {(rnd.randrange(i), i) for i in range(1, n)}
    while len(edges) < int(1.6 * n):
        u, v = rnd.randrange(n), rnd.randrange(1, n)
        if u != v and (not acyclic or u < v):
            edges.add((u, v))
    return nodes, sorted(edges)


def random_updates(rnd, nodes, edges, k, acyclic):
    have, out = set(edges), []
    for _ in range(k):
        if rnd.random() < 0.5 and have:
            e = rnd.choice(sorted(have))
            have.discard(e)
            out.append(("-", *e))
        else:
            u, v = rnd.randrange(len(nodes)), rnd.randrange(1, len(nodes))
            if u != v and (not acyclic or u < v):
                have.add((u, v))
                out.append(("+", u, v))
    return out, sorted(have)


@pytest.mark.parametrize("seed", [1, 2])
def test_acyclic_batches_are_minimum(spark, seed):
    rnd = random.Random(seed)
    nodes, edges = random_graph(rnd, 24, True)
    ups, after = random_updates(rnd, nodes, edges, 6, True)
    _, out, _ = maintained(spark, nodes, edges, ups)
    assert as_dict(out) == partition(nodes, after)


@pytest.mark.parametrize("seed", [3, 4])
def test_cyclic_batches_are_stable_and_minimal(spark, seed):
    rnd = random.Random(seed)
    nodes, edges = random_graph(rnd, 24, False)
    ups, after = random_updates(rnd, nodes, edges, 6, False)
    _, out, _ = maintained(spark, nodes, edges, ups)
    block = as_dict(out)
    assert stable(nodes, after, block) and minimal(nodes, after, block)
    least = partition(nodes, after)
    assert all(least[v] == least[block[v]] for v in nodes)  # it refines the minimum


def test_split_only_is_stable_and_not_smaller(spark):
    rnd = random.Random(5)
    nodes, edges = random_graph(rnd, 24, False)
    ups, after = random_updates(rnd, nodes, edges, 6, False)
    _, only, _ = maintained(spark, nodes, edges, ups, mode="split_only")
    _, both, _ = maintained(spark, nodes, edges, ups)
    assert stable(nodes, after, as_dict(only)) and len(groups(as_dict(only))) >= len(groups(as_dict(both)))


@pytest.mark.parametrize("k", [1, 3])
def test_layered_any_graph(spark, k):
    rnd = random.Random(6)
    nodes, edges = random_graph(rnd, 24, False)
    ups, after = random_updates(rnd, nodes, edges, 6, False)
    for mode in ("content", "phases"):
        s = Scratch(spark, "test")
        g = graph(spark, nodes, edges)
        _, out = LA.maintain_layered(g, C.build_layered(g, k, s), ops(spark, ups), s, mode)
        for i in range(k + 1):
            assert as_dict(out.level(i)) == partition(nodes, after, i)


def test_insert_then_delete_restores(spark):
    s, g = Scratch(spark, "test"), graph(spark, *INSERTION)
    start = C.build_layered(g, 2, s)
    _, out = LA.maintain_layered(g, start, ops(spark, [("+", 2, 4), ("-", 2, 4)]), s, batch=1)
    assert as_dict(out.top()) == as_dict(start.top())


def test_rescan_is_correct_and_not_smaller(spark):
    rnd = random.Random(7)
    nodes, edges = random_graph(rnd, 20, False)
    s, g = Scratch(spark, "test"), graph(spark, nodes, edges)
    free = next((u, v) for u in nodes for v in nodes if v and u != v and (u, v) not in edges)
    net = ops(spark, [("+", *free)]).select("op", "src", "dst", "kind")
    a, b = (as_dict(BL.rescan(g, C.build_layered(g, 2, s).top(), net, 2, s, how)[1]) for how in ("signature", "unfold"))
    least = partition(nodes, [*edges, free], 2)
    assert a == b and all(least[v] == least[a[v]] for v in nodes)


def test_levels_trees_and_edges(spark):
    s, g = Scratch(spark, "test"), graph(spark, *INSERTION)
    l = C.build_layered(g, 2, s)
    assert C.refinement_violations(l.level(2), l.level(1)).isEmpty()
    assert as_dict(C.extent_at_level(l.top(), C.refinement_tree(l), 2, 1)) == partition(*INSERTION, 1)
    full = C.build_full(g, s)
    assert full.exact and C.unstable_pairs(g.edges, full.assign, full.assign).isEmpty()
    assert M.mergeable(full.assign, g.edges).isEmpty() and M.mergeable_layered(l, g.edges).isEmpty()
    assert as_dict(C.build_topological(g, s).assign) == as_dict(full.assign) == partition(*INSERTION)


def test_bounds_on_rounds_fail_loudly(spark):
    s, n = Scratch(spark, "test"), 6
    g = graph(spark, {i: "a" for i in range(n)}, [(i, i + 1) for i in range(n - 1)])
    assert C.build_full(g, s).blocks == n and FU.descendants(g.edges, spark.range(1).withColumnRenamed("id", "oid"), s).count() == n
    apart = g.nodes.select("oid", "label", F.col("oid").alias("block"))
    two = graph(spark, {0: "r", 1: "a", 2: "a", 3: "b", 4: "b"}, [(0, 1), (0, 2), (1, 3), (2, 4)])
    fine = two.nodes.select("oid", "label", F.col("oid").alias("block"))
    assert FU.merge_phase(two.edges, fine, fine.select("block"), s)[0].select("block").distinct().count() == 3
    for run in (lambda: C.build_full(g, s, max_rounds=2), lambda: FU.descendants(g.edges, apart.where("oid = 0"), s, max_rounds=2), lambda: FU.merge_phase(two.edges, fine, fine.select("block"), s, max_rounds=1)):
        with pytest.raises(RuntimeError):
            run()


def test_turn_ids_do_not_meet(spark, tmp_path):
    rows = [(c, t, "user") for c in (1, 2) for t in range(1003)]
    spark.createDataFrame(rows, "conv_id int, turn int, role string").write.parquet(f"{tmp_path}/conversations.parquet")
    g = graphs.dialog(spark, str(tmp_path))
    ids = [r["oid"] for r in g.nodes.collect()]
    assert len(set(ids)) == len(ids) == 1 + 2 + len(rows)
    assert g.edges.select("dst").distinct().count() == g.edges.count() == len(ids) - 1 and {r["src"] for r in g.edges.collect()} <= set(ids)


def test_empty_graph(spark):
    s, g = Scratch(spark, "test"), graph(spark, {0: "ROOT"}, [])
    assert as_dict(C.build_full(g, s).assign) == {0: 0}
    assert as_dict(C.build_layered(g, 2, s).top()) == {0: 0}


def test_paths(spark):
    s, g = Scratch(spark, "test"), graph(spark, *INSERTION)
    g = DataGraph(g.nodes.withColumn("oid", F.when(F.col("oid") == 1, 0).otherwise(F.col("oid"))), g.edges.withColumn("src", F.when(F.col("src") == 1, 0).otherwise(F.col("src"))))
    full, l1 = C.build_full(g, s).assign, C.build_layered(g, 1, s)
    for path, want in (("/b/c", {6, 7, 8}), ("/a/b/c", {8}), ("//a//c", {8}), ("//b/*", {6, 7, 8}), ("/c", set())):
        ids = lambda df: {r["oid"] for r in df.collect()}
        assert ids(P.eval_path_graph(g, path, s)) == want
        assert ids(P.eval_path_summary(g, full, path, s)) == want
        assert ids(P.eval_path_layered(g, l1, path, s, validated=False)) >= want
        assert ids(P.eval_path_layered(g, l1, path, s)) == want
    with pytest.raises(ValueError):
        P.parse_path("a/b")


def test_pool_updates_are_disjoint(spark, sf):
    from graphsum.sources import graphs

    g = graphs.trade(spark, sf, 0.0, "coarse")
    base, pool = U.pool_split(g)
    assert base.edges.join(pool, ["src", "dst"], "left_semi").isEmpty()
    up = U.ranked_updates(base, pool, 5).collect()
    assert len(up) == 10 and {r["op"] for r in up} == {"+", "-"}


@pytest.mark.parametrize("batched", [True, False])
def test_subgraph_added_and_deleted(spark, batched):
    nodes, edges = {0: "ROOT", 1: "a", 2: "a", 3: "b"}, [(0, 1), (0, 2), (1, 3)]
    sub_nodes, sub_edges = {10: "b", 11: "c", 12: "a"}, [(10, 11), (10, 12)]
    cross = [(2, 10), (12, 3), (1, 11)]
    s = Scratch(spark, "test")
    g, sub = graph(spark, nodes, edges), graph(spark, sub_nodes, sub_edges)
    c = spark.createDataFrame([(u, v, "ref") for u, v in cross], "src long, dst long, kind string")
    root = spark.createDataFrame([(10,)], "oid long")
    both, out = FU.add_subgraph(g, C.build_full(g, s).assign, sub, c, s, root, batched=batched)
    assert as_dict(out) == partition(nodes | sub_nodes, edges + sub_edges + cross)
    back, left = FU.delete_subgraph(both, out, root, s)
    assert as_dict(left) == partition(nodes, edges) and back.edges.count() == len(edges)


def test_colliding_ids_are_found(spark):
    s, g = Scratch(spark, "test"), graph(spark, *INSERTION)
    l = C.build_layered(g, 1, s)
    C.check_ids(g, l, s)
    with pytest.raises(RuntimeError):
        C.check_ids(g, C.LayeredSummary(1, l.levels.withColumn("c1", F.lit(1).cast("long"))), s)


@pytest.mark.parametrize("wide", [False, True])
def test_builds_are_verified(spark, wide):
    """Wide and narrow ids give one partition; blocks that mix labels, or members with and without a parent, are refused."""
    s, (nodes, edges) = Scratch(spark, "test"), INSERTION
    g = graph(spark, nodes, edges)
    assert as_dict(C.build_full(g, s, wide=wide, verify=True).assign) == partition(nodes, edges)
    l = C.build_layered(g, 2, s, wide=wide, verify=True)
    assert dict(l.levels.dtypes)["c2"] == ("binary" if wide else "bigint")
    one = l.levels.withColumn("c2", F.lit(1)).select("oid", "label", F.col("c2").alias("block"))
    with pytest.raises(RuntimeError):
        C.verify_blocks(g.edges, one, l.level(1))
    by_label = C.label_partition(g)
    assert C.unstable_pairs(g.edges, by_label, l.level(1)).count() > 0
    with pytest.raises(RuntimeError):
        C.verify_blocks(g.edges, by_label, l.level(1))


def test_fusing_on_cycles_gives_the_minimum(spark):
    """Two rings: an edge that goes and comes back leaves them apart after merging alone."""
    nodes = {0: "ROOT"} | {i: "ab"[i % 2] for i in range(1, 9)}
    ring = lambda vs: list(zip(vs, [*vs[1:], vs[0]], strict=True))
    edges = [(0, i) for i in range(1, 9)] + ring([1, 2, 3, 4]) + ring([5, 6, 7, 8])
    s = Scratch(spark, "test")
    g = graph(spark, nodes, edges)
    state = FU.FullState.open(g, C.build_full(g, s).assign, s)
    for op in "-+":
        state, report = state.apply(state.normalise(ops(spark, [(op, 4, 1)])), cycles=True)
        mine = as_dict(state.assign.frame())
        assert groups(mine) == groups(partition(nodes, edges if op == "+" else [e for e in edges if e != (4, 1)]))
        assert report.after == state.count == len(set(mine.values()))
    again = FU.FullState.open(state.graph(), state.assign.frame(), s)
    for table in ("blocks", "iedges"):
        a, b = (getattr(x, table).frame() for x in (state, again))
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
