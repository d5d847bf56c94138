"""Data graphs as DataFrames, and the builders that derive them from the given tables.

A graph has ``nodes(oid, label)`` and ``edges(src, dst, kind)`` with kind ``tree`` or ``ref``; edges are a set. An oid is
``kind * 10**12 + key``, so the kinds never meet and no global numbering is needed.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

KIND = {name: i for i, name in enumerate("root region nation customer supplier part order line _8 _9 page term conversation turn source document vector user item".split())}
BASE = 10**12
ROOT = 0


@dataclass(frozen=True)
class DataGraph:
    nodes: DataFrame
    edges: DataFrame

    def with_edges(self, edges: DataFrame) -> DataGraph:
        return replace(self, edges=edges)


def oid(kind: str, key: Column) -> Column:
    return F.lit(KIND[kind] * BASE) + key.cast("long")


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def _nodes(df: DataFrame, o: Column, label: Column) -> DataFrame:
    return df.select(o.alias("oid"), label.alias("label"))


def _edges(df: DataFrame, s: Column, d: Column, kind: str) -> DataFrame:
    return df.select(s.alias("src"), d.alias("dst"), F.lit(kind).alias("kind"))


def _root(spark: SparkSession) -> DataFrame:
    return spark.range(1).select(F.lit(ROOT).cast("long").alias("oid"), F.lit("ROOT").alias("label"))


LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def keyed_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with a key: order key and rank within the order (a window of a few rows each)."""
    rank = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER))
    return read(spark, sf_dir, "lineitem").withColumn("key", F.col("l_orderkey") * 1000 + rank)


def claims(lines: DataFrame, c: float = 1.0) -> DataFrame:
    """supplier -> order edges of returned lines, thinned to the share c by a hash of both keys."""
    kept = lines.where((F.col("l_returnflag") == "R") & ((F.col("l_orderkey") * 31 + F.col("l_suppkey") * 17) % 100 < round(100 * c)))
    return _edges(kept, oid("supplier", F.col("l_suppkey")), oid("order", F.col("l_orderkey")), "ref").distinct()


def trade(spark: SparkSession, sf_dir: str, c: float = 0.0, labels: str = "fine") -> DataGraph:
    """The auction-like graph; ``c`` is the share of cycle-making claims, ``labels`` fine, medium or coarse."""
    r, n, cu, s, p, o = (read(spark, sf_dir, t) for t in ("region", "nation", "customer", "supplier", "part", "orders"))
    li = keyed_lines(spark, sf_dir)
    col = F.col
    nodes = _union([
        _root(spark),
        _nodes(r, oid("region", col("r_regionkey")), col("r_name") if labels == "fine" else F.lit("region")),
        _nodes(n, oid("nation", col("n_nationkey")), F.lit("nation")),
        _nodes(cu, oid("customer", col("c_custkey")), F.lit("customer") if labels == "coarse" else F.concat(F.lit("customer:"), "c_mktsegment")),
        _nodes(s, oid("supplier", col("s_suppkey")), F.lit("supplier")),
        _nodes(p, oid("part", col("p_partkey")), F.concat(F.lit("part:"), "p_type")),
        _nodes(o, oid("order", col("o_orderkey")), F.concat(F.lit("order:"), "o_orderstatus")),
        _nodes(li, oid("line", col("key")), F.concat(F.lit("line:"), "l_returnflag")),
    ])
    root = F.lit(ROOT).cast("long")
    parts = [
        _edges(r, root, oid("region", col("r_regionkey")), "tree"),
        _edges(n, oid("region", col("n_regionkey")), oid("nation", col("n_nationkey")), "tree"),
        _edges(cu, oid("nation", col("c_nationkey")), oid("customer", col("c_custkey")), "tree"),
        _edges(s, oid("nation", col("s_nationkey")), oid("supplier", col("s_suppkey")), "tree"),
        _edges(p, root, oid("part", col("p_partkey")), "tree"),
        _edges(o, oid("customer", col("o_custkey")), oid("order", col("o_orderkey")), "tree"),
        _edges(li, oid("order", col("l_orderkey")), oid("line", col("key")), "tree"),
        _edges(li, oid("line", col("key")), oid("part", col("l_partkey")), "ref"),
        _edges(li, oid("line", col("key")), oid("supplier", col("l_suppkey")), "ref"),
    ]
    if c > 0:
        parts.append(claims(read(spark, sf_dir, "lineitem"), c))
    return DataGraph(nodes, _union(parts))


def turn_oid(conv: Column, turn: Column) -> Column:
    """Ids of turns; those from 1000 on have a range of their own (conv_id below 2**30), as they would meet the next conversation's."""
    return F.when(turn < 1000, oid("turn", conv.cast("long") * 1000 + turn)).otherwise(F.lit(2**62) + conv.cast("long") * 2**32 + turn.cast("long"))


def dialog(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Conversations as chains of turns under the root."""
    t = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    c = t.select("conv_id").distinct()
    turn = turn_oid(F.col("conv_id"), F.col("turn"))
    before = F.when(F.col("turn") == 0, oid("conversation", F.col("conv_id"))).otherwise(turn_oid(F.col("conv_id"), F.col("turn") - 1))
    nodes = _union([_root(spark), _nodes(c, oid("conversation", F.col("conv_id")), F.lit("conversation")), _nodes(t, turn, F.col("role"))])
    return DataGraph(nodes, _union([_edges(c, F.lit(ROOT).cast("long"), oid("conversation", F.col("conv_id")), "tree"), _edges(t, before, turn, "tree")]))


def corpus(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Sources and their documents; a copy refers to the earliest document with its text."""
    d = read(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.sha2("text", 256).alias("h"))
    s = d.select("source").distinct()
    # Sources named 'src' and a number keep it; others get a hash in a range that no other kind has.
    number = F.regexp_extract("source", r"^src([0-9]{1,11})$", 1)
    source = F.when(number != "", oid("source", F.expr("try_cast(" + "regexp_extract(source, '^src([0-9]{1,11})$', 1) as long)"))).otherwise(F.lit(2**61) + F.pmod(F.xxhash64("source"), F.lit(2**60)))
    first = d.groupBy("h").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("c")).where("c > 1")
    copies = d.join(first, "h").where("doc_id > first")
    nodes = _union([_root(spark), _nodes(s, source, F.lit("source")), _nodes(d, oid("document", F.col("doc_id")), F.concat(F.lit("doc:"), "lang"))])
    edges = [_edges(s, F.lit(ROOT).cast("long"), source, "tree"), _edges(d, source, oid("document", F.col("doc_id")), "tree"), _edges(copies, oid("document", F.col("doc_id")), oid("document", F.col("first")), "ref")]
    return DataGraph(nodes, _union(edges))


def web_terms(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Pages (page_id, lang, words of the title), links (page_id, term) and terms (term, key)."""
    p = read(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://[^/]+/([a-z]+)/", 1).alias("lang"), F.split(F.regexp_extract("html", "<title>([^<]*)</title>", 1), r"\s+").alias("words"), F.expr("regexp_extract_all(html, 'href=\"/([^\"]*)\"', 1)").alias("hrefs"))
    links = p.select("page_id", F.explode(F.array_distinct("hrefs")).alias("term"))
    least = links.groupBy("term").agg(F.min("page_id").alias("p"))
    terms = least.select("term", (F.col("p") * 1000 + F.row_number().over(Window.partitionBy("p").orderBy("term"))).alias("key"))
    return p, links, terms


def web(spark: SparkSession, sf_dir: str, backlinks: bool = False) -> DataGraph:
    """Pages refer to link terms; with ``backlinks`` a term refers to the pages whose title holds it."""
    p, links, terms = web_terms(spark, sf_dir)
    page, term = oid("page", F.col("page_id")), oid("term", F.col("key"))
    nodes = _union([_root(spark), _nodes(p, page, F.concat(F.lit("page:"), "lang")), _nodes(terms, term, F.lit("term"))])
    edges = [_edges(p, F.lit(ROOT).cast("long"), page, "tree"), _edges(links.join(terms, "term"), page, term, "ref")]
    if backlinks:
        titled = p.select("page_id", F.explode(F.array_distinct("words")).alias("term")).join(terms, "term")
        edges.append(_edges(titled, term, page, "ref"))
    return DataGraph(nodes, _union(edges))


def neighbour(spark: SparkSession, sf_dir: str, m: int = 1, block: int = 1024) -> DataGraph:
    """Vectors refer to their m nearest others by cosine: exact, in pairs of blocks of bounded size."""
    import numpy as np
    import pandas as pd

    v = read(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding")
    blocks = max(1, -(-v.count() // block))
    dealt = v.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).withColumn("w", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.withColumn("lo", F.least("b", "w")).withColumn("hi", F.greatest("b", "w"))

    def nearest(key: tuple, f: pd.DataFrame) -> pd.DataFrame:
        unit = np.array([np.asarray(x, np.float64) for x in f["embedding"]])
        unit /= np.linalg.norm(unit, axis=1)[:, None]
        ids, b = f["vec_id"].to_numpy(), f["b"].to_numpy()
        s = np.round(unit @ unit.T, 12)  # equal vectors tie, whatever the order of the sums
        s[(b[:, None] == b[None, :]) if key[0] != key[1] else np.eye(len(f), dtype=bool)] = -2
        out = []
        last = len(f) - min(m, len(f))
        for i in range(len(f)):
            # Everything that ties with the m-th best is a candidate, however many those are.
            near = np.flatnonzero(s[i] >= np.partition(s[i], last)[last])
            best = sorted(near.tolist(), key=lambda j: (-s[i, j], ids[j]))[:m]
            out += [(ids[i], ids[j], s[i, j]) for j in best if s[i, j] > -2]
        return pd.DataFrame(out, columns=["a", "b", "cos"])

    found = dealt.groupBy("lo", "hi").applyInPandas(nearest, "a long, b long, cos double")
    top = found.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("cos"), "b"))).where(F.col("r") <= m)
    vec = lambda c: oid("vector", F.col(c))
    nodes = _union([_root(spark), _nodes(v, vec("vec_id"), F.concat(F.lit("vec:"), F.col("label").cast("string")))])
    return DataGraph(nodes, _union([_edges(v, F.lit(ROOT).cast("long"), vec("vec_id"), "tree"), _edges(top, vec("a"), vec("b"), "ref")]))


#: Event types that add an edge; error removes it.
ADDING = ("view", "click", "purchase", "signup")


def activity_updates(events: DataFrame) -> DataFrame:
    """``seq, ts, op, src, dst, kind``: user -> item by the event's ``k``."""
    item = F.get_json_object("props", "$.k").cast("long")
    op = F.when(F.col("event_type") == "error", "-").when(F.col("event_type").isin(*ADDING), "+")
    return events.select(F.col("event_id").alias("seq"), "ts", op.alias("op"), oid("user", F.col("user_id")).alias("src"), oid("item", item).alias("dst"), F.lit("ref").alias("kind")).where("op is not null and dst is not null")


def activity(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Users and items; an edge stays if the last event of its pair adds it."""
    u = activity_updates(read(spark, sf_dir, "events"))
    last = u.groupBy("src", "dst").agg(F.max_by("op", F.struct("ts", "seq")).alias("op")).where("op = '+'")
    users, items = u.select(F.col("src").alias("oid")).distinct(), u.select(F.col("dst").alias("oid")).distinct()
    root = F.lit(ROOT).cast("long")
    nodes = _union([_root(spark), users.select("oid", F.lit("user").alias("label")), items.select("oid", F.lit("item").alias("label"))])
    return DataGraph(nodes, _union([_edges(users, root, F.col("oid"), "tree"), _edges(items, root, F.col("oid"), "tree"), _edges(last, F.col("src"), F.col("dst"), "ref")]))


def union_documents(spark: SparkSession, graphs: list[DataGraph], roots: list[int]) -> DataGraph:
    """One graph of many: an artificial root over the given roots (whose own ROOT rows, if any, are dropped)."""
    nodes = _union([_root(spark), *(g.nodes.where(F.col("oid") != ROOT) for g in graphs)])
    top = spark.createDataFrame([(ROOT, r, "tree") for r in roots], "src long, dst long, kind string")
    return DataGraph(nodes, _union([top, *(g.edges.where(F.col("src") != ROOT) for g in graphs)]).distinct())


def with_cyclicity(g: DataGraph, c: float) -> DataGraph:
    """Keeps the share c of the supplier -> order claims of a trade graph."""
    s, o = F.col("src") - KIND["supplier"] * BASE, F.col("dst") - KIND["order"] * BASE
    claim = (F.col("src").between(KIND["supplier"] * BASE, (KIND["supplier"] + 1) * BASE - 1)) & (F.col("dst").between(KIND["order"] * BASE, (KIND["order"] + 1) * BASE - 1))
    return g.with_edges(g.edges.where(~claim | ((o * 31 + s * 17) % 100 < round(100 * c))))


def snowball(g: DataGraph, seeds: DataFrame, max_nodes: int, scratch) -> DataGraph:
    """The part of ``g`` around ``seeds`` (oid): neighbours of neighbours until ``max_nodes`` are held, and the edges among them."""
    held = scratch.save(seeds.select("oid").distinct(), "seeds")
    both = g.edges.select("src", "dst").unionByName(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    n = held.count()
    while n < max_nodes:
        more = both.join(held.withColumnRenamed("oid", "src"), "src", "left_semi").select(F.col("dst").alias("oid")).where(F.col("oid") != ROOT).distinct().join(held, "oid", "left_anti")
        more = scratch.save(more.orderBy("oid").limit(max_nodes - n), "more")
        c = more.count()
        if not c:
            break
        held, n = scratch.save(held.unionByName(more), "held"), n + c
    held = held.unionByName(g.nodes.where(F.col("oid") == ROOT).select("oid")).distinct()
    inside = g.edges.join(held.withColumnRenamed("oid", "src"), "src", "left_semi").join(held.withColumnRenamed("oid", "dst"), "dst", "left_semi")
    return DataGraph(g.nodes.join(held, "oid", "left_semi"), inside.select("src", "dst", "kind"))
