"""The relational, ingestion and streaming surface around the methods, on graphs and raw tables."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators import paths as P
from graphsum.plans import graph_sql as S
from graphsum.plans.registry import register
from graphsum.sources import graphs
from graphsum.sources.html import dom
from graphsum.sources.scratch import Scratch
from graphsum.streaming import feed

T = S.trade(0.2)
W = f"WITH {T}"


def g(s, d):
    return graphs.trade(s, d, 0.2)


def edges(s, d):
    return g(s, d).edges


def labelled(s, d):
    x = g(s, d)
    return x.edges.join(x.nodes.select(F.col("oid").alias("dst"), "label"), "dst")


def _edge_file(s, d):
    scratch = Scratch(s, "scan")
    return scratch, scratch.save(edges(s, d), "edges", ["kind"])


# Scans and sinks.
register("scan_edges_parquet", lambda s, d: _edge_file(s, d)[1].where("kind = 'ref'").select("src", "dst"), f"{W} SELECT src, dst FROM edges WHERE kind = 'ref'")


def _round_trip(fmt: str):
    def run(s, d):
        at = Scratch(s, fmt).path("edges")
        w = edges(s, d).select("src", "dst", "kind").write
        (w.option("rowTag", "edge") if fmt == "xml" else w).format(fmt).save(at)
        return (s.read.option("rowTag", "edge") if fmt == "xml" else s.read).schema("src long, dst long, kind string").format(fmt).load(at).select("src", "dst", "kind")

    return run


for _fmt in ("json", "csv", "xml", "orc"):
    register(f"round_trip_{_fmt}", _round_trip(_fmt), f"{W} SELECT src, dst, kind FROM edges")


def q_text(s, d):
    at = Scratch(s, "text").path("edges")
    edges(s, d).select(F.concat_ws("\t", F.col("src").cast("string"), F.col("dst").cast("string"), "kind")).write.text(at)
    p = F.split("value", "\t")
    return s.read.text(at).select(F.get(p, 0).cast("long").alias("src"), F.get(p, 1).cast("long").alias("dst"), F.get(p, 2).alias("kind"))


register("round_trip_text", q_text, f"{W} SELECT src, dst, kind FROM edges")


def q_state(s, d):
    x = g(s, d)
    scratch = Scratch(s, "state")
    state = feed.VersionedState(s, scratch.path("versions"), 2)
    state.commit(1, x, C.build_layered(x, 2, scratch))
    return C.canonical(state.read()[1].top())


register("state_round_trip", q_state, f"{W}, {S.rounds(2)} SELECT oid, block FROM l2")


def q_bucketed(s, d):
    """Edges and blocks bucketed alike: the join reads both without a shuffle."""
    x, scratch = g(s, d), Scratch(s, "bucketed")
    names = []
    for df, key in ((x.edges.select("src", "dst"), "src"), (C.canonical(C.label_partition(x)).withColumnRenamed("oid", "src"), "src")):
        name = f"gs_{uuid.uuid4().hex[:12]}"
        df.write.bucketBy(8, key).sortBy(key).option("path", scratch.path(name)).saveAsTable(name)
        names.append(name)
    return s.table(names[0]).join(s.table(names[1]), "src").groupBy("block").agg(F.count(F.lit(1)).alias("n"))


register("bucketed_join", q_bucketed, f"{W}, {S.rounds(0)} SELECT block, count(*) AS n FROM edges JOIN l0 ON l0.oid = src GROUP BY block")
# Ingestion.
_TAGS = r"SELECT unnest(regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)) AS tag FROM pages"
register("dom_nodes", lambda s, d: dom(graphs.read(s, d, "pages")).groupBy("tag").agg(F.count(F.lit(1)).alias("n")), f"SELECT tag, count(*) AS n FROM ({_TAGS}) GROUP BY tag")
register("props_k", lambda s, d: graphs.read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
register("props_variant", lambda s, d: graphs.read(s, d, "events").select("event_id", F.expr("try_variant_get(parse_json(props), '$.k', 'bigint')").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
register("props_struct", lambda s, d: graphs.read(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
register("xml_edges", lambda s, d: graphs.read(s, d, "nation").select(F.concat(F.lit("<n><k>"), F.col("n_nationkey").cast("string"), F.lit("</k><r>"), F.col("n_regionkey").cast("string"), F.lit("</r></n>")).alias("x")).select(F.xpath_long("x", F.lit("n/r")).alias("src"), F.xpath_long("x", F.lit("n/k")).alias("dst")), "SELECT CAST(n_regionkey AS BIGINT) AS src, CAST(n_nationkey AS BIGINT) AS dst FROM nation")
register("url_parts", lambda s, d: graphs.read(s, d, "pages").select("page_id", F.substring_index(F.substring_index("url", "://", -1), "/", 1).alias("host"), F.regexp_extract("url", "^[a-z]+://[^/]+/([a-z]+)/", 1).alias("lang"), F.length("url").cast("long").alias("n"), F.lower(F.trim("url")).alias("low")), "SELECT page_id, split_part(split_part(url, '://', -1), '/', 1) AS host, regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) AS lang, length(url) AS n, lower(trim(url)) AS low FROM pages")
# Projections, filters, predicates.
register("filter_ref_edges", lambda s, d: edges(s, d).where((F.col("kind") == "ref") & F.col("src").between(7 * graphs.BASE, 8 * graphs.BASE) & (F.col("dst") < 5 * graphs.BASE)).select("src", "dst"), f"{W} SELECT src, dst FROM edges WHERE kind = 'ref' AND src BETWEEN 7000000000000 AND 8000000000000 AND dst < 5000000000000")
register("label_case", lambda s, d: g(s, d).nodes.select("oid", F.when(F.col("label").like("line:%"), "line").when(F.col("label").rlike("^(order|part):"), "goods").when(F.col("label").isin("nation", "supplier"), F.col("label")).otherwise("other").alias("group")), f"{W} SELECT oid, CASE WHEN label LIKE 'line:%' THEN 'line' WHEN regexp_matches(label, '^(order|part):') THEN 'goods' WHEN label IN ('nation', 'supplier') THEN label ELSE 'other' END AS \"group\" FROM nodes")


# Joins.
def q_blocks(s, d, hint=None):
    x = g(s, d)
    a = C.canonical(C.label_partition(x)).select(F.col("oid").alias("src"), "block")
    return x.edges.join(a.hint(hint) if hint else a, "src").select("src", "dst", "block")


for _name, _hint in (("edges_with_blocks", None), ("edges_with_blocks_merge", "merge"), ("edges_with_blocks_hash", "shuffle_hash")):
    register(_name, lambda s, d, h=_hint: q_blocks(s, d, h), f"{W}, {S.rounds(0)} SELECT src, dst, block FROM edges JOIN l0 ON l0.oid = src")


def q_block_diff(s, d):
    """Levels 1 and 2 compared block by block: blocks of equal name and how their sizes differ."""
    x = g(s, d)
    l = C.build_layered(x, 2, Scratch(s, "diff"))
    a, b = (C.canonical(l.level(i)).groupBy("block").agg(F.count(F.lit(1)).alias(f"n{i}")) for i in (1, 2))
    return a.join(b, "block", "full").select("block", F.coalesce("n1", F.lit(0)).alias("n1"), F.coalesce("n2", F.lit(0)).alias("n2"))


register("block_diff", q_block_diff, f"{W}, {S.rounds(2)}, a AS (SELECT block, count(*) AS n1 FROM l1 GROUP BY block), b AS (SELECT block, count(*) AS n2 FROM l2 GROUP BY block) SELECT coalesce(a.block, b.block) AS block, coalesce(n1, 0) AS n1, coalesce(n2, 0) AS n2 FROM a FULL JOIN b ON a.block = b.block")
register("edges_semi", lambda s, d: edges(s, d).join(g(s, d).nodes.where("label = 'supplier'").select(F.col("oid").alias("dst")), "dst", "left_semi").select("src", "dst"), f"{W} SELECT src, dst FROM edges WHERE dst IN (SELECT oid FROM nodes WHERE label = 'supplier')")
register("edges_anti", lambda s, d: g(s, d).nodes.join(edges(s, d).select(F.col("src").alias("oid")), "oid", "left_anti").select("oid"), f"{W} SELECT oid FROM nodes WHERE oid NOT IN (SELECT src FROM edges)")


def q_pairwise(s, d):
    """Label blocks with an edge between them: how many members have a parent in the other, and is that all of them?
    Pairs without an edge (no member has a parent there) are stable and not listed, so the result grows with the summary edges."""
    x = g(s, d)
    a = C.canonical(C.label_partition(x))
    size = a.groupBy("block").agg(F.count(F.lit(1)).alias("size"))
    held = x.edges.join(a.select(F.col("oid").alias("src"), F.col("block").alias("parent")), "src").select("dst", "parent").distinct()
    hit = held.join(a.withColumnRenamed("oid", "dst"), "dst").groupBy("block", "parent").agg(F.count(F.lit(1)).alias("hit"))
    return hit.join(size, "block").select("block", "parent", "hit", "size", (F.col("hit") == F.col("size")).alias("stable"))


register("pairwise_stability", q_pairwise, f"""{W}, {S.rounds(0)}, h AS (SELECT DISTINCT e.dst, a.block AS parent FROM edges e JOIN l0 a ON a.oid = e.src),
x AS (SELECT b.block, h.parent, count(*) AS hit FROM h JOIN l0 b ON b.oid = h.dst GROUP BY ALL), z AS (SELECT block, count(*) AS size FROM l0 GROUP BY block)
SELECT block, parent, hit, size, hit = size AS stable FROM x JOIN z USING (block)""")


def _epochs(s, d):
    """Update epochs of uneven length: (epoch, lo, hi) in event ids."""
    n = graphs.read(s, d, "events")
    return n.where("event_id % 97 = 0").select((F.col("event_id") / 97).cast("long").alias("epoch"), F.col("event_id").alias("lo"), (F.col("event_id") + 40 + F.col("event_id") % 50).alias("hi"))


def q_range(s, d, width=64):
    """Updates inside epochs: the range is cut into buckets, so the join is an equality with a residual test."""
    ev = graphs.read(s, d, "events").select("event_id").withColumn("b", F.floor(F.col("event_id") / width))
    ep = _epochs(s, d).withColumn("b", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    return ev.join(ep, "b").where(F.col("event_id").between(F.col("lo"), F.col("hi"))).groupBy("epoch").agg(F.count(F.lit(1)).alias("n"))


_EP = "ep AS (SELECT CAST(event_id / 97 AS BIGINT) AS epoch, event_id AS lo, event_id + 40 + event_id % 50 AS hi FROM events WHERE event_id % 97 = 0)"
register("updates_in_epoch", q_range, f"WITH {_EP} SELECT epoch, count(*) AS n FROM events JOIN ep ON event_id BETWEEN lo AND hi GROUP BY epoch")


def q_asof(s, d):
    """For each purchase the newest earlier sign-up of the same user: union, sort, last value over a window."""
    e = graphs.read(s, d, "events")
    a = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("id"), F.lit(1).alias("side"), F.lit(None).cast("timestamp").alias("v"))
    b = e.where("event_type = 'signup'").select("user_id", "ts", F.col("event_id").alias("id"), F.lit(0).alias("side"), F.col("ts").alias("v"))
    w = Window.partitionBy("user_id").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("version", F.last("v", ignorenulls=True).over(w)).where("side = 1").select(F.col("id").alias("event_id"), "version")


register("asof_version", q_asof, "SELECT a.event_id, b.ts AS version FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'signup') b ON a.user_id = b.user_id AND a.ts >= b.ts")
register("two_hop", lambda s, d: edges(s, d).where("kind = 'tree'").alias("a").join(edges(s, d).where("kind = 'tree'").alias("b"), F.col("a.dst") == F.col("b.src")).groupBy(F.col("a.src").alias("src")).agg(F.count(F.lit(1)).alias("n")), f"{W} SELECT a.src, count(*) AS n FROM edges a JOIN edges b ON a.dst = b.src WHERE a.kind = 'tree' AND b.kind = 'tree' GROUP BY a.src")
# Aggregation.
register("label_histogram", lambda s, d: g(s, d).nodes.groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.min("oid").alias("lo"), F.max("oid").alias("hi")), f"{W} SELECT label, count(*) AS n, min(oid) AS lo, max(oid) AS hi FROM nodes GROUP BY label")
register("edge_support", lambda s, d: C.summary_edges(edges(s, d), C.canonical(C.label_partition(g(s, d)))), f"{W}, {S.rounds(0)} SELECT a.block AS isrc, b.block AS idst, count(*) AS support FROM edges e JOIN l0 a ON a.oid = e.src JOIN l0 b ON b.oid = e.dst GROUP BY ALL")
register("block_count", lambda s, d: C.build_layered(g(s, d), 2, Scratch(s, "count")).levels.agg(*(F.count_distinct(f"c{i}").alias(f"n{i}") for i in range(3))), f"{W}, {S.rounds(2)} SELECT (SELECT count(DISTINCT block) FROM l0) AS n0, (SELECT count(DISTINCT block) FROM l1) AS n1, (SELECT count(DISTINCT block) FROM l2) AS n2")


def q_approx(s, d, rsd=0.02):
    """The approximate block count beside the exact one: is it within four standard errors?"""
    n = C.build_layered(g(s, d), 2, Scratch(s, "count")).levels.agg(F.approx_count_distinct("c2", rsd).alias("approx"), F.count_distinct("c2").alias("n2"))
    return n.select("n2", (F.abs(F.col("approx") - F.col("n2")) <= 4 * rsd * F.col("n2")).alias("close"))


register("approx_blocks", q_approx, f"{W}, {S.rounds(2)} SELECT count(DISTINCT block) AS n2, true AS close FROM l2")
_ND = "x AS (SELECT n.label, e.kind FROM edges e JOIN nodes n ON n.oid = e.dst)"
register("rollup_label_kind", lambda s, d: labelled(s, d).rollup("label", "kind").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("gid")), f"{W}, {_ND} SELECT label, kind, count(*) AS n, grouping(label, kind) AS gid FROM x GROUP BY ROLLUP (label, kind)")
register("cube_label_kind", lambda s, d: labelled(s, d).cube("label", "kind").agg(F.count(F.lit(1)).alias("n")), f"{W}, {_ND} SELECT label, kind, count(*) AS n FROM x GROUP BY CUBE (label, kind)")
register("grouping_sets_kind", lambda s, d: labelled(s, d).groupingSets([["label"], ["kind"]], "label", "kind").agg(F.count(F.lit(1)).alias("n")), f"{W}, {_ND} SELECT label, kind, count(*) AS n FROM x GROUP BY GROUPING SETS ((label), (kind))")
register("pivot_sizes", lambda s, d: labelled(s, d).groupBy("label").pivot("kind", ["ref", "tree"]).agg(F.count(F.lit(1))).select("label", F.coalesce("ref", F.lit(0)).alias("ref"), F.coalesce("tree", F.lit(0)).alias("tree")), f"{W}, {_ND} SELECT label, count(*) FILTER (kind = 'ref') AS ref, count(*) FILTER (kind = 'tree') AS tree FROM x GROUP BY label")
register("unpivot_levels", lambda s, d: C.build_layered(g(s, d), 2, Scratch(s, "unpivot")).levels.agg(*(F.count_distinct(f"c{i}").alias(f"c{i}") for i in range(3))).withColumn("one", F.lit(1)).unpivot("one", ["c0", "c1", "c2"], "level", "blocks").select("level", "blocks"), f"{W}, {S.rounds(2)} " + " UNION ALL ".join(f"SELECT 'c{i}' AS level, count(DISTINCT block) AS blocks FROM l{i}" for i in range(3)))
register("parent_sets", lambda s, d: edges(s, d).join(C.canonical(C.label_partition(g(s, d))).select(F.col("oid").alias("src"), "block"), "src").groupBy(F.col("dst").alias("oid")).agg(F.array_join(F.array_sort(F.collect_set("block")), ",").alias("parents"), F.min_by("src", "block").isNotNull().alias("has")), f"{W}, {S.rounds(0)} SELECT e.dst AS oid, array_to_string(list_sort(list(DISTINCT l.block)), ',') AS parents, true AS has FROM edges e JOIN l0 l ON l.oid = e.src GROUP BY e.dst")
# Windows, sorting, limits.
register("line_keys", lambda s, d: graphs.keyed_lines(s, d).select("key", "l_partkey", "l_suppkey"), f"{W} SELECT oid - 7000000000000 AS key, l_partkey, l_suppkey FROM li")


def q_pool_rank(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    c = graphs.read(s, d, "customer")
    return c.select("c_custkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("q"), F.percent_rank().over(w).alias("pr"))


_W = "(PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)"
register("pool_rank", q_pool_rank, f"SELECT c_custkey, row_number() OVER {_W} AS rn, rank() OVER {_W} AS rk, dense_rank() OVER {_W} AS dr, ntile(4) OVER {_W} AS q, percent_rank() OVER {_W} AS pr FROM customer")


def q_gaps(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = graphs.read(s, d, "events")
    return e.select("event_id", (F.unix_timestamp("ts") - F.unix_timestamp(F.lag("ts").over(w))).alias("gap"), F.lead("event_id").over(w).alias("next"), F.first("event_id").over(w).alias("first"))


_U = "(PARTITION BY user_id ORDER BY ts, event_id)"
register("gap_lag", q_gaps, f"SELECT event_id, CAST(floor(epoch(ts)) - floor(epoch(lag(ts) OVER {_U})) AS BIGINT) AS gap, lead(event_id) OVER {_U} AS next, first(event_id) OVER {_U} AS first FROM events")
register("moving_avg", lambda s, d: graphs.read(s, d, "events").select("event_id", F.avg("user_id").over(Window.partitionBy("event_type").orderBy("event_id").rowsBetween(-4, 0)).alias("m"), F.count(F.lit(1)).over(Window.partitionBy("event_type").orderBy("event_id").rangeBetween(-100, 0)).alias("n")), "SELECT event_id, avg(user_id) OVER (PARTITION BY event_type ORDER BY event_id ROWS 4 PRECEDING) AS m, count(*) OVER (PARTITION BY event_type ORDER BY event_id RANGE 100 PRECEDING) AS n FROM events")
register("top_blocks", lambda s, d: C.canonical(C.build_layered(g(s, d), 2, Scratch(s, "top")).top()).groupBy("block").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "block").limit(20), f"{W}, {S.rounds(2)} SELECT block, count(*) AS n FROM l2 GROUP BY block ORDER BY n DESC, block LIMIT 20")
register("top_indegree", lambda s, d: edges(s, d).groupBy("dst").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "dst").limit(20), f"{W} SELECT dst, count(*) AS n FROM edges GROUP BY dst ORDER BY n DESC, dst LIMIT 20")


# Set operations.
def _two(s, d):
    return graphs.trade(s, d, 0.2).edges.select("src", "dst"), graphs.trade(s, d, 0.5).edges.where("kind = 'ref'").select("src", "dst")


_TWO = f"WITH {S.trade(0.5)}, a AS (SELECT src, dst FROM edges WHERE NOT (src >= {S.B['supplier']} AND src < {S.B['part']} AND ((dst - {S.B['order']}) * 31 + (src - {S.B['supplier']}) * 17) % 100 >= 20)), b AS (SELECT src, dst FROM edges WHERE kind = 'ref')"
register("edges_union", lambda s, d: (lambda a, b: a.unionByName(b).distinct())(*_two(s, d)), f"{_TWO} SELECT * FROM a UNION SELECT * FROM b")
register("edges_intersect", lambda s, d: (lambda a, b: a.intersect(b))(*_two(s, d)), f"{_TWO} SELECT * FROM a INTERSECT SELECT * FROM b")
register("edges_except", lambda s, d: (lambda a, b: b.exceptAll(a))(*_two(s, d)), f"{_TWO} SELECT * FROM b EXCEPT ALL SELECT * FROM a")
# Dates, hashes, collections.
register("orders_by_month", lambda s, d: graphs.read(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.max(F.date_diff(F.col("o_orderdate"), F.lit("1992-01-01").cast("date"))).cast("long").alias("days"), F.max(F.year("o_orderdate")).cast("long").alias("y")), "SELECT CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS month, count(*) AS n, max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS days, max(year(o_orderdate)) AS y FROM orders GROUP BY 1")
register("hash_names", lambda s, d: g(s, d).nodes.select("oid", F.sha2("label", 256).alias("h"), F.pmod(F.lit(0) - F.col("oid"), F.lit(97)).alias("m")), f"{W} SELECT oid, sha256(label) AS h, ((-oid) % 97 + 97) % 97 AS m FROM nodes")


STEP = "array<struct<axis string, label string>>"


def parsed_steps(path):
    """The steps of a column of paths; a null path has none."""
    return F.udf(lambda p: None if p is None else list(P.parse_path(p).steps), STEP)(path)


def _customer_paths(s, d, before, after):
    return graphs.read(s, d, "customer").select("c_custkey", F.concat(F.lit(before), "c_mktsegment", F.lit(after)).alias("path"))


def q_steps(s, d):
    """One row for each step of the path that each customer's segment gives."""
    row = _customer_paths(s, d, "/ASIA/nation/customer:", "//line:N").select("c_custkey", parsed_steps(F.col("path")).alias("steps"))
    return row.select("c_custkey", F.posexplode("steps").alias("pos", "step")).select("c_custkey", "pos", "step.axis", "step.label")


register("explode_steps", q_steps, "SELECT c_custkey, pos, axis, coalesce(label, 'customer:' || c_mktsegment) AS label FROM customer, (VALUES (0, 'child', 'ASIA'), (1, 'child', 'nation'), (2, 'child', NULL), (3, 'any', 'line:N')) t(pos, axis, label) WHERE c_mktsegment IS NOT NULL")
register("counter_map", lambda s, d: edges(s, d).groupBy("kind").agg(F.count(F.lit(1)).alias("n")).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("kind", "n")))).alias("m")).select(F.to_json("m").alias("report"), F.map_zip_with("m", "m", lambda k, a, b: a + b).alias("twice")).select("report", F.col("twice")["ref"].alias("ref2")), f"{W}, c AS (SELECT kind, count(*) AS n FROM edges GROUP BY kind) SELECT '{{' || string_agg('\"' || kind || '\":' || n, ',' ORDER BY kind) || '}}' AS report, max(n) FILTER (kind = 'ref') * 2 AS ref2 FROM c")


# UDFs.
def q_cosine(s, d):
    import numpy as np
    import pandas as pd

    def cosine(a, b):
        wide = lambda v: np.asarray(v, np.float64)
        return pd.Series([float(wide(x) @ wide(y) / np.linalg.norm(wide(x)) / np.linalg.norm(wide(y))) for x, y in zip(a, b, strict=True)])

    f = F.pandas_udf(cosine, "double", F.PandasUDFType.SCALAR)
    e = graphs.read(s, d, "embeddings").select("vec_id", "embedding")
    nxt = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"))
    return e.join(nxt, "vec_id").select("vec_id", F.round(f("embedding", "other"), 4).alias("cos"))


register("udf_cosine", q_cosine, "SELECT a.vec_id, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 4) AS cos FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")


def q_udtf(s, d):
    """The steps of a path for each customer, by a table function over the table."""
    class Steps:
        def eval(self, path):
            for i, (a, b) in enumerate(P.parse_path(path).steps if path is not None else ()):
                yield i, a, b

    f = F.udtf(Steps, returnType="pos int, axis string, label string")
    paths = _customer_paths(s, d, "//customer:", "//line:R/*")
    return paths.lateralJoin(f(F.col("path").outer())).select("c_custkey", "pos", "axis", "label")


def q_parse(s, d):
    """The parsed path of each part: number of steps, first axis, and the last label."""
    paths = graphs.read(s, d, "part").select("p_partkey", F.concat(F.lit("//order:F/line:R/part:"), "p_type").alias("path"))
    steps = paths.select("p_partkey", "path", parsed_steps(F.col("path")).alias("steps"))
    return steps.where("path is not null").select("p_partkey", F.size("steps").alias("n"), F.element_at("steps", 1)["axis"].alias("axis"), F.element_at("steps", -1)["label"].alias("label"))


register("udtf_path", q_udtf, "SELECT c_custkey, pos, axis, coalesce(label, 'customer:' || c_mktsegment) AS label FROM customer, (VALUES (0, 'any', NULL), (1, 'any', 'line:R'), (2, 'child', '*')) t(pos, axis, label) WHERE c_mktsegment IS NOT NULL")
register("parse_path", q_parse, "SELECT p_partkey, 3 AS n, 'any' AS axis, 'part:' || p_type AS label FROM part WHERE p_type IS NOT NULL")
# Streaming, and the batch twins of the windows.
for _kind, _sql in (
    ("tumbling", "SELECT time_bucket(INTERVAL 1 hour, ts) AS start, time_bucket(INTERVAL 1 hour, ts) + INTERVAL 1 hour AS stop, count(*) AS n FROM events GROUP BY 1, 2"),
    ("sliding", "SELECT w AS start, w + INTERVAL 1 hour AS stop, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 15 minute, ts) - i * INTERVAL 15 minute FOR i IN [0, 1, 2, 3]]) AS w FROM events) GROUP BY 1, 2"),
    ("session", "SELECT min(ts) AS start, max(ts) + INTERVAL 30 minute AS stop, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 minute THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s"),
):
    register(f"events_{_kind}", lambda s, d, k=_kind: feed.counts(graphs.read(s, d, "events"), k), _sql)
    register(f"stream_{_kind}", lambda s, d, k=_kind: _windows(s, d, k), _sql)


def _stream(s, d):
    schema = graphs.read(s, d, "events").schema
    return s.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("ts", F.col("ts").cast("timestamp"))


def _drain(s, df, mode, keys=()):
    """The result of a stream, written by the executors: the newest batch in complete mode, in update mode the newest row of each of ``keys``."""
    scratch, done = Scratch(s, "stream"), []
    rows = scratch.path("rows")

    def keep(batch, i):
        batch.write.mode("overwrite").parquet(f"{rows}/batch={i}")
        done.append(i)

    q = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", scratch.path("checkpoint")).trigger(availableNow=True).start()
    q.awaitTermination()
    if not done:
        return s.createDataFrame([], df.schema)
    if mode == "complete" or len(set(done)) == 1:
        return s.read.schema(df.schema).parquet(f"{rows}/batch={max(done)}")
    every = s.read.option("basePath", rows).parquet(*(f"{rows}/batch={i}" for i in sorted(set(done))))
    return every.groupBy(*keys).agg(F.max_by(F.struct(*df.columns), "batch").alias("l")).select("l.*")


def _windows(s, d, kind):
    out = _drain(s, feed.counts(_stream(s, d).withWatermark("ts", feed.WATERMARK), kind), "complete")
    return out.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "stop")})


register("stream_last_operation", lambda s, d: _drain(s, feed.last_operations(_stream(s, d)), "update", ("user_id", "item")).select("user_id", "item", "op"), """
SELECT user_id, json_extract_string(props, '$.k')::BIGINT AS item, arg_max(CASE WHEN event_type = 'error' THEN '-' ELSE '+' END, {'t': ts, 'i': event_id}) AS op
FROM events GROUP BY ALL""")
_EDGE = "(SELECT max(ts) - INTERVAL 10 minute FROM events)"
register("late_events", lambda s, d: feed.late_events(graphs.read(s, d, "events"), graphs.read(s, d, "events")).select("event_id"), f"SELECT event_id FROM events WHERE ts < {_EDGE}")


def q_stream_k2(s, d):
    scratch = Scratch(s, "feed_state")
    state = feed.VersionedState(s, scratch.path("state"), 2)
    feed.run_feed(s, _stream(s, d), state, scratch.path("checkpoint"))
    return C.canonical(state.read()[1].top())


register("stream_maintain_k2", q_stream_k2, f"WITH {S.activity()}, {S.rounds(2)} SELECT oid, block FROM l2")
