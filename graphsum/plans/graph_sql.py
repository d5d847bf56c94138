"""DuckDB SQL of the derived graphs and of the rounds over them; used by the oracles only."""

from __future__ import annotations

B = {k: i * 10**12 for k, i in {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "line": 7, "page": 10, "term": 11, "conversation": 12, "turn": 13, "source": 14, "document": 15, "vector": 16, "user": 17, "item": 18}.items()}


def trade(c: float = 0.0, labels: str = "fine") -> str:
    region = "r_name" if labels == "fine" else "'region'"
    customer = "'customer'" if labels == "coarse" else "'customer:' || c_mktsegment"
    claims = f"""
  UNION ALL SELECT DISTINCT {B["supplier"]} + l_suppkey, {B["order"]} + l_orderkey, 'ref' FROM lineitem
  WHERE l_returnflag = 'R' AND (l_orderkey * 31 + l_suppkey * 17) % 100 < {round(100 * c)}""" if c > 0 else ""
    return f"""
li AS MATERIALIZED (
  SELECT *, {B["line"]} + l_orderkey * 1000 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey,
    l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS oid FROM lineitem),
nodes AS MATERIALIZED (
  SELECT 0::BIGINT AS oid, 'ROOT' AS label
  UNION ALL SELECT {B["region"]} + r_regionkey, {region} FROM region
  UNION ALL SELECT {B["nation"]} + n_nationkey, 'nation' FROM nation
  UNION ALL SELECT {B["customer"]} + c_custkey, {customer} FROM customer
  UNION ALL SELECT {B["supplier"]} + s_suppkey, 'supplier' FROM supplier
  UNION ALL SELECT {B["part"]} + p_partkey, 'part:' || p_type FROM part
  UNION ALL SELECT {B["order"]} + o_orderkey, 'order:' || o_orderstatus FROM orders
  UNION ALL SELECT oid, 'line:' || l_returnflag FROM li),
edges AS MATERIALIZED (
  SELECT 0::BIGINT AS src, {B["region"]} + r_regionkey AS dst, 'tree' AS kind FROM region
  UNION ALL SELECT {B["region"]} + n_regionkey, {B["nation"]} + n_nationkey, 'tree' FROM nation
  UNION ALL SELECT {B["nation"]} + c_nationkey, {B["customer"]} + c_custkey, 'tree' FROM customer
  UNION ALL SELECT {B["nation"]} + s_nationkey, {B["supplier"]} + s_suppkey, 'tree' FROM supplier
  UNION ALL SELECT 0, {B["part"]} + p_partkey, 'tree' FROM part
  UNION ALL SELECT {B["customer"]} + o_custkey, {B["order"]} + o_orderkey, 'tree' FROM orders
  UNION ALL SELECT {B["order"]} + l_orderkey, oid, 'tree' FROM li
  UNION ALL SELECT oid, {B["part"]} + l_partkey, 'ref' FROM li
  UNION ALL SELECT oid, {B["supplier"]} + l_suppkey, 'ref' FROM li{claims})"""


def dialog() -> str:
    return f"""
nodes AS MATERIALIZED (
  SELECT 0::BIGINT AS oid, 'ROOT' AS label
  UNION ALL SELECT DISTINCT {B["conversation"]} + conv_id, 'conversation' FROM conversations
  UNION ALL SELECT {B["turn"]} + conv_id * 1000 + turn, role FROM conversations),
edges AS MATERIALIZED (
  SELECT DISTINCT 0::BIGINT AS src, {B["conversation"]} + conv_id AS dst, 'tree' AS kind FROM conversations
  UNION ALL SELECT CASE WHEN turn = 0 THEN {B["conversation"]} + conv_id ELSE {B["turn"]} + conv_id * 1000 + turn - 1 END,
    {B["turn"]} + conv_id * 1000 + turn, 'tree' FROM conversations)"""


def corpus() -> str:
    return f"""
dd AS MATERIALIZED (
  SELECT {B["document"]} + doc_id AS oid, lang, {B["source"]} + CAST(source[4:] AS BIGINT) AS src, {B["document"]} + min(doc_id) OVER (PARTITION BY text) AS first FROM documents),
nodes AS MATERIALIZED (
  SELECT 0::BIGINT AS oid, 'ROOT' AS label UNION ALL SELECT DISTINCT src, 'source' FROM dd UNION ALL SELECT oid, 'doc:' || lang FROM dd),
edges AS MATERIALIZED (
  SELECT DISTINCT 0::BIGINT AS src, src AS dst, 'tree' AS kind FROM dd
  UNION ALL SELECT src, oid, 'tree' FROM dd UNION ALL SELECT oid, first, 'ref' FROM dd WHERE oid > first)"""


def web(backlinks: bool = False) -> str:
    back = f"""
  UNION ALL SELECT DISTINCT {B["term"]} + key, {B["page"]} + page_id, 'ref' FROM (SELECT page_id, unnest(words) AS term FROM pg) JOIN tm USING (term)""" if backlinks else ""
    return f"""
pg AS MATERIALIZED (
  SELECT page_id, regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) AS lang,
    string_split_regex(regexp_extract(html, '<title>([^<]*)</title>', 1), '\\s+') AS words,
    regexp_extract_all(html, 'href="/([^"]*)"', 1) AS hrefs FROM pages),
wl AS MATERIALIZED (SELECT DISTINCT page_id, unnest(hrefs) AS term FROM pg),
tm AS MATERIALIZED (
  SELECT term, p * 1000 + row_number() OVER (PARTITION BY p ORDER BY term) AS key FROM (SELECT term, min(page_id) AS p FROM wl GROUP BY term)),
nodes AS MATERIALIZED (
  SELECT 0::BIGINT AS oid, 'ROOT' AS label
  UNION ALL SELECT {B["page"]} + page_id, 'page:' || lang FROM pg UNION ALL SELECT {B["term"]} + key, 'term' FROM tm),
edges AS MATERIALIZED (
  SELECT 0::BIGINT AS src, {B["page"]} + page_id AS dst, 'tree' AS kind FROM pg
  UNION ALL SELECT {B["page"]} + page_id, {B["term"]} + key, 'ref' FROM wl JOIN tm USING (term){back})"""


def activity() -> str:
    return f"""
up AS MATERIALIZED (
  SELECT event_id AS seq, ts, CASE WHEN event_type = 'error' THEN '-' WHEN event_type IN ('view', 'click', 'purchase', 'signup') THEN '+' END AS op,
    {B["user"]} + user_id AS src, {B["item"]} + CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst FROM events),
la AS MATERIALIZED (SELECT src, dst, arg_max(op, (ts, seq)) AS op FROM up WHERE op IS NOT NULL AND dst IS NOT NULL GROUP BY src, dst),
us AS MATERIALIZED (SELECT * FROM up WHERE op IS NOT NULL AND dst IS NOT NULL),
nodes AS MATERIALIZED (
  SELECT 0::BIGINT AS oid, 'ROOT' AS label UNION ALL SELECT DISTINCT src, 'user' FROM us UNION ALL SELECT DISTINCT dst, 'item' FROM us),
edges AS MATERIALIZED (
  SELECT DISTINCT 0::BIGINT AS src, src AS dst, 'tree' AS kind FROM us UNION ALL SELECT DISTINCT 0, dst, 'tree' FROM us
  UNION ALL SELECT src, dst, 'ref' FROM la WHERE op = '+')"""


def neighbour(m: int = 1) -> str:
    return f"""
ve AS MATERIALIZED (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
nn AS MATERIALIZED (
  SELECT a.vec_id AS a, b.vec_id AS b FROM ve a JOIN ve b ON a.vec_id <> b.vec_id
  QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.v, b.v), 12) DESC, b.vec_id) <= {m}),
nodes AS MATERIALIZED (SELECT 0::BIGINT AS oid, 'ROOT' AS label UNION ALL SELECT {B["vector"]} + vec_id, 'vec:' || label FROM ve),
edges AS MATERIALIZED (
  SELECT 0::BIGINT AS src, {B["vector"]} + vec_id AS dst, 'tree' AS kind FROM ve UNION ALL SELECT {B["vector"]} + a, {B["vector"]} + b, 'ref' FROM nn)"""


def rounds(n: int, out: str = "l", nodes: str = "nodes", edges: str = "edges", start: str | None = None) -> str:
    """CTEs ``<out>0`` .. ``<out>n`` of (oid, label, block), named by smallest oid; ``start`` is a relation (oid, block) that replaces the labels."""
    key = "label" if start is None else "start"
    first = f"SELECT oid, label, label AS start FROM {nodes}" if start is None else f"SELECT n.oid, n.label, s.block AS start FROM {nodes} n JOIN {start} s USING (oid)"
    parts = [f"{out}k AS MATERIALIZED ({first})", f"{out}0 AS MATERIALIZED (SELECT oid, label, min(oid) OVER (PARTITION BY {key}) AS block FROM {out}k)"]
    for i in range(1, n + 1):
        parts.append(f"{out}p{i} AS (SELECT e.dst AS oid, list_sort(list(DISTINCT l.block)) AS ps FROM {edges} e JOIN {out}{i - 1} l ON l.oid = e.src GROUP BY e.dst)")
        parts.append(f"{out}{i} AS MATERIALIZED (SELECT k.oid, k.label, min(k.oid) OVER (PARTITION BY k.{key}, p.ps) AS block FROM {out}k k LEFT JOIN {out}p{i} p ON p.oid = k.oid)")
    return ",\n".join(parts)
