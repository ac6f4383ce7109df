"""The derived views as DuckDB text, for the SQL side of each query."""

from __future__ import annotations

VIEWS = {
    "ord": """SELECT '/lake/orders/' || c_mktsegment || '/cust-' || o_custkey || '/dc-' || r_name || '/' || strftime(o_orderdate, '%Y-%m-%d') || '/v' || (o_orderkey % 3) || '/part-' || lpad(o_orderkey::VARCHAR, 9, '0') AS path,
        '/lake/orders/' || c_mktsegment || '/cust-' || o_custkey || '/dc-' || r_name || '/' || strftime(o_orderdate, '%Y-%m-%d') || '/v' || (o_orderkey % 3) AS dataset,
        c_mktsegment AS segment, r_name AS dc, strftime(o_orderdate, '%Y-%m-%d') AS day, (o_orderkey % 3)::INT AS version, o_orderkey AS shard, o_custkey AS owner, c_nationkey AS team,
        o_orderstatus AS schema_label, o_totalprice AS bytes, o_orderstatus = 'F' AS deleted, o_orderdate AS created, last_prov,
        '/lake/orders/' || c_mktsegment || '/cust-' || o_custkey || '/<dc>/<date>/<version>' AS top
      FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
      LEFT JOIN (SELECT l_orderkey, max(l_shipdate) AS last_prov FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey""",
    "acc": """SELECT job, d AS dataset, mode, ts FROM (
        SELECT job, unnest([own, before]) AS d, unnest(['write', 'read']) AS mode, ts FROM (
          SELECT event_id AS job, own, lag(own) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, ts FROM (
            SELECT event_id, user_id, ts, '/lake/k' || json_extract_string(props, '$.k') || '/' || strftime(ts, '%Y-%m-%d') AS own FROM events))) WHERE d IS NOT NULL""",
    "edge": """SELECT r.dataset AS src, w.dataset AS dst, min(least(r.ts, w.ts)) AS first_ts, max(greatest(r.ts, w.ts)) AS last_ts, count(*) AS n
      FROM acc r JOIN acc w ON r.job = w.job AND r.mode = 'read' AND w.mode = 'write' WHERE r.dataset <> w.dataset GROUP BY 1, 2""",
    "star": """SELECT DISTINCT 'supplier/' || l_suppkey AS src, 'part/' || l_partkey AS dst, 'supplies' AS kind FROM lineitem
      UNION ALL SELECT DISTINCT 'part/' || l_partkey, 'order/' || l_orderkey, 'ordered' FROM lineitem SEMI JOIN orders ON l_orderkey = o_orderkey
      UNION ALL SELECT 'order/' || o_orderkey, 'customer/' || o_custkey, 'placed' FROM orders
      UNION ALL SELECT 'customer/' || c_custkey, 'nation/' || c_nationkey, 'lives' FROM customer
      UNION ALL SELECT 'nation/' || n_nationkey, 'region/' || n_regionkey, 'lies' FROM nation""",
    "ship": """SELECT l_suppkey AS job, 'part/' || l_partkey AS dataset, 'read' AS mode, l_shipdate AS ts FROM lineitem
      UNION ALL SELECT l_suppkey, 'order/' || l_orderkey, 'write', l_shipdate FROM lineitem""",
    "chain": """SELECT a.conv_id, b.turn, 'conv/' || a.conv_id || '/' || a.turn AS src, 'conv/' || b.conv_id || '/' || b.turn AS dst, a.role = 'assistant' AS src_transient, b.role = 'assistant' AS dst_transient
      FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn + 1 = b.turn""",
    "status": """SELECT user_id AS row_key, 'm' || (k % 4) AS module, event_type <> 'error' AS ok, k % 10 AS code, ts, event_id FROM (SELECT *, json_extract_string(props, '$.k')::INT AS k FROM events)""",
    "doc": """SELECT doc_id, '/lake/docs/' || source || '/' || lang || '/' || doc_id AS path, text, source AS store, lang AS format, coalesce(quality = 1, false) AS described, coalesce(toxic = 1, false) AS sensitive, n_chars
      FROM documents LEFT JOIN labels USING (doc_id)""",
    "url": """SELECT page_id, raw, norm, string_split(norm, '/')[1] AS host, string_split(norm, '/') AS segments FROM (
        SELECT page_id, url AS raw, regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(lower(url), '^[a-z]+://', ''), '[?#].*$', ''), '^(www\\.|m\\.)', ''), '\\.html?$', ''), '/$', '') AS norm FROM pages)""",
}
NEEDS = {"edge": ("acc",)}


def with_views(*names: str, body: str) -> str:
    """body with the named views before it."""
    order: list[str] = []

    def add(name: str) -> None:
        for n in NEEDS.get(name, ()):
            add(n)
        if name not in order:
            order.append(name)

    for n in names:
        add(n)
    views = ",\n".join(f"{n} AS ({VIEWS[n]})" for n in order)
    return f"WITH {views},\n{body.lstrip()[5:]}" if body.lstrip().upper().startswith("WITH ") else f"WITH {views}\n{body}"
