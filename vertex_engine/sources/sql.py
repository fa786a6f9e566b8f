"""The derived graphs, and the programs on them, as SQL: what the engine's answers are held against."""

from __future__ import annotations

#: Each has CTEs v(id) and e(src, dst).
GRAPH_SQL = {
    "part_trail": """v AS (SELECT p_partkey AS id FROM part),
 e AS (SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem) t WHERE dst IS NOT NULL AND src <> dst)""",
    "order_trail": """v AS (SELECT o_orderkey AS id FROM orders),
 s AS (SELECT * FROM (SELECT o_orderkey AS src, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst FROM orders) t WHERE dst IS NOT NULL),
 e AS (SELECT src, dst FROM s UNION ALL SELECT dst, src FROM s)""",
    "part_lattice": """v AS (SELECT p_partkey AS id FROM part),
 w AS (SELECT count(*) AS n, floor(sqrt(count(*)))::BIGINT AS width FROM v),
 s AS (SELECT id AS src, id + 1 AS dst FROM v, w WHERE id % width < width - 1 AND id + 1 < n UNION ALL SELECT id, id + width FROM v, w WHERE id + width < n),
 e AS (SELECT src, dst FROM s UNION ALL SELECT dst, src FROM s)""",
    "user_hops": """e AS (SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY event_id) AS dst FROM events) t WHERE dst IS NOT NULL AND src <> dst),
 v AS (SELECT range AS id FROM range((SELECT min(least(src, dst)) FROM e), (SELECT max(greatest(src, dst)) + 1 FROM e)))""",
    "geo_tree": """k AS (SELECT (SELECT count(*) FROM region) AS r, (SELECT count(*) FROM nation) AS n, (SELECT count(*) FROM customer) AS c),
 s AS (SELECT r_regionkey + 1 AS src, 0 AS dst FROM region UNION ALL SELECT n_nationkey + 1 + r, n_regionkey + 1 FROM nation, k
       UNION ALL SELECT c_custkey + 1 + r + n, c_nationkey + 1 + r FROM customer, k UNION ALL SELECT o_orderkey + 1 + r + n + c, o_custkey + 1 + r + n FROM orders, k),
 v AS (SELECT range AS id FROM range((SELECT 1 + r + n + c FROM k) + (SELECT count(*) FROM orders))),
 e AS (SELECT src::BIGINT AS src, dst::BIGINT AS dst FROM s UNION ALL SELECT dst::BIGINT, src::BIGINT FROM s)""",
    "doc_copies": """v AS (SELECT doc_id AS id FROM documents),
 ln AS (SELECT DISTINCT doc_id, md5(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) t WHERE length(line) >= 80),
 hd AS (SELECT line, min(doc_id) AS dst FROM ln GROUP BY line),
 s AS (SELECT DISTINCT ln.doc_id AS src, hd.dst FROM ln JOIN hd ON ln.line = hd.line WHERE ln.doc_id <> hd.dst),
 e AS (SELECT src, dst FROM s UNION ALL SELECT dst, src FROM s)""",
    "page_links": """e AS (SELECT DISTINCT url AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS dst FROM pages),
 v AS (SELECT url AS id FROM pages UNION SELECT dst FROM e)""",
    "turn_chain": """t AS (SELECT conv_id || '/' || turn AS id, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt, conv_id FROM conversations),
 v AS (SELECT id FROM t),
 s AS (SELECT id AS src, conv_id || '/' || nxt AS dst FROM t WHERE nxt IS NOT NULL),
 e AS (SELECT src, dst FROM s UNION ALL SELECT dst, src FROM s)""",
    "cust_supp": """e AS (SELECT DISTINCT o_custkey * 2 AS src, l_suppkey * 2 + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey),
 v AS (SELECT src AS id FROM e UNION SELECT dst FROM e)""",
}


def with_graph(graph: str, body: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{GRAPH_SQL[graph]}{body}"


def hops_sql(graph: str, source: int | str = 2, tail: str | None = None) -> str:
    """Levels of a breadth-first search; a vertex keeps its first level."""
    return with_graph(graph, f""",
 h(id, d) USING KEY (id) AS (
   SELECT {source}, 0 UNION
   SELECT e.dst, min(h.d + 1) FROM h JOIN e ON h.id = e.src LEFT JOIN recurring.h r ON r.id = e.dst WHERE r.d IS NULL OR r.d > h.d + 1 GROUP BY e.dst)
 {tail or 'SELECT v.id, h.d::BIGINT AS hops FROM v LEFT JOIN h ON h.id = v.id'}""", True)


def label_sql(graph: str, tail: str | None = None) -> str:
    return with_graph(graph, f""",
 l(id, label) USING KEY (id) AS (
   SELECT id, id FROM v UNION
   SELECT e.dst, min(l.label) FROM l JOIN e ON l.id = e.src JOIN recurring.l r ON r.id = e.dst WHERE l.label < r.label GROUP BY e.dst)
 {tail or 'SELECT id, label FROM l'}""", True)


def pagerank_sql(graph: str, rounds: int = 30, tail: str | None = None) -> str:
    return with_graph(graph, f""",
 n AS (SELECT count(*)::DOUBLE AS n FROM v),
 d AS (SELECT src, count(*) AS d FROM e GROUP BY src),
 c AS (SELECT e.src, e.dst, d.d FROM e JOIN d ON e.src = d.src),
 pr(step, id, rank) AS (
   SELECT 0, v.id, 1.0::DOUBLE / n.n FROM v, n
   UNION ALL
   SELECT t.step + 1, t.id, (1 - 0.85::DOUBLE) / n.n + 0.85::DOUBLE * sum(t.part)
   FROM (SELECT p.step, c.dst AS id, p.rank / c.d AS part FROM pr p JOIN c ON p.id = c.src UNION ALL SELECT p.step, p.id, 0.0::DOUBLE FROM pr p) t, n
   WHERE t.step < {rounds} GROUP BY t.step, t.id, n.n)
 {tail or f'SELECT id, round(rank * n.n, 6) AS rank FROM pr, n WHERE step = {rounds}'}""", True)
