"""SQL that computes the same answers by an independent route, for DuckDB.

Arcs are given as a query with src and dst. Products of a sparse matrix and vectors are joins and
sums, one common table expression a step.
"""

from __future__ import annotations

from meetwalk.graph.builders import TOY_ARCS

SUCCESSION = "SELECT u AS src, nxt AS dst, count(*) AS times FROM (SELECT user_id AS u, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL AND nxt <> u GROUP BY ALL"
ARCS = {
    "user_succession": f"SELECT src, dst FROM ({SUCCESSION})",
    "user_top3": f"SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY times DESC, dst) AS r FROM ({SUCCESSION})) WHERE r <= 3",
    "co_part": "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey",
    "purchase_supplier": "SELECT DISTINCT 2 * o_custkey AS src, 2 * l_suppkey + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "purchase_part": "SELECT DISTINCT 2 * o_custkey AS src, 2 * l_partkey + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "page_links": """SELECT DISTINCT 2 * page_id AS src, 2 * (dense_rank() OVER (ORDER BY key) - 1) + 1 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS key FROM pages)""",
    "shared_lines": "WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 20) SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM l a JOIN l b ON a.line = b.line AND a.doc_id <> b.doc_id",
    "document_lines": "WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 20), h AS (SELECT line, dense_rank() OVER (ORDER BY line) - 1 AS n FROM (SELECT line FROM l GROUP BY line HAVING count(*) > 1)) SELECT 2 * doc_id AS src, 2 * n + 1 AS dst FROM l JOIN h USING (line)",
    "part_supply": "SELECT DISTINCT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst FROM lineitem",
    "nation_flow": "SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY times DESC, dst) AS r FROM (SELECT c_nationkey::BIGINT AS src, s_nationkey::BIGINT AS dst, count(*) AS times FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL)) WHERE r <= 4",
    "turns": "WITH c AS (SELECT conv_id, turn, concat_ws('|', role, text) AS key FROM conversations WHERE text IS NOT NULL), k AS (SELECT key, dense_rank() OVER (ORDER BY key) - 1 AS node FROM (SELECT DISTINCT key FROM c)), s AS (SELECT key, lead(key) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM c) SELECT DISTINCT a.node AS src, b.node AS dst FROM s JOIN k a ON s.key = a.key JOIN k b ON s.nxt = b.key",
    "event_flow": "WITH e AS (SELECT event_type AS key, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events), k AS (SELECT key, dense_rank() OVER (ORDER BY key) - 1 AS node FROM (SELECT key FROM e WHERE nxt IS NOT NULL UNION SELECT nxt FROM e WHERE nxt IS NOT NULL)) SELECT DISTINCT a.node AS src, b.node AS dst FROM e JOIN k a ON e.key = a.key JOIN k b ON e.nxt = b.key",
    "vector_neighbours": "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 12) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 5",
    "toy": "SELECT src::BIGINT AS src, dst::BIGINT AS dst FROM (VALUES " + ", ".join(map(str, TOY_ARCS)) + ") v(src, dst)",
}


def graph(arcs: str) -> str:
    """CTEs: arcs, nodes, p."""
    return (
        f"arcs AS MATERIALIZED ({arcs}), nodes AS MATERIALIZED (SELECT src AS node FROM arcs UNION SELECT dst FROM arcs), "
        "p AS MATERIALIZED (SELECT src, dst, 1.0::DOUBLE / count(*) OVER (PARTITION BY dst) AS p FROM arcs)"
    )


def sample(k: int) -> str:
    return f"SELECT node AS query FROM nodes ORDER BY (node * 48271) % 2147483647, node LIMIT {k}"


def step(source: str, transpose: bool = False, value: str = "v") -> str:
    """M, or its transpose, times rows (query, node, v)."""
    key, out = ("src", "dst") if transpose else ("dst", "src")
    return f"SELECT query, p.{out} AS node, sum(p.p * {value}) AS v FROM {source} w JOIN p ON p.{key} = w.node GROUP BY query, p.{out}"


def walk_steps(start: str, steps: int) -> str:
    """CTEs w0 to w<steps>; start gives (query, node, v)."""
    parts = [f"w0 AS MATERIALIZED ({start})"]
    parts += [f"w{k} AS MATERIALIZED ({step(f'w{k - 1}')})" for k in range(1, steps + 1)]
    return ", ".join(parts)


def sweep(arcs: str, queries: str, c: float, steps: int, start: str | None = None) -> str:
    """CTEs that end in s (query, node, v): scores by walking forward and summing backward."""
    start = start or f"SELECT query, query AS node, 1.0::DOUBLE AS v FROM ({queries})"
    parts = [graph(arcs), walk_steps(start, steps), f"a{steps} AS MATERIALIZED (SELECT * FROM w{steps})"]
    for k in range(steps - 1, -1, -1):
        pushed = step(f"a{k + 1}", True, f"{c} * v")
        parts.append(f"a{k} AS MATERIALIZED (SELECT query, node, sum(v) AS v FROM ({pushed} UNION ALL SELECT query, node, v FROM w{k}) GROUP BY query, node)")
    return ", ".join(parts) + ", s AS (SELECT * FROM a0)"


def scores(arcs: str, queries: str, c: float, steps: int, scale: float = 1.0) -> str:
    return f"WITH {sweep(arcs, queries, c, steps)} SELECT node, query, round({scale} * v, 6) AS score FROM s WHERE {scale} * v > 5e-7"


def top_k(arcs: str, queries: str, c: float, steps: int, k: int) -> str:
    return f"WITH {sweep(arcs, queries, c, steps)} SELECT query, rank::INT AS rank, node, round(v, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY round(v, 9) DESC, node) AS rank FROM s WHERE node <> query) WHERE rank <= {k}"


def rank_one(arcs: str, queries: str, c: float, turns: int = 25) -> str:
    """Scores of the rank-1 surrogate: with the leading vector b, d^2 = |M b|^2 and t = b'M b, they are
    the identity plus c d^2 / (1 - c t^2) times b b'."""
    parts = [graph(arcs), "b0 AS MATERIALIZED (SELECT 0 AS query, node, 1.0::DOUBLE AS v FROM nodes)"]
    for k in range(turns):
        parts.append(f"y{k} AS MATERIALIZED ({step(f'b{k}')})")
        parts.append(f"z{k} AS MATERIALIZED ({step(f'y{k}', True)})")
        parts.append(f"b{k + 1} AS MATERIALIZED (SELECT query, node, v / sqrt((SELECT sum(v * v) FROM z{k})) AS v FROM z{k})")
    parts.append(f"y AS MATERIALIZED ({step(f'b{turns}')})")
    parts.append(f"f AS (SELECT {c} * (SELECT sum(v * v) FROM y) / (1 - {c} * pow((SELECT sum(y.v * b.v) FROM y JOIN b{turns} b ON y.node = b.node), 2)) AS f)")
    body = f"SELECT n.node, q.query, round(CASE WHEN n.node = q.query THEN 1.0 ELSE 0.0 END + coalesce((SELECT f FROM f) * x.v * z.v, 0), 6) AS score FROM nodes n CROSS JOIN ({sample_of(queries)}) q LEFT JOIN b{turns} x ON x.node = n.node LEFT JOIN b{turns} z ON z.node = q.query"
    return f"WITH {', '.join(parts)} {body}"


def sample_of(queries: str) -> str:
    return queries
