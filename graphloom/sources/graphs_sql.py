"""The same graphs as SQL text for the oracle engine: WITH clauses that define nodes and arcs."""

from __future__ import annotations


def _both(pairs: str, more: str = "") -> str:
    """Clauses from a query `pairs` of (src, dst)."""
    return f"""{more}pairs AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM ({pairs}) WHERE src <> dst),
arcs AS (SELECT a AS src, b AS dst FROM pairs UNION ALL SELECT b, a FROM pairs)"""


_TOUCHED = ",\nnodes AS (SELECT DISTINCT dst AS node_id FROM arcs)"


def _met(rows: str, group: str, least: int) -> str:
    keys = " AND ".join(f"x.{g} = y.{g}" for g in group.split(","))
    more = f"met AS (SELECT DISTINCT {group}, m FROM ({rows})),\n"
    return _both(f"SELECT x.m AS src, y.m AS dst FROM met x JOIN met y ON {keys} AND x.m < y.m GROUP BY 1, 2 HAVING count(*) >= {least}", more)


_TOKENS = "SELECT DISTINCT doc_id, token FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[\\s.,;:!?]+')) AS token FROM documents) WHERE length(token) >= 3"

CLAUSES = {
    "copart": _met("SELECT l_orderkey AS g, l_partkey AS m FROM lineitem", "g", 1) + _TOUCHED,
    "copart2": _met("SELECT l_orderkey AS g, l_partkey AS m FROM lineitem", "g", 2) + _TOUCHED,
    "buy": _both("SELECT o_custkey * 2 AS src, l_partkey * 2 + 1 AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey") + _TOUCHED,
    "supply": _both("SELECT l_partkey * 2 AS src, l_suppkey * 2 + 1 AS dst FROM lineitem") + _TOUCHED,
    "docsim": f"tokens AS ({_TOKENS}),\nrare AS (SELECT token FROM tokens GROUP BY 1 HAVING count(*) BETWEEN 2 AND 10),\n"
    + _met("SELECT token AS g, doc_id AS m FROM tokens SEMI JOIN rare USING (token)", "g", 3)
    + ",\nnodes AS (SELECT doc_id AS node_id FROM documents)",
    "coactive": _met("SELECT date_trunc('hour', ts) AS g, event_type AS e, user_id AS m FROM events", "g,e", 1) + _TOUCHED,
    "geo": _both(
        "SELECT c_custkey * 4 AS src, c_nationkey::BIGINT * 4 + 2 AS dst FROM customer UNION ALL SELECT s_suppkey * 4 + 1, s_nationkey::BIGINT * 4 + 2 FROM supplier"
        " UNION ALL SELECT n_nationkey::BIGINT * 4 + 2, n_regionkey::BIGINT * 4 + 3 FROM nation"
    )
    + _TOUCHED,
    "turns": "t AS (SELECT DISTINCT conv_id * 1024 + turn AS node_id FROM conversations),\n"
    + _both("SELECT x.node_id AS src, y.node_id AS dst FROM t x JOIN t y ON y.node_id = x.node_id + 1")
    + ",\nnodes AS (SELECT node_id FROM t)",
    "pages": "hosted AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages),\nhosts AS (SELECT host, min(page_id) AS h FROM hosted GROUP BY 1),\n"
    + _both("SELECT page_id * 2 AS src, h * 2 + 1 AS dst FROM hosted JOIN hosts USING (host)")
    + _TOUCHED,
}


def over(graph: str, query: str, more: str = "") -> str:
    """A whole statement: the graph's clauses, further clauses, and a query over them."""
    return f"WITH {CLAUSES[graph]}{', ' + more if more else ''}\n{query}"
