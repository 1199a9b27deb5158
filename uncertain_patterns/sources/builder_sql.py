"""DuckDB's SQL for the databases that the builders make: common table expressions g_vertices and g_edges."""

from __future__ import annotations

_LINES = """lines AS (SELECT l.*, r_name FROM lineitem l JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey)"""
_EVENT_P = "1 / (1 + value / 50)"
_ADJACENT = """SELECT graph_id, words[i] AS u_key, words[i] AS u_label, words[i + 1] AS v_key, words[i + 1] AS v_label, 'adj' AS e_label, 0.5::DOUBLE AS p
    FROM (SELECT graph_id, words, unnest(range(1, len(words))) AS i FROM g_listed)"""

RAW_SQL: dict[str, str] = {
    "order_flow": f"""{_LINES}, raw AS (
        SELECT l_orderkey::BIGINT AS graph_id, 'o' AS u_key, 'order' AS u_label, 'p' || l_partkey AS v_key, p_type AS v_label, l_linestatus AS e_label, l_quantity / 50 AS p
        FROM lines JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey
        UNION ALL SELECT l_orderkey::BIGINT, 'p' || l_partkey, p_type, 's' || l_suppkey, r_name, 'by', 1 - 5 * l_discount
        FROM lines JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey)""",
    "cust_net": f"""{_LINES}, raw AS (
        SELECT o_custkey::BIGINT AS graph_id, 'o' || o_orderkey AS u_key, o_orderstatus AS u_label, 's' || l_suppkey AS v_key, r_name AS v_label, l_returnflag AS e_label, l_quantity / 50 AS p
        FROM lines JOIN orders ON o_orderkey = l_orderkey)""",
    "event_day": f"""raw AS (
        SELECT user_id * 1000 + dayofyear(ts) AS graph_id, event_id::VARCHAR AS u_key, event_type AS u_label, lead(event_id) OVER w::VARCHAR AS v_key, lead(event_type) OVER w AS v_label, 'next' AS e_label, {_EVENT_P} AS p
        FROM events WINDOW w AS (PARTITION BY user_id * 1000 + dayofyear(ts) ORDER BY ts, event_id))""",
    "user_trans": f"""g_keyed AS (SELECT *, event_type || (hour(ts) // 12) AS k FROM events), raw AS (
        SELECT user_id AS graph_id, k AS u_key, k AS u_label, lead(k) OVER w AS v_key, lead(k) OVER w AS v_label, 'next' AS e_label, {_EVENT_P} AS p
        FROM g_keyed WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))""",
    "doc_bigram": f"""g_listed AS (SELECT doc_id AS graph_id, regexp_extract_all(lower(text), '\\p{{L}}+') AS words FROM documents), raw AS ({_ADJACENT})""",
    "page_tags": f"""g_listed AS (SELECT page_id AS graph_id, regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1) AS words FROM pages), raw AS ({_ADJACENT})""",
    "vec_sim": """vectors AS (SELECT vec_id // 10 AS graph_id, vec_id AS id, 'L' || (label % 3) AS label, embedding::DOUBLE[] AS x FROM embeddings), g_pairs AS (
        SELECT a.graph_id, a.id AS u, a.label AS lu, b.id AS v, b.label AS lv, list_cosine_similarity(a.x, b.x) AS c FROM vectors a JOIN vectors b ON a.graph_id = b.graph_id AND a.id < b.id), raw AS (
        SELECT graph_id, u::VARCHAR AS u_key, lu AS u_label, v::VARCHAR AS v_key, lv AS v_label, 'sim' AS e_label, least(1.0, 0.5 + c) AS p FROM g_pairs WHERE c > 0.1)""",
    "conv_turns": """raw AS (
        SELECT a.conv_id AS graph_id, a.turn::VARCHAR AS u_key, a.role AS u_label, b.turn::VARCHAR AS v_key, b.role AS v_label,
               CASE WHEN b.turn - a.turn = 1 THEN 'next' ELSE 'skip' END AS e_label, 1 / (b.turn - a.turn + length(a.text) / 200) AS p
        FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn - a.turn IN (1, 2))""",
}


def database_sql(name: str) -> str:
    """``WITH`` clauses up to g_vertices (graph_id, vid, label), g_edges (graph_id, eid, src, dst, label, p) and
    g_labelled (edges with lu, lv: the labels of their ends)."""
    return f"""WITH RECURSIVE {RAW_SQL[name]},
    ends AS (SELECT graph_id, least(u_key, v_key) AS u, greatest(u_key, v_key) AS v, CASE WHEN u_key < v_key THEN u_label ELSE v_label END AS lu,
                    CASE WHEN u_key < v_key THEN v_label ELSE u_label END AS lv, e_label, p FROM raw WHERE p > 0 AND u_key IS NOT NULL AND v_key IS NOT NULL AND u_key <> v_key),
    merged AS (SELECT graph_id, u, v, e_label, min(lu) AS lu, min(lv) AS lv, 1 - product(1 - p) AS p FROM ends GROUP BY ALL),
    g_ranked AS (SELECT *, row_number() OVER (PARTITION BY graph_id, u, v ORDER BY p DESC, e_label) AS k FROM merged),
    chosen AS (SELECT graph_id, u, v, lu, lv, e_label AS label, round(greatest(p, 1e-6), 6) AS p FROM g_ranked WHERE k = 1),
    keyed_ends AS (SELECT graph_id, u AS key, lu AS label FROM chosen UNION SELECT graph_id, v, lv FROM chosen),
    g_numbered AS (SELECT graph_id, key, min(label) AS label, row_number() OVER (PARTITION BY graph_id ORDER BY key) AS vid FROM keyed_ends GROUP BY graph_id, key),
    g_vertices AS MATERIALIZED (SELECT graph_id, vid, label FROM g_numbered),
    g_labelled AS MATERIALIZED (SELECT c.graph_id, row_number() OVER (PARTITION BY c.graph_id ORDER BY a.vid, b.vid) AS eid, a.vid AS src, b.vid AS dst, c.label, c.p, a.label AS lu, b.label AS lv
                   FROM chosen c JOIN g_numbered a ON a.graph_id = c.graph_id AND a.key = c.u JOIN g_numbered b ON b.graph_id = c.graph_id AND b.key = c.v),
    g_edges AS (SELECT graph_id, eid, src, dst, label, p FROM g_labelled),
    g_size AS (SELECT count(DISTINCT graph_id) AS n FROM g_edges)
    """
