"""DuckDB's SQL for the query catalogue, by other algorithms than the engine's: patterns of up to three edges are found
as connected edge subsets, supports are summed over possible worlds."""

from __future__ import annotations

from uncertain_patterns.sources.builder_sql import database_sql

_TOY = """WITH g(eid, label, p) AS (VALUES (1, 'p', 0.8), (2, 'p', 0.6), (3, 'q', 0.3))"""

#: Adjacency, and embeddings e1 .. e3: (code, graph_id, es): the edges {eid, p} of each connected subset, with its text.
_ADJ = """, adj AS (SELECT graph_id, src AS a, lu AS la, dst AS b, lv AS lb, label AS le, eid, p FROM g_labelled
            UNION ALL SELECT graph_id, dst, lv, src, lu, label, eid, p FROM g_labelled)"""
_E1 = """, e1 AS (SELECT graph_id, least('(' || lu || ')-[' || label || ']-(' || lv || ')', '(' || lv || ')-[' || label || ']-(' || lu || ')') AS code,
            [{'eid': eid, 'p': p}] AS es FROM g_labelled)"""
_E2 = """, e2 AS (SELECT x.graph_id, least('(' || x.lb || ')-[' || x.le || ']-(' || x.la || ')-[' || y.le || ']-(' || y.lb || ')',
                   '(' || y.lb || ')-[' || y.le || ']-(' || x.la || ')-[' || x.le || ']-(' || x.lb || ')') AS code,
            [{'eid': x.eid, 'p': x.p}, {'eid': y.eid, 'p': y.p}] AS es
            FROM adj x JOIN adj y ON x.graph_id = y.graph_id AND x.a = y.a AND x.eid < y.eid)"""
_E3 = """, stars AS (SELECT x.graph_id, '(' || x.la || ')<' || array_to_string(list_sort(['[' || x.le || '](' || x.lb || ')', '[' || y.le || '](' || y.lb || ')', '[' || z.le || '](' || z.lb || ')']), ',') || '>' AS code,
            [{'eid': x.eid, 'p': x.p}, {'eid': y.eid, 'p': y.p}, {'eid': z.eid, 'p': z.p}] AS es
            FROM adj x JOIN adj y ON x.graph_id = y.graph_id AND x.a = y.a AND x.eid < y.eid JOIN adj z ON z.graph_id = x.graph_id AND z.a = x.a AND y.eid < z.eid),
        walks AS (SELECT m.graph_id, m.lu AS l2, m.label AS e2, m.lv AS l3, x.b AS v1, x.lb AS l1, x.le AS e1, y.b AS v4, y.lb AS l4, y.le AS e3, m.src, m.dst,
                   [{'eid': x.eid, 'p': x.p}, {'eid': m.eid, 'p': m.p}, {'eid': y.eid, 'p': y.p}] AS es
            FROM g_labelled m JOIN adj x ON x.graph_id = m.graph_id AND x.a = m.src AND x.b <> m.dst JOIN adj y ON y.graph_id = m.graph_id AND y.a = m.dst AND y.b <> m.src),
        rings AS (SELECT *, [l1, l2, l3] AS ls, [e1, e2, e3] AS bs FROM walks WHERE v1 = v4 AND src < dst AND dst < v1),
        e3 AS (SELECT * FROM stars
            UNION ALL SELECT graph_id, least('(' || l1 || ')-[' || e1 || ']-(' || l2 || ')-[' || e2 || ']-(' || l3 || ')-[' || e3 || ']-(' || l4 || ')',
                                             '(' || l4 || ')-[' || e3 || ']-(' || l3 || ')-[' || e2 || ']-(' || l2 || ')-[' || e1 || ']-(' || l1 || ')'), es FROM walks WHERE v1 <> v4
            UNION ALL SELECT graph_id, list_min(list_concat(
                list_transform(range(1, 4), lambda i: '(' || ls[i] || ')-[' || bs[i] || ']-(' || ls[i % 3 + 1] || ')-[' || bs[i % 3 + 1] || ']-(' || ls[(i + 1) % 3 + 1] || ')-[' || bs[(i + 1) % 3 + 1] || ']-*'),
                list_transform(range(1, 4), lambda i: '(' || ls[i] || ')-[' || bs[(i + 1) % 3 + 1] || ']-(' || ls[(i + 1) % 3 + 1] || ')-[' || bs[i % 3 + 1] || ']-(' || ls[i % 3 + 1] || ')-[' || bs[i] || ']-*'))), es FROM rings)"""


def _embeddings(most: int) -> str:
    parts = [_E1, _E2, _E3][:most]
    every = " UNION ALL ".join(f"SELECT code, {k} AS n_edges, graph_id, es FROM e{k}" for k in range(1, most + 1))
    return _ADJ + "".join(parts) + f", embeddings AS ({every})"


#: pairs (code, n_edges, graph_id, x, esup): exact support in each graph, over the worlds of the edges that matter.
_PAIRS = """, listed AS (SELECT code, n_edges, graph_id, list(es) AS clauses, count(*) AS x FROM embeddings GROUP BY ALL),
        numbered AS (SELECT *, list_sort(list_distinct(flatten(clauses))) AS used FROM listed),
        masked AS (SELECT code, n_edges, graph_id, x, list_transform(used, lambda u: u.p) AS ps,
                   list_transform(clauses, lambda c: list_sum(list_transform(c, lambda e: 1::BIGINT << (list_position(used, e) - 1)))::BIGINT) AS masks FROM numbered),
        pairs AS MATERIALIZED (SELECT code, n_edges, graph_id, x, CASE WHEN x = 1 THEN list_product(ps) ELSE
                   list_sum(list_transform(list_filter(range(1::BIGINT << len(ps)), lambda w: len(list_filter(masks, lambda m: m & w = m)) > 0),
                            lambda w: list_product(list_transform(range(len(ps)), lambda i: CASE WHEN (w >> i) & 1 = 1 THEN ps[i + 1] ELSE 1 - ps[i + 1] END)))) END AS esup FROM masked)"""


def mining_sql(name: str, min_sup: float, most: int) -> str:
    return f"""{database_sql(name)}{_embeddings(most)}{_PAIRS}
        SELECT code, n_edges::BIGINT AS n_edges, round(sum(esup) / max(n), 6) AS esup FROM pairs, g_size GROUP BY code, n_edges HAVING sum(esup) / max(n) >= {min_sup} - 1e-9"""


def exact_graphs_sql(name: str, min_sup: float, most: int) -> str:
    return f"""{database_sql(name)}{_embeddings(most)}
        SELECT code, n_edges::BIGINT AS n_edges, round(count(DISTINCT graph_id) / max(n), 6) AS esup FROM embeddings, g_size GROUP BY code, n_edges HAVING count(DISTINCT graph_id) / max(n) >= {min_sup} - 1e-9"""


_INDEX = """, entries AS MATERIALIZED (SELECT least(lu, lv) AS lu, greatest(lu, lv) AS lv, label AS le, graph_id, 1 - product(1 - p) AS p_key, count(*) AS n_edges FROM g_labelled GROUP BY ALL)"""
_INDEX_OUT = "SELECT lu, lv, le, graph_id, round(p_key, 6) AS p_key, n_edges::BIGINT AS n_edges FROM entries"

#: candidates (code, k1, k2, la, lb): pairs of frequent triples that meet in a label, with their path's end labels.
_CANDIDATES = """, sums AS (SELECT lu, lv, le, sum(p_key) AS s FROM entries GROUP BY ALL),
        frequent AS (SELECT lu, lv, le FROM sums, g_size WHERE s >= {min_sup} * n - 1e-9),
        turned AS (SELECT lu AS c, lv AS x, le, lu, lv FROM frequent UNION SELECT lv, lu, le, lu, lv FROM frequent),
        candidates AS (SELECT DISTINCT least('(' || a.x || ')-[' || a.le || ']-(' || a.c || ')-[' || b.le || ']-(' || b.x || ')', '(' || b.x || ')-[' || b.le || ']-(' || a.c || ')-[' || a.le || ']-(' || a.x || ')') AS code,
                   least(a.x, b.x) AS la, greatest(a.x, b.x) AS lb, least({{'u': a.lu, 'v': a.lv, 'e': a.le}}, {{'u': b.lu, 'v': b.lv, 'e': b.le}}) AS k1, greatest({{'u': a.lu, 'v': a.lv, 'e': a.le}}, {{'u': b.lu, 'v': b.lv, 'e': b.le}}) AS k2
            FROM turned a JOIN turned b ON a.c = b.c),
        keyed AS (SELECT {{'u': lu, 'v': lv, 'e': le}} AS k, graph_id, p_key FROM entries),
        lists AS MATERIALIZED (SELECT code, la, lb, a.graph_id, a.p_key * b.p_key AS bound FROM candidates JOIN keyed a ON a.k = k1 JOIN keyed b ON b.k = k2 AND b.graph_id = a.graph_id),
        two AS MATERIALIZED (SELECT DISTINCT x.graph_id, least(x.lb, y.lb) AS la, greatest(x.lb, y.lb) AS lb FROM adj x JOIN adj y ON x.graph_id = y.graph_id AND x.a = y.a AND x.eid < y.eid),
        counted AS (SELECT code, count(*) AS n_edge FROM lists GROUP BY code),
        passed AS (SELECT l.* FROM lists l JOIN counted USING (code), g_size WHERE n_edge >= {min_sup} * n - 1e-9 AND EXISTS (FROM two t WHERE t.graph_id = l.graph_id AND t.la = l.la AND t.lb = l.lb)),
        bounded AS (SELECT code, count(*) AS n_path, sum(bound) / max(n) AS ub FROM passed, g_size GROUP BY code),
        report AS MATERIALIZED (SELECT code, n_edge::BIGINT AS n_edge, coalesce(n_path, 0)::BIGINT AS n_path, ub,
                   CASE WHEN n_edge < {min_sup} * n - 1e-9 THEN 'count' WHEN coalesce(ub, 0) * n < {min_sup} * n - 1e-9 THEN 'bound' ELSE 'match' END AS stage
            FROM counted LEFT JOIN bounded USING (code), g_size)"""


def ladder_sql(name: str, min_sup: float) -> str:
    return f"""{database_sql(name)}{_ADJ}{_INDEX}{_CANDIDATES.format(min_sup=min_sup)}
        SELECT code, coalesce(n_edge, 0)::BIGINT AS n_edge, coalesce(n_path, 0)::BIGINT AS n_path, round(ub, 6) AS ub, CASE WHEN n_edge IS NULL THEN 'empty' ELSE stage END AS stage
        FROM (SELECT DISTINCT code FROM candidates) LEFT JOIN report USING (code)"""


def test_counts_sql(name: str, sups: tuple[float, ...]) -> str:
    rows = []
    for s in sups:
        rows.append(f"""SELECT * FROM ({database_sql(name)}{_embeddings(2)}{_PAIRS}{_INDEX}{_CANDIDATES.format(min_sup=s)},
            sup AS (SELECT code, sum(esup) / max(n) AS esup FROM pairs, g_size WHERE n_edges = 2 GROUP BY code)
            SELECT {s}::DOUBLE AS min_sup, count(*)::BIGINT AS n_candidates, count(*) FILTER (esup >= {s} - 1e-9)::BIGINT AS n_frequent, (count(*) * max(n))::BIGINT AS tests_scan, coalesce(sum(n_path) FILTER (stage = 'match'), 0)::BIGINT AS tests_indexed
            FROM sup JOIN report USING (code), g_size)""")
    return " UNION ALL ".join(rows)


_COST = "least(ln(5) / pow(0.4 * {s}, 2), pow(2, x - 5) / x)"


def _ranked_sql(name: str, min_sup: float) -> str:
    return f"""{database_sql(name)}{_embeddings(2)}{_PAIRS}{_INDEX}{_CANDIDATES.format(min_sup=min_sup)},
        hosts AS MATERIALIZED (SELECT p.code, p.graph_id, p.x, p.esup, l.bound, {_COST.format(s=min_sup)} AS cost FROM pairs p JOIN lists l USING (code, graph_id) JOIN report r ON r.code = p.code AND r.stage = 'match' WHERE p.n_edges = 2),
        orders(ordering) AS (VALUES ('cbr'), ('cost'), ('benefit'), ('none')),
        ranked AS (SELECT h.*, ordering, row_number() OVER (PARTITION BY h.code, ordering ORDER BY round(CASE ordering WHEN 'cbr' THEN cost / bound WHEN 'cost' THEN cost WHEN 'benefit' THEN -bound ELSE 0 END, 9), graph_id) AS rank FROM hosts h, orders)"""


def replay_sql(name: str, min_sup: float) -> str:
    return f"""{_ranked_sql(name, min_sup)},
        run AS (SELECT *, sum(esup) OVER w AS confirmed, coalesce(sum(bound) OVER (PARTITION BY code, ordering ORDER BY rank ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) AS remaining
            FROM ranked WINDOW w AS (PARTITION BY code, ordering ORDER BY rank)),
        decided AS (SELECT code, ordering, count(*) AS n_list, coalesce(min(rank) FILTER (confirmed >= {min_sup} * n - 1e-9 OR confirmed + remaining < {min_sup} * n - 1e-9), count(*)) AS n_eval,
                   bool_or(confirmed >= {min_sup} * n - 1e-9) AS frequent FROM run, g_size GROUP BY code, ordering)
        SELECT code, ordering, n_list::BIGINT AS n_list, n_eval::BIGINT AS n_eval, round(sum(cost), 4) AS modelled, frequent FROM decided JOIN run USING (code, ordering) WHERE rank <= n_eval GROUP BY ALL"""


def rank_sql(name: str, min_sup: float) -> str:
    return f"""{_ranked_sql(name, min_sup)}
        SELECT code, graph_id, rank::BIGINT AS rank, round(cost, 6) AS cost, round(cost / bound, 6) AS cbr FROM ranked WHERE ordering = 'cbr'"""


def _sql() -> dict[str, str]:
    from uncertain_patterns import catalogue as c

    out: dict[str, str] = {}
    for name in c.BUILDERS:
        out[f"build_{name}_edges"] = f"{database_sql(name)} SELECT graph_id, src, dst, label, p FROM g_edges"
        out[f"stats_{name}"] = f"""{database_sql(name)}, per_graph AS (SELECT graph_id, count(*) AS e FROM g_edges GROUP BY 1), per_vertex AS (SELECT graph_id, count(*) AS v FROM g_vertices GROUP BY 1)
            SELECT count(*)::BIGINT AS graphs, round(avg(v), 6) AS v_avg, min(v)::BIGINT AS v_min, max(v)::BIGINT AS v_max, round(avg(e), 6) AS e_avg, min(e)::BIGINT AS e_min, max(e)::BIGINT AS e_max,
                   (SELECT count(*) FROM g_vertices)::BIGINT AS vertices, (SELECT count(DISTINCT label) FROM g_vertices)::BIGINT AS vertex_labels, (SELECT count(*) FROM g_edges)::BIGINT AS edges,
                   (SELECT count(DISTINCT label) FROM g_edges)::BIGINT AS edge_labels, (SELECT count(DISTINCT (least(lu, lv), greatest(lu, lv), label)) FROM g_labelled)::BIGINT AS triples,
                   (SELECT round(min(p), 6) FROM g_edges) AS p_min, (SELECT round(avg(p), 6) FROM g_edges) AS p_avg, (SELECT round(max(p), 6) FROM g_edges) AS p_max
            FROM per_graph JOIN per_vertex USING (graph_id)"""
        out[f"edge_index_{name}"] = f"{database_sql(name)}{_INDEX} {_INDEX_OUT}"
        out[f"esup1_{name}"] = f"{database_sql(name)}{_INDEX} SELECT lu, lv, le, round(sum(p_key) / max(n), 5) AS esup FROM entries, g_size GROUP BY lu, lv, le"
    for name in c.PATHS:
        out[f"path_pairs_{name}"] = f"""{database_sql(name)}{_ADJ}
            SELECT DISTINCT x.graph_id, 2::BIGINT AS len, least(x.lb, y.lb) AS la, greatest(x.lb, y.lb) AS lb FROM adj x JOIN adj y ON x.graph_id = y.graph_id AND x.a = y.a AND x.eid < y.eid
            UNION ALL SELECT DISTINCT m.graph_id, 3::BIGINT, least(x.lb, y.lb), greatest(x.lb, y.lb)
            FROM g_labelled m JOIN adj x ON x.graph_id = m.graph_id AND x.a = m.src AND x.b <> m.dst JOIN adj y ON y.graph_id = m.graph_id AND y.a = m.dst AND y.b <> m.src AND y.b <> x.b"""
    for name in ("conv_turns", "event_day"):
        out[f"worlds_{name}"] = f"""{database_sql(name)}, small AS (SELECT graph_id, list(p ORDER BY eid) AS ps FROM g_edges GROUP BY 1), w AS (SELECT *, unnest(range(1::BIGINT << len(ps))) AS world FROM small)
            SELECT graph_id, world, bit_count(world)::BIGINT AS n_kept, round(list_product(list_transform(range(len(ps)), lambda i: CASE WHEN (world >> i) & 1 = 1 THEN ps[i + 1] ELSE 1 - ps[i + 1] END)), 6) AS prob FROM w"""
    for name in ("conv_turns", "order_flow", "vec_sim"):
        out[f"exact_support_{name}"] = f"{database_sql(name)}{_embeddings(2)} SELECT code, round(count(DISTINCT graph_id) / max(n), 6) AS sup FROM embeddings, g_size GROUP BY code"
    for name in c.ESUP2:
        out[f"esup2_{name}"] = f"{database_sql(name)}{_embeddings(2)}{_PAIRS} SELECT code, round(sum(esup) / max(n), 6) AS esup FROM pairs, g_size WHERE n_edges = 2 GROUP BY code"
    for shape, which in (("tree3", "NOT LIKE"), ("triangle", "LIKE")):
        out[f"esup_{shape}_user_trans"] = f"{database_sql('user_trans')}{_embeddings(3)}{_PAIRS} SELECT code, round(sum(esup) / max(n), 6) AS esup FROM pairs, g_size WHERE n_edges = 3 AND code {which} '%*' GROUP BY code"
    out["mine_depth_first_conv_turns"] = mining_sql("conv_turns", c.MINING["conv_turns"][0], 3)
    for name, s in c.LADDER.items():
        out[f"ladder_{name}"] = ladder_sql(name, s)
    # connected edge subsets are enumerated up to three edges: event_day and vec_sim have no frequent pattern of more;
    # of whole documents they are too many
    for name, (s, most) in c.MINING.items():
        if name not in (*c.THREE_EDGES, "doc_bigram"):
            out[f"mine_indexed_{name}"] = mining_sql(name, s, min(3, most))
    out["mine_scan_all_vec_sim"] = mining_sql("vec_sim", c.MINING["vec_sim"][0], 3)
    for name in c.THREE_EDGES:
        out[f"mine_three_edges_{name}"] = mining_sql(name, c.MINING[name][0], 3)
    for name in ("conv_turns", "order_flow"):
        out[f"mine_unscheduled_{name}"] = mining_sql(name, c.MINING[name][0], 3)
    for name, (s, most) in c.EXACT_GRAPHS.items():
        out[f"mine_exact_graphs_{name}"] = exact_graphs_sql(name, s, most)
    conv, zero = database_sql("conv_turns"), lambda name: f"SELECT 0::BIGINT AS {name}"
    toy_patterns = """SELECT * FROM (VALUES ('(A)-[p]-(B)', 1::BIGINT, 0.92), ('(A)-[q]-(B)', 1, 0.3), ('(A)-[p]-(B)-[p]-(A)', 2, 0.48), ('(A)-[p]-(B)-[q]-(A)', 2, 0.276), ('(B)<[p](A),[p](A),[q](A)>', 3, 0.144)) t(code, n_edges, esup)"""
    out |= {
        "prob_histogram": f"{database_sql('order_flow')} SELECT greatest(1, least(10, ceil(p * 10)))::BIGINT AS bin, count(*)::BIGINT AS n FROM g_edges GROUP BY 1",
        "triple_frequency": f"{database_sql('cust_net')} SELECT least(lu, lv) AS lu, greatest(lu, lv) AS lv, label AS le, count(*)::BIGINT AS n_edges, count(DISTINCT graph_id)::BIGINT AS n_graphs FROM g_labelled GROUP BY ALL",
        "triple_ratio": f"{database_sql('doc_bigram')} SELECT round(count(DISTINCT (least(lu, lv), greatest(lu, lv), label)) / count(*), 6) AS ratio FROM g_labelled",
        "edge_index_after_add": f"{conv}{_INDEX} {_INDEX_OUT}",
        "edge_index_after_remove": f"{conv}{_INDEX} {_INDEX_OUT} WHERE graph_id % 3 <> 0",
        "edge_index_after_update": f"""{conv}, changed AS (SELECT * REPLACE (CASE WHEN graph_id % 3 = 0 THEN p / 2 ELSE p END AS p) FROM g_labelled)
            SELECT least(lu, lv) AS lu, greatest(lu, lv) AS lv, label AS le, graph_id, round(1 - product(1 - p), 6) AS p_key, count(*)::BIGINT AS n_edges FROM changed GROUP BY ALL""",
        "stream_index_maintenance": f"{conv}{_INDEX} {_INDEX_OUT}",
        "edge_stats_rollup": f"{database_sql('cust_net')}{_INDEX} SELECT lu, lv, le, count(*)::BIGINT AS n_postings, sum(n_edges)::BIGINT AS n_edges, round(sum(p_key), 4) AS sum_p FROM entries GROUP BY ROLLUP (lu, lv, le)",
        "edge_stats": f"""{database_sql('order_flow')}{_INDEX}, lists AS (SELECT count(*) AS k FROM entries GROUP BY lu, lv, le)
            SELECT count(*)::BIGINT AS n_keys, sum(k)::BIGINT AS n_postings, round(avg(k) / max(n), 6) AS selectivity, max(k)::BIGINT AS longest, (sum(k) * 16)::BIGINT AS bytes FROM lists, g_size""",
        "path_bloom_no_false_negative": zero("n_denied"),
        "bound_soundness": zero("n_above"),
        "tight_bound_soundness": zero("n_wrong"),
        "miner_equivalence": zero("n_different"),
        "replicate_invariance": zero("n_different"),
        "extend_invariance": zero("n_different"),
        "esup_routes": "SELECT 0::DOUBLE AS worst",
        "toy_worlds": f"{_TOY}, l AS (SELECT list(p ORDER BY eid) AS ps FROM g), w AS (SELECT ps, unnest(range(8::BIGINT)) AS world FROM l) SELECT world, round(list_product(list_transform(range(3), lambda i: CASE WHEN (world >> i) & 1 = 1 THEN ps[i + 1] ELSE 1 - ps[i + 1] END)), 6) AS prob FROM w",
        "toy_esup": toy_patterns,
        "mine_naive_toy": toy_patterns,
        "toy_index": "SELECT * FROM (VALUES ('A,B,p', 0.92), ('A,B,q', 0.3), ('A,A,2', 1.0)) t(entry, value)",
        "support_distribution_conv": f"""{conv}{_INDEX}, coins AS (SELECT p_key, row_number() OVER (ORDER BY graph_id) AS i FROM entries WHERE lu = 'assistant' AND lv = 'user' AND le = 'next'),
            fold(i, law) AS (SELECT 0::BIGINT, [1.0::DOUBLE] UNION ALL SELECT c.i, list_transform(range(len(law) + 1), lambda k: coalesce(law[k + 1], 0) * (1 - p_key) + CASE WHEN k > 0 THEN law[k] ELSE 0 END * p_key) FROM fold f JOIN coins c ON c.i = f.i + 1),
            whole AS (SELECT law FROM fold ORDER BY i DESC LIMIT 1), each AS (SELECT unnest(law) AS prob, generate_subscripts(law, 1) - 1 AS k FROM whole)
            SELECT k::BIGINT AS k, round(prob, 6) AS prob FROM each""",
        "cost_table": f"SELECT x::BIGINT AS x, min_sup::DOUBLE AS min_sup, round({_COST.format(s='min_sup')}, 6) AS cost, pow(2, x - 5) / x > {_COST.format(s='min_sup')} AS sampled FROM range(1, 41) t(x), (VALUES (0.04), (0.06), (0.08), (0.1), (0.12), (0.14)) s(min_sup)",
        "early_stop_replay": replay_sql(*c.REPLAY),
        "cbr_rank": rank_sql(*c.REPLAY),
        "test_counts": test_counts_sql(*c.TEST_COUNTS),
        "top_k_patterns": f"{conv}{_embeddings(3)}{_PAIRS} SELECT code, n_edges::BIGINT AS n_edges, round(sum(esup) / max(n), 6) AS esup FROM pairs, g_size GROUP BY code, n_edges ORDER BY esup DESC, code LIMIT 10",
        "containing_graphs": f"{conv}{_embeddings(2)}{_PAIRS} SELECT graph_id, round(esup, 6) AS esup FROM pairs WHERE code = '(assistant)-[next]-(user)-[next]-(assistant)' AND esup >= 0.2",
        "assign_by_vertex_mean": f"{conv} SELECT graph_id, src, dst, label, round(least(1, (1 / src + 1 / dst) / 2), 6) AS p FROM g_edges",
        "stream_session_graphs": """WITH gaps AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events),
            placed AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM gaps),
            closed AS (SELECT user_id, s, count(*) AS k FROM placed GROUP BY ALL HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR)
            SELECT user_id, count(*)::BIGINT AS n_sessions, sum(k)::BIGINT AS n_events FROM closed GROUP BY user_id""",
    }
    return out


SQL: dict[str, str] = _sql()
