"""DuckDB SQL for the registered queries: definitions over the raw tables, not our sweeps.

The site document is numbered another way here: each node gets the list of
sibling keys from the root down, ranks follow from sorting these lists, and
subtree sizes from counting list prefixes.
"""

from __future__ import annotations

_SITE = """
    lines AS (
        SELECT l_orderkey AS o, l_returnflag AS f, row_number() OVER (PARTITION BY l_orderkey
            ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate, l_quantity) AS k FROM lineitem),
    cust AS (
        SELECT c_custkey, [1, n_regionkey, n_nationkey, 2000000000000 + c_custkey]::BIGINT[] AS p
        FROM customer JOIN nation ON c_nationkey = n_nationkey),
    ords AS (SELECT o_orderkey, o_orderstatus, list_append(p, o_orderkey + 1) AS p FROM orders JOIN cust ON o_custkey = c_custkey),
    lin AS (SELECT f, list_append(p, k) AS p FROM lines JOIN ords ON o = o_orderkey),
    supp AS (
        SELECT s_suppkey, [1, n_regionkey, n_nationkey, 1000000000000 + s_suppkey]::BIGINT[] AS p
        FROM supplier JOIN nation ON s_nationkey = n_nationkey),
    nat AS (SELECT n_nationkey, [1, n_regionkey, n_nationkey]::BIGINT[] AS p FROM nation),
    prt AS (SELECT p_partkey, [2, p_partkey]::BIGINT[] AS p FROM part),
    raw AS (
        SELECT []::BIGINT[] AS p, 'site' AS name, NULL AS ident, NULL AS attr
        UNION ALL SELECT [1], 'regions', NULL, NULL UNION ALL SELECT [2], 'parts', NULL, NULL
        UNION ALL SELECT [1, r_regionkey], lower(replace(r_name, ' ', '_')), NULL, NULL FROM region
        UNION ALL SELECT p, 'nation', 'nation' || n_nationkey, NULL FROM nat
        UNION ALL SELECT list_append(p, 0), 'name', NULL, NULL FROM nat
        UNION ALL SELECT p, 'supplier', 'supplier' || s_suppkey, NULL FROM supp
        UNION ALL SELECT list_append(p, 0), 'name', NULL, NULL FROM supp
        UNION ALL SELECT p, 'customer', 'customer' || c_custkey, NULL FROM cust
        UNION ALL SELECT list_append(p, 0), 'name', NULL, NULL FROM cust
        UNION ALL SELECT p, 'order', 'order' || o_orderkey, 'status=' || o_orderstatus FROM ords
        UNION ALL SELECT list_append(p, 0), 'total', NULL, NULL FROM ords
        UNION ALL SELECT p, 'lineitem', NULL, 'flag=' || f FROM lin
        UNION ALL SELECT list_append(p, 0), 'quantity', NULL, NULL FROM lin
        UNION ALL SELECT list_append(p, 1), 'price', NULL, NULL FROM lin
        UNION ALL SELECT p, 'part', 'part' || p_partkey, NULL FROM prt
        UNION ALL SELECT list_append(p, 0), 'name', NULL, NULL FROM prt
        UNION ALL SELECT list_append(p, 1), 'brand', NULL, NULL FROM prt),
    ranked AS (SELECT *, len(p)::INT AS h, 2 * row_number() OVER (ORDER BY p) - len(p) - 1 AS s FROM raw),
    sizes AS (SELECT p[1:k] AS p, count(*) AS n FROM (SELECT p, unnest(range(0, len(p) + 1)) AS k FROM raw) GROUP BY ALL),
    site AS MATERIALIZED (
        SELECT r.p, r.name, r.ident, r.attr, r.h, r.s::BIGINT AS s, (r.s + 2 * z.n - 1)::BIGINT AS e, u.s::BIGINT AS parent_s
        FROM ranked r JOIN sizes z ON r.p = z.p LEFT JOIN ranked u ON r.h > 0 AND u.p = r.p[1:r.h - 1])"""


def _site(select: str) -> str:
    return f"WITH {_SITE} {select}"


def _with(rest: str) -> str:
    """For more common tables after those of the site document."""
    return f"WITH {_SITE}, {rest}"


def _axis(u: str, v: str, cond: str) -> str:
    """Nodes of v that stand in the relation to some node of u."""
    return _site(f"SELECT v.name, v.s, v.e, v.h FROM site v WHERE {v} AND EXISTS (SELECT 1 FROM site u WHERE {u} AND {cond})")


_IN, _AROUND = "v.s > u.s AND v.e < u.e", "v.s < u.s AND v.e > u.e"
_CUSTOMER_1 = "name = 'name' AND parent_s = (SELECT s FROM site WHERE ident = 'customer1')"
_BODY = r"regexp_replace(regexp_replace(html, '<(script|style)>.*?</(script|style)>', '<\1>', 'gs'), '<!.*?>', '', 'gs')"
_SIDES = "(SELECT conv_id, turn, role FROM conversations)"
_PER_ORDER = "SELECT o_orderkey AS doc_id, count(l_orderkey) FILTER (l_returnflag = 'R')::BIGINT AS n_matches FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
_POLICY = "(VALUES ('none'), ('max_list'), ('max_fraction'), ('keep_best'), ('last_only')) t(policy)"
_ASIA_CUSTOMERS = "SELECT s FROM site WHERE name = 'customer' AND p[2] = (SELECT r_regionkey FROM region WHERE r_name = 'ASIA')"
_LINKS = """SELECT u.s AS owner_s, v.s, v.e, v.name, ((v.e - v.s + 1) // 2)::BIGINT AS n_nodes
    FROM site v JOIN site u ON v.parent_s = u.s WHERE u.name IN ('site', 'regions') AND v.name NOT IN ('regions', 'asia')"""

ORACLE_SQL = {
    "idx_site_postings_by_name": _site(
        "SELECT name, 'e' AS kind, count(*)::BIGINT AS n FROM site GROUP BY name"
        " UNION ALL SELECT k, 'a', count(*)::BIGINT FROM (SELECT 'id=' || ident AS k FROM site WHERE ident IS NOT NULL UNION ALL SELECT attr FROM site WHERE attr IS NOT NULL)"
        " GROUP BY k"
    ),
    "idx_site_node_numbers": _site("SELECT name, s, e, h, parent_s FROM site"),
    "idx_pages_tag_counts": f"SELECT lower(name) AS name, count(*)::BIGINT AS n FROM (SELECT unnest(regexp_extract_all({_BODY}, '<([A-Za-z][A-Za-z0-9]*)', 1)) AS name FROM pages) GROUP BY 1",
    "idx_attr_keys": _site("SELECT attr AS name, count(*)::BIGINT AS n FROM site WHERE attr IS NOT NULL GROUP BY attr"),
    "idx_position_lists_len": _site("SELECT name, count(*)::BIGINT AS n, min(s) AS first_s, max(s) AS last_s FROM site GROUP BY name"),
    "idx_key_stats": _site("SELECT name, count(*)::BIGINT AS n_nodes, 1::BIGINT AS n_docs, sum(e - s + 1)::BIGINT AS span_sum FROM site GROUP BY name"),
    "idx_edge_counts": _site("SELECT u.name AS parent_name, v.name AS child_name, count(*)::BIGINT AS n FROM site v JOIN site u ON v.parent_s = u.s GROUP BY ALL"),
    "idx_path_summary": _site("""
        SELECT path, count(*)::BIGINT AS n, 1::BIGINT AS n_docs FROM (
            SELECT x.p, '/' || string_agg(u.name, '/' ORDER BY u.h) AS path
            FROM (SELECT p, unnest(range(0, h + 1)) AS k FROM site) x JOIN site u ON u.p = x.p[1:k] GROUP BY x.p) GROUP BY path"""),
    "idx_bytes_ratio": """
        SELECT sum(x)::BIGINT AS n_chars, sum(n)::BIGINT AS n_nodes FROM (
            SELECT 1 + len(l) AS n,
                length('<doc id="" lang="" source=""></doc>') + length(doc_id::VARCHAR) + length(coalesce(lang, '')) + length(coalesce(source, ''))
                + CASE WHEN quality IS NULL THEN 0 ELSE length('" quality="0" toxic="0') END
                + list_sum([13 + length(replace(replace(replace(replace(t, '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '"', '&quot;')) for t in l]) AS x
            FROM (SELECT d.*, labels.quality, string_split(coalesce(text, ''), chr(10)) AS l FROM documents d LEFT JOIN labels USING (doc_id)))""",
    "idx_chunked_numbers": _site("SELECT h, count(*)::BIGINT AS n, sum(s)::BIGINT AS positions FROM site GROUP BY h"),
    "axis_ancestor": _axis("u.name = 'customer'", "v.name = 'nation'", _AROUND),
    "axis_ancestor_or_self": _axis("u.name = 'nation'", "v.name = 'nation'", "v.s <= u.s AND v.e >= u.e"),
    "axis_parent": _site("SELECT name, s, e, h FROM site WHERE name = 'customer' AND s IN (SELECT parent_s FROM site WHERE name = 'order')"),
    "axis_descendant": _axis("u.name = 'asia'", "v.name = 'lineitem'", _IN),
    "axis_descendant_or_self": _axis("u.name = 'nation'", "v.name = 'nation'", "v.s >= u.s AND v.e <= u.e"),
    "axis_child": _axis("u.name = 'nation'", "v.name = 'name'", f"{_IN} AND v.h = u.h + 1"),
    "axis_preceding": _axis("u.ident = 'nation12'", "v.name = 'customer'", "v.e < u.s"),
    "axis_following": _axis("u.name = 'asia'", "v.name = 'nation'", "u.e < v.s"),
    "axis_following_sibling": _axis("u.name = 'supplier'", "v.name = 'customer'", "u.e < v.s AND u.parent_s = v.parent_s"),
    "axis_sibling_by_parent": _axis("u.name = 'supplier'", "v.name = 'customer'", "u.e < v.s AND u.parent_s = v.parent_s"),
    "axis_preceding_sibling": _axis("u.name = 'customer'", "v.name = 'supplier'", "v.e < u.s AND u.parent_s = v.parent_s"),
    "axis_self": _site("SELECT name, s, e, h FROM site WHERE name = 'name'"),
    "axis_attribute": _site("SELECT attr AS name, s, e, h FROM site WHERE attr = 'status=F'"),
    "axis_namespace_scan": """
        SELECT 'gml:FeatureCollection' AS name, count(DISTINCT label)::BIGINT AS n FROM embeddings
        UNION ALL SELECT unnest(['gml:featureMember', 'gml:Point', 'gml:pos']), count(*)::BIGINT FROM embeddings""",
    "axis_probe_child": "SELECT page_id AS doc_id, len(regexp_extract_all(html, '<li>'))::BIGINT AS n FROM pages WHERE html LIKE '%<li>%'",
    "simplify_weights": _site(
        "SELECT k::INT AS step, t.test, CASE WHEN t.test = '*' THEN NULL ELSE (SELECT count(*) FROM site WHERE name = t.test) END::BIGINT AS weight"
        " FROM (VALUES (1, 'site'), (2, 'regions'), (3, '*'), (4, 'nation'), (5, 'customer'), (6, 'name')) t(k, test)"
    ),
    "simplify_policies": f"SELECT policy, CASE WHEN policy = 'last_only' THEN (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) ELSE 1 END::BIGINT AS n_candidates FROM {_POLICY}",
    "simplify_recall": f"SELECT policy, 0::BIGINT AS n_missed FROM {_POLICY}",
    "simplify_precision": f"SELECT policy, CASE WHEN policy = 'last_only' THEN 1.0::DOUBLE / ((SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer)) ELSE 1.0::DOUBLE END AS share FROM {_POLICY}",
    "simplify_scan_mode": _site(f"SELECT name, s, e, h FROM site WHERE {_CUSTOMER_1}"),
    "cand_w1_roots": _site(f"SELECT name, s, e, h FROM site WHERE {_CUSTOMER_1}"),
    "cand_w1_strict_roots": _site("SELECT name, s, e, h FROM site WHERE false"),
    "cand_w2_roots": _site("SELECT name, s, e, h FROM site WHERE name = 'asia'"),
    "cand_w2_small_roots": _site("SELECT n.name, n.s, n.e, n.h FROM site n JOIN site u ON n.parent_s = u.s WHERE n.ident = 'nation2' AND u.name = 'asia'"),
    "cand_outermost": _site("SELECT name, s, e, h FROM site WHERE name IN ('nation', 'part')"),
    "cand_skeleton": _site(f"SELECT v.name, v.s, v.e, v.h FROM site v JOIN site u ON u.s > v.s AND u.e < v.e WHERE u.s = (SELECT s FROM site WHERE {_CUSTOMER_1})"),
    "cand_links": _site(_LINKS),
    "cand_links_merged": _site(f"""
        SELECT owner_s, min(s) AS s, max(e) AS e, arg_min(name, s) AS name, sum(n_nodes)::BIGINT AS n_nodes FROM (
            SELECT *, s - coalesce(sum(2 * n_nodes) OVER (PARTITION BY owner_s ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS run FROM ({_LINKS})) GROUP BY owner_s, run"""),
    "cand_doc_sizes": "SELECT l_orderkey AS doc_id, count(*)::BIGINT AS n_prices FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
    "cand_bypass_flags": f"""
        SELECT count(*)::BIGINT AS n_docs, count(*) FILTER (inside >= 0.8 * n)::BIGINT AS n_broad FROM (
            SELECT len(regexp_extract_all(x, '<[A-Za-z]')) AS n, len(regexp_extract_all(regexp_extract(x, '(?is)<body.*'), '<[A-Za-z]')) AS inside FROM (SELECT {_BODY} AS x FROM pages))""",
    "cand_events": f"SELECT conv_id AS doc_id, count(*)::BIGINT AS n FROM {_SIDES} WHERE role = 'assistant' GROUP BY 1",
    "link_expand": f"SELECT conv_id AS doc_id, count(*)::BIGINT AS n FROM {_SIDES} WHERE role = 'user' AND conv_id IN (SELECT conv_id FROM conversations WHERE role = 'assistant') GROUP BY 1",
    "cand_worked_example": "SELECT * FROM (VALUES ('B', 2::BIGINT, 7::BIGINT, 3::BIGINT), ('ns:I', 16, 19, 2)) t(name, s, e, n_nodes)",
    "final_w1": _site(f"SELECT name, s, e, h FROM site WHERE {_CUSTOMER_1}"),
    "final_w2_count": _site("SELECT ((e - s + 1) // 2)::BIGINT AS n FROM site WHERE name = 'asia'"),
    "final_w2_45": _site("SELECT ((e - s + 1) // 2)::BIGINT AS n FROM site WHERE ident = 'nation2'"),
    "final_pages_links": """
        SELECT page_id AS doc_id, unnest(regexp_extract_all(html, '<a href="/The">([^<]*)</a>', 1)) AS value FROM pages""",
    "final_orders_totals": "SELECT o_orderkey AS doc_id, o_totalprice::VARCHAR AS value FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')",
    "final_pages_titles": """
        SELECT page_id AS doc_id, replace(replace(replace(replace(regexp_extract(html, '<h1>(.*?)</h1>', 1, 's'), '&quot;', '"'), '&copy;', '©'), '&middot;', '·'), '&amp;', '&') AS value
        FROM pages""",
    "final_passage_contains": "SELECT DISTINCT doc_id, item_id FROM documents, benchmark WHERE contains(documents.text, benchmark.text)",
    "final_orders_flwor": "SELECT l_orderkey AS doc_id, count(*)::BIGINT AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' GROUP BY 1",
    "final_conv_reverse": "SELECT u.conv_id AS doc_id, u.turn::VARCHAR AS value FROM conversations u WHERE u.role = 'user' AND EXISTS (SELECT 1 FROM conversations a WHERE a.conv_id = u.conv_id AND a.role = 'assistant' AND a.turn > u.turn)",
    "final_toxic_lines": "SELECT doc_id, value FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS value FROM documents JOIN labels USING (doc_id) WHERE toxic = 1) WHERE value <> ''",
    "final_features_bbox": "SELECT count(*)::BIGINT AS n FROM embeddings WHERE label = 3 AND embedding[1] >= 0 AND embedding[2] >= 0",
    "final_typed_rows": "SELECT o_orderkey AS _id, o_orderstatus AS _status, o_totalprice AS total FROM orders",
    "base_full_tree": _PER_ORDER,
    "base_library_tree": _PER_ORDER,
    "base_lazy_tree": _PER_ORDER,
    "base_full_events": _PER_ORDER,
    "base_automaton": _PER_ORDER,
    "base_automaton_reverse": "SELECT conv_id AS doc_id, count(*) FILTER (role = 'user' AND turn < (SELECT max(turn) FROM conversations a WHERE a.conv_id = c.conv_id AND a.role = 'assistant'))::BIGINT AS n_matches FROM conversations c GROUP BY 1",
    "base_edge_join": _site(_ASIA_CUSTOMERS),
    "base_path_summary": _site(_ASIA_CUSTOMERS),
    "base_theta": _site("SELECT n.s, n.e FROM site n JOIN site u ON n.parent_s = u.s WHERE n.name = 'nation' AND u.name = 'asia'"),
    "base_no_prefilter": "SELECT count(*)::BIGINT AS n, 0::BIGINT AS n_links FROM orders",
    "cost_reduction": """
        SELECT (count(*) FILTER (role = 'system') + count(DISTINCT conv_id) FILTER (role = 'system'))::BIGINT AS n_kept,
            (count(*) + count(DISTINCT conv_id))::BIGINT AS n_all FROM conversations""",
    "cost_probes": _site("""
        SELECT k::INT AS step, a.n AS n_contexts, b.n AS n_list, (a.n * greatest(1, ceil(log2(b.n + 1))))::BIGINT AS n_probes
        FROM (VALUES (1, 'site', 'regions'), (2, 'regions', 'asia'), (3, 'asia', 'nation'), (4, 'nation', 'customer'), (5, 'customer', 'order')) t(k, x, y)
        JOIN (SELECT name, count(*)::BIGINT AS n FROM site GROUP BY name) a ON a.name = x
        JOIN (SELECT name, count(*)::BIGINT AS n FROM site GROUP BY name) b ON b.name = y"""),
    "cost_selectivity": _site("SELECT round(100.0::DOUBLE * ((e - s + 1) // 2) / (SELECT count(*) FROM site), 2) AS percent FROM site WHERE ident = 'nation2'"),
    "cost_index_sizes": _site("""
        SELECT unnest(['plain', 'height', 'height_parent']) AS scheme, (count(*) + count(ident) + count(attr))::BIGINT AS n_rows FROM site
        UNION ALL SELECT 'edges', count(*) - 1 FROM site
        UNION ALL SELECT 'paths', count(DISTINCT path) FROM (
            SELECT x.p, string_agg(u.name, '/' ORDER BY u.h) AS path
            FROM (SELECT p, unnest(range(0, h + 1)) AS k FROM site) x JOIN site u ON u.p = x.p[1:k] GROUP BY x.p)"""),
    "cost_completion": """
        SELECT count(*)::BIGINT AS n_docs, count(*) FILTER (5 * x <= 50000)::BIGINT AS n_fit FROM (
            SELECT strlen('<doc id="" lang="" source=""></doc>') + strlen(doc_id::VARCHAR) + strlen(coalesce(lang, '')) + strlen(coalesce(source, ''))
                + CASE WHEN quality IS NULL THEN 0 ELSE strlen('" quality="0" toxic="0') END
                + list_sum([13 + strlen(replace(replace(replace(replace(t, '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '"', '&quot;')) for t in l]) AS x
            FROM (SELECT d.*, labels.quality, string_split(coalesce(text, ''), chr(10)) AS l FROM documents d LEFT JOIN labels USING (doc_id)))""",
    "cost_recall": """SELECT q AS query, 0::BIGINT AS n_missed FROM (VALUES
        ('/site/regions/*/nation/customer[@id="customer1"]/name'), ('/site/regions/asia'), ('/site/regions/asia/nation[@id="nation2"]'),
        ('//lineitem/ancestor::nation'), ('//supplier/following-sibling::customer')) t(q)""",
    "cost_size_sweep": _site("SELECT k::INT AS copies, k::BIGINT AS n_roots, (k * (SELECT count(*) FROM site))::BIGINT AS n_nodes FROM (VALUES (1), (2), (5), (10), (20), (30)) t(k)"),
    "stream_purchase_values": "SELECT event_id AS doc_id, value FROM events WHERE event_type = 'purchase'",
    "stream_window_counts": "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*)::BIGINT AS n FROM events WHERE event_type = 'purchase' GROUP BY 1",
    "stream_sessions": "SELECT user_id, count(*)::BIGINT AS n_events FROM events GROUP BY 1",
    "stream_dedup": "SELECT DISTINCT user_id, event_type FROM events",
    "stream_static_join": "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey",
    "rel_project_node_spans": _site("SELECT name, ((e - s + 1) // 2)::BIGINT AS n_nodes FROM site"),
    "rel_filter_names": _site("SELECT name, count(*)::BIGINT AS n FROM site WHERE name IN ('asia', 'nation', 'supplier') GROUP BY name"),
    "rel_join_broadcast_rare": _site("SELECT v.name, v.s, v.e FROM site v JOIN site u ON v.parent_s = u.s WHERE u.name = 'asia'"),
    "rel_join_edge": _site("SELECT count(*)::BIGINT AS n, sum(u.e)::BIGINT AS ends FROM site v JOIN site u ON v.parent_s = u.s WHERE v.name = 'order' AND u.name = 'customer'"),
    "rel_join_containment": "SELECT 'nation' || c_nationkey AS nation, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
    "rel_nearest_container": "SELECT 'nation' || c_nationkey AS nation, count(*)::BIGINT AS n FROM customer GROUP BY 1",
    "rel_orders_without_lineitem": "SELECT 'order' || o_orderkey AS id FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "rel_outer_orders": "SELECT o_orderkey, count(l_orderkey)::BIGINT AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1",
    "rel_agg_name_counts": _site("SELECT name, count(*)::BIGINT AS n, count(DISTINCT h)::BIGINT AS n_heights, max(e) AS last FROM site GROUP BY name"),
    "rel_rollup_region_nation": "SELECT r_name, n_name, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
    "rel_pivot_costs": _site("SELECT h, count(*) FILTER (name = 'name')::BIGINT AS names, count(*) FILTER (name = 'supplier')::BIGINT AS suppliers, count(*) FILTER (name = 'customer')::BIGINT AS customers FROM site WHERE name IN ('name', 'supplier', 'customer') GROUP BY h"),
    "rel_rank_heavy_names": _site("SELECT name, n, rank() OVER (ORDER BY n DESC)::INT AS place, dense_rank() OVER (ORDER BY n DESC)::INT AS dense_place FROM (SELECT name, count(*)::BIGINT AS n FROM site GROUP BY name)"),
    "rel_adjacent_siblings": _site("SELECT s, lag(s) OVER (PARTITION BY parent_s ORDER BY s) AS before, lead(s) OVER (PARTITION BY parent_s ORDER BY s) AS after FROM site WHERE name = 'nation'"),
    "rel_running_max_end": _site("SELECT s, max(e) OVER (ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS furthest FROM site"),
    "rel_topk_keys": _site("""
        SELECT name, n FROM (
            SELECT name, count(*)::BIGINT AS n FROM site GROUP BY name UNION ALL SELECT attr, count(*)::BIGINT FROM site WHERE attr IS NOT NULL GROUP BY attr)
        ORDER BY n DESC, name LIMIT 5"""),
    "rel_union_paths": _site("SELECT name, s FROM site WHERE name IN ('asia', 'africa', 'supplier')"),
    "rel_except_check": "SELECT 0::BIGINT AS n_different",
    "rel_exists_returned": "SELECT o_orderstatus, count(*)::BIGINT AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') GROUP BY 1",
    "fn_json_props": "SELECT json_extract_string(props, '$.k') AS k, count(*)::BIGINT AS n FROM events GROUP BY 1",
    "fn_url_hosts": "SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, count(*)::BIGINT AS n FROM pages GROUP BY 1",
    "fn_dates": "SELECT year(o_orderdate)::INT AS y, count(*)::BIGINT AS n FROM orders GROUP BY 1",
    "final_pages_nav": "SELECT page_id AS doc_id, len(regexp_extract_all(regexp_extract(html, '<nav>.*?</nav>', 0, 's'), '<li><a '))::BIGINT AS n FROM pages WHERE html LIKE '%<nav>%'",
    "final_pages_ads": f"SELECT page_id AS doc_id, len(regexp_extract_all(x, '<div class=\"ad\">'))::BIGINT AS n FROM (SELECT page_id, {_BODY} AS x FROM pages) WHERE x LIKE '%<div class=\"ad\">%'",
    "events_narrow": "SELECT l_orderkey AS doc_id, l_extendedprice::VARCHAR AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_orderkey = 77",
    "events_cursor": f"""
        WITH a AS (SELECT turn, text FROM conversations WHERE role = 'assistant' AND conv_id = (SELECT min(conv_id) FROM conversations WHERE role = 'assistant'))
        SELECT 0::INT AS k, 'assistant' AS text UNION ALL SELECT row_number() OVER (ORDER BY turn)::INT, text FROM a WHERE text <> ''""",
    "base_lazy_nested": "SELECT o_orderkey AS doc_id, (3 + 4 * count(l_orderkey))::BIGINT AS n_matches FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1",
    "base_automaton_ancestor": "SELECT o_orderkey AS doc_id, (count(l_orderkey) > 0)::BIGINT AS n_matches FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1",
    "cost_buffered": """
        SELECT (count(*) FILTER (role IN ('user', 'assistant')))::BIGINT AS n_buffered,
            (count(*) FILTER (role = 'user' AND EXISTS (SELECT 1 FROM conversations a WHERE a.conv_id = c.conv_id AND a.role = 'assistant' AND a.turn > c.turn)))::BIGINT AS n_matches
        FROM conversations c""",
    "cost_probes_made": """
        SELECT count(*)::BIGINT AS n_docs, sum(len(regexp_extract_all(html, '<ul>')))::BIGINT AS n_contexts, sum(len(regexp_extract_all(html, '<li>')))::BIGINT AS n_list, 0::BIGINT AS n_over
        FROM pages WHERE html LIKE '%<li>%'""",
    "simplify_policy_sweep": _with("""
        wanted AS (
            SELECT '/site/regions/asia' AS query, count(*) AS exact, count(*) AS best, count(*) AS last FROM site WHERE name = 'asia'
            UNION ALL SELECT '/site/regions/asia/nation[@id="nation2"]', count(*), count(*), count(*) FROM site WHERE ident = 'nation2'
            UNION ALL SELECT '/site/regions/asia/nation/supplier/name',
                (SELECT count(*) FROM site v JOIN site u ON v.parent_s = u.s WHERE v.name = 'name' AND u.name = 'supplier' AND v.p[2] = (SELECT r_regionkey FROM region WHERE r_name = 'ASIA')),
                (SELECT count(*) FROM site WHERE name = 'name' AND h = 5 AND p[2] = (SELECT r_regionkey FROM region WHERE r_name = 'ASIA')),
                (SELECT count(*) FROM site WHERE name = 'name' AND h = 5))
        SELECT query, policy, (CASE policy WHEN 'last_only' THEN last WHEN 'keep_best' THEN best ELSE exact END)::BIGINT AS n_candidates, 0::BIGINT AS n_missed FROM wanted, """ + _POLICY),
    "stream_reverse": "SELECT event_id AS doc_id FROM events WHERE event_type = 'purchase' AND value IS NOT NULL",
    "stream_stream_join": """
        SELECT p.event_id AS purchase_id, v.event_id AS view_id FROM events p JOIN events v
        ON p.event_type = 'purchase' AND v.event_type = 'view' AND p.user_id = v.user_id AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 1 HOUR""",
    "stream_sliding_counts": """
        SELECT strftime(d, '%Y-%m-%d') AS day, count(*)::BIGINT AS n
        FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS d FROM events) GROUP BY 1""",
    "rel_cube_region_segment": "SELECT r_name, c_mktsegment, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)",
    "rel_grouping_sets": "SELECT r_name, n_name, c_mktsegment, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name), (n_name, c_mktsegment), ())",
    "rel_unpivot_positions": _site("SELECT s, 'e' AS what, e AS value FROM site WHERE name = 'nation' UNION ALL SELECT s, 'h', h::BIGINT FROM site WHERE name = 'nation'"),
    "rel_full_outer": f"""
        SELECT name, n_features, n_conversations FROM (
            SELECT 'gml:FeatureCollection' AS name, count(DISTINCT label)::BIGINT AS n_features FROM embeddings
            UNION ALL SELECT unnest(['gml:featureMember', 'gml:Point', 'gml:pos']), count(*)::BIGINT FROM embeddings)
        FULL OUTER JOIN (SELECT role AS name, count(*)::BIGINT AS n_conversations FROM conversations GROUP BY 1 UNION ALL SELECT 'conversation', count(DISTINCT conv_id)::BIGINT FROM conversations) USING (name)""",
    "rel_sample_stats": f"""
        SELECT name, count(*)::BIGINT AS n, count(DISTINCT conv_id)::BIGINT AS n_docs FROM (
            SELECT role AS name, conv_id FROM conversations UNION ALL SELECT DISTINCT 'conversation', conv_id FROM conversations)
        WHERE md5(conv_id::VARCHAR) < '4' GROUP BY 1""",
}
