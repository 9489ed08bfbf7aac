"""Queries around the miner that read alike in Spark SQL and DuckDB; {table} marks stand for the given tables.

Each entry is one text for both engines, or a pair (Spark, DuckDB) where a function has another name.
"""

from __future__ import annotations

CATALOGUE: dict[str, str | tuple[str, str]] = {
    # scans, projections, predicates
    "src_prune": "SELECT l_orderkey, l_quantity FROM {lineitem} WHERE l_quantity > 45 AND l_returnflag = 'R'",
    "predicates": "SELECT o_orderkey, o_orderpriority FROM {orders} WHERE o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus LIKE 'F%' AND o_totalprice BETWEEN 1000 AND 300000 AND o_custkey IS NOT NULL",
    "null_safe": ("SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM {events} WHERE NOT (nullif(event_type, 'view') <=> NULL) GROUP BY event_type", "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM {events} WHERE nullif(event_type, 'view') IS DISTINCT FROM NULL GROUP BY event_type"),
    "regex_predicate": ("SELECT p_partkey FROM {part} WHERE p_type RLIKE '^[A-Z]' AND p_size % 7 = 0", "SELECT p_partkey FROM {part} WHERE regexp_matches(p_type, '^[A-Z]') AND p_size % 7 = 0"),
    "case_labels": "SELECT p_partkey, CASE WHEN p_size <= 25 THEN 'Ps' ELSE 'Pl' END AS label FROM {part}",
    # joins
    "code_labels": "SELECT e.event_id, c.code FROM {events} e JOIN (SELECT event_type, CAST(row_number() OVER (ORDER BY count(*) DESC, event_type) - 1 AS BIGINT) AS code FROM {events} GROUP BY event_type) c ON e.event_type = c.event_type",
    "region_joins": "SELECT r_name, CAST(count(*) AS BIGINT) AS n FROM {supplier} JOIN {nation} ON s_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY r_name",
    "graphs_supporting": "SELECT o_orderkey FROM {orders} WHERE EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')",
    "orders_without_lines": "SELECT o_orderkey FROM {orders} WHERE NOT EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey)",
    "full_outer_compare": "SELECT coalesce(a.k, b.k) AS k, CAST(coalesce(a.n, 0) AS BIGINT) AS n_cust, CAST(coalesce(b.n, 0) AS BIGINT) AS n_supp FROM (SELECT c_nationkey AS k, count(*) AS n FROM {customer} WHERE c_nationkey < 15 GROUP BY c_nationkey) a FULL OUTER JOIN (SELECT s_nationkey AS k, count(*) AS n FROM {supplier} WHERE s_nationkey > 5 GROUP BY s_nationkey) b ON a.k = b.k",
    "gap_edges_range": ("SELECT a.event_id AS a, b.event_id AS b FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 12 HOURS AND a.event_type = 'error'", "SELECT a.event_id AS a, b.event_id AS b FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 12 HOUR AND a.event_type = 'error'"),
    "last_error_asof": (
        "SELECT event_id, err FROM (SELECT event_id, event_type, max_by(CASE WHEN event_type = 'error' THEN event_id END, CASE WHEN event_type = 'error' THEN struct(ts, event_id) END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS err FROM {events}) q WHERE event_type = 'purchase' AND err IS NOT NULL",
        "SELECT p.event_id, e.event_id AS err FROM (SELECT * FROM {events} WHERE event_type = 'purchase') p ASOF JOIN (SELECT * FROM {events} WHERE event_type = 'error') e ON p.user_id = e.user_id AND p.ts >= e.ts",
    ),
    "lateral_edges": ("SELECT conv_id, turn, w FROM {conversations} LATERAL VIEW explode(slice(split(text, ' '), 1, 2)) t AS w", "SELECT conv_id, turn, unnest(list_slice(string_split(text, ' '), 1, 2)) AS w FROM {conversations}"),
    # aggregates
    "support_rollup": "SELECT l_returnflag, l_linestatus, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS graphs, CAST(grouping(l_returnflag) + grouping(l_linestatus) AS BIGINT) AS level FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "support_cube": "SELECT l_returnflag, l_linestatus, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS graphs FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)",
    "support_sets": "SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS BIGINT) AS n FROM {orders} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
    "graph_stats": "SELECT round(stddev_samp(n), 6) AS sd, round(corr(n, f), 6) AS corr, round(avg(n), 6) AS mean FROM (SELECT CAST(count(*) AS DOUBLE) AS n, CAST(count(DISTINCT l_returnflag) AS DOUBLE) AS f FROM {lineitem} GROUP BY l_orderkey) q",
    "filtered_aggregate": "SELECT user_id, CAST(count(*) FILTER (WHERE event_type = 'error') AS BIGINT) AS errors, CAST(count(*) AS BIGINT) AS n, bool_or(event_type = 'purchase') AS bought FROM {events} GROUP BY user_id",
    "labels_list": ("SELECT user_id, array_join(array_sort(collect_set(event_type)), ',') AS kinds FROM {events} GROUP BY user_id", "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS kinds FROM {events} GROUP BY user_id"),
    "latest_by": ("SELECT user_id, max_by(event_id, struct(ts, event_id)) AS last_event FROM {events} GROUP BY user_id", "SELECT user_id, max_by(event_id, (ts, event_id)) AS last_event FROM {events} GROUP BY user_id"),
    "having_hubs": "SELECT l_suppkey, CAST(count(DISTINCT l_orderkey) AS BIGINT) AS graphs FROM {lineitem} GROUP BY l_suppkey HAVING count(DISTINCT l_orderkey) > 500",
    # windows
    "label_rank": "SELECT p_type, CAST(n AS BIGINT) AS n, CAST(row_number() OVER (ORDER BY n DESC, p_type) AS BIGINT) AS rn, CAST(rank() OVER (ORDER BY n DESC) AS BIGINT) AS rk, CAST(dense_rank() OVER (ORDER BY n DESC) AS BIGINT) AS dr, round(percent_rank() OVER (ORDER BY n DESC), 6) AS pr, CAST(ntile(4) OVER (ORDER BY n DESC, p_type) AS BIGINT) AS quarter FROM (SELECT p_type, count(*) AS n FROM {part} GROUP BY p_type) q",
    "session_edges": "SELECT event_id, coalesce(lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS next_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM {events}",
    "running_support": "SELECT l_orderkey, l_linenumber, l_partkey, CAST(count(*) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM {lineitem}",
    "moving_value": "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 4) AS mean FROM {events}",
    "range_gap": ("SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS n FROM {events}",) * 2,
    "first_last_turn": "SELECT DISTINCT conv_id, first_value(role) OVER w AS first_role, last_value(role) OVER w AS last_role, nth_value(role, 2) OVER w AS second_role FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "share_of_total": "SELECT o_orderstatus, round(CAST(count(*) AS DOUBLE) / sum(count(*)) OVER (), 6) AS share FROM {orders} GROUP BY o_orderstatus",
    # sorts, limits
    "topk_per_size": "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM {customer}) q WHERE r <= 3",
    "bottom_sizes": "SELECT p_partkey FROM {part} ORDER BY nullif(p_size, 1) ASC NULLS FIRST, p_partkey LIMIT 20",
    "offset_page": "SELECT o_orderkey FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20",
    "sample_graphs": "SELECT o_orderkey FROM {orders} WHERE (o_orderkey * 7919) % 100 < 10",
    # sets
    "winners_all": "SELECT p_type FROM {part} WHERE p_size < 5 UNION ALL SELECT p_type FROM {part} WHERE p_size > 45",
    "only_left": "SELECT l_suppkey, l_returnflag FROM {lineitem} EXCEPT SELECT l_suppkey, 'R' FROM {lineitem}",
    "intersect_all": "SELECT l_suppkey FROM {lineitem} WHERE l_returnflag = 'R' INTERSECT ALL SELECT l_suppkey FROM {lineitem} WHERE l_returnflag = 'A'",
    "except_all": "SELECT l_suppkey FROM {lineitem} EXCEPT ALL SELECT s_suppkey FROM {supplier}",
    # scalar functions
    "string_functions": "SELECT p_partkey, lower(p_name) AS low, upper(substr(p_type, 1, 3)) AS head, CAST(length(p_brand) AS BIGINT) AS n, replace(p_brand, '#', '-') AS dashed, concat_ws('|', p_brand, p_type) AS joined, trim('  x ') AS trimmed FROM {part}",
    "orient": "SELECT DISTINCT least(l_returnflag, l_linestatus) AS a, greatest(l_returnflag, l_linestatus) AS b FROM {lineitem}",
    "date_functions": ("SELECT o_orderkey, CAST(weekofyear(o_orderdate) AS BIGINT) AS week, CAST(dayofmonth(o_orderdate) AS BIGINT) AS day, CAST(year(o_orderdate) AS BIGINT) AS year, date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd') AS month FROM {orders}", "SELECT o_orderkey, CAST(weekofyear(o_orderdate) AS BIGINT) AS week, CAST(dayofmonth(o_orderdate) AS BIGINT) AS day, CAST(year(o_orderdate) AS BIGINT) AS year, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM {orders}"),
    "math_functions": "SELECT l_orderkey, l_linenumber, l_partkey, CAST(ceil(l_quantity * 0.1) AS BIGINT) AS up, round(ln(l_quantity + 1), 6) AS ln, round(power(l_discount, 2), 6) AS sq, CAST(l_partkey % 7 AS BIGINT) AS m FROM {lineitem}",
    "bit_functions": ("SELECT p_partkey, CAST(bit_count(p_partkey) AS BIGINT) AS ones, CAST(shiftleft(p_partkey, 3) AS BIGINT) AS up, p_partkey & 7 AS low FROM {part}", "SELECT p_partkey, CAST(bit_count(p_partkey) AS BIGINT) AS ones, CAST(p_partkey << 3 AS BIGINT) AS up, p_partkey & 7 AS low FROM {part}"),
    "json_functions": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {events}"),
    "array_functions": (
        "SELECT g, CAST(size(ks) AS BIGINT) AS n, CAST(aggregate(transform(ks, x -> x * 2), 0L, (a, x) -> a + x) AS BIGINT) AS doubled, CAST(size(filter(ks, x -> x % 2 = 0)) AS BIGINT) AS even, CAST(array_position(ks, element_at(ks, -1)) AS BIGINT) AS last_at FROM (SELECT l_orderkey AS g, array_sort(collect_set(l_partkey)) AS ks FROM {lineitem} GROUP BY l_orderkey) q",
        "SELECT g, CAST(len(ks) AS BIGINT) AS n, CAST(list_sum(list_transform(ks, lambda x: x * 2)) AS BIGINT) AS doubled, CAST(len(list_filter(ks, lambda x: x % 2 = 0)) AS BIGINT) AS even, CAST(list_position(ks, ks[-1]) AS BIGINT) AS last_at FROM (SELECT l_orderkey AS g, list_sort(list(DISTINCT l_partkey)) AS ks FROM {lineitem} GROUP BY l_orderkey) q",
    ),
    "map_functions": ("SELECT user_id, CAST(element_at(map_from_entries(collect_list(struct(event_type, n))), 'view') AS BIGINT) AS views FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY user_id, event_type) q GROUP BY user_id", "SELECT user_id, CAST(max(CASE WHEN event_type = 'view' THEN n END) AS BIGINT) AS views FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY user_id, event_type) q GROUP BY user_id"),
    "fold_sql": (
        "SELECT g, CAST(aggregate(reverse(ds), CAST(0 AS DECIMAL(38,0)), (acc, d) -> CAST(acc * 6 + d AS DECIMAL(38,0))) AS BIGINT) AS folded FROM (SELECT l_orderkey AS g, slice(transform(array_sort(collect_set(l_partkey)), x -> CAST(x % 6 AS INT)), 1, 12) AS ds FROM {lineitem} GROUP BY l_orderkey) q",
        "SELECT g, CAST(list_sum(list_transform(ds, lambda d, i: d * CAST(power(6, i - 1) AS BIGINT))) AS BIGINT) AS folded FROM (SELECT l_orderkey AS g, list_slice(list_transform(list_sort(list(DISTINCT l_partkey)), lambda x: CAST(x % 6 AS INT)), 1, 12) AS ds FROM {lineitem} GROUP BY l_orderkey) q",
    ),
}
