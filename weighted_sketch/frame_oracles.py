"""DuckDB SQL for the relational operators."""

from __future__ import annotations

from .oracles import ORDERS, S, dense, flag, total, u, wide

SQL: dict[str, str] = {}
_y96 = "(SELECT * FROM orders WHERE year(o_orderdate) = 1996)"
_q = lambda n: f"SELECT o_custkey FROM {_y96} WHERE quarter(o_orderdate) = {n}"
_est = f"SELECT set_id, {S - 1} / sum(v) AS estimate FROM ({dense(ORDERS, S)}) GROUP BY set_id"

SQL["op_scan_pruned"] = "SELECT l_partkey, l_shipdate FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-02-01'"
SQL["op_scan_range"] = f"SELECT event_id % 7 AS first, count(*) AS n, round(sum(-ln({u('e', 'event_id', '1')})), 3) AS e FROM events GROUP BY 1"
SQL["op_sink_parquet_partitioned"] = f"SELECT k, round(v * 1e9, 3) AS v_nano FROM ({dense(ORDERS, S)}) WHERE set_id = 'Q1'"
SQL["op_sink_json_csv_orc"] = f"""SELECT kind, ("Q1" = low)::BIGINT + 2 * ("Q2" = low)::BIGINT AS mask, count(*) AS hits FROM ({wide(ORDERS, ["Q1", "Q2"], S)}), (SELECT unnest(['json', 'csv', 'orc']) AS kind) GROUP BY ALL"""
SQL["op_project_weight"] = "SELECT c_custkey, c_acctbal + 1000 AS weight, CASE WHEN c_acctbal < 0 THEN 'debit' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS tag FROM customer"
SQL["op_filter_predicates"] = "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus = 'O' AND o_orderpriority LIKE '%-%' AND regexp_matches(o_orderpriority, '^[1-3]') AND o_custkey IS NOT NULL"
SQL["op_join_broadcast"] = "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"
SQL["op_join_sort_merge"] = "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"
SQL["op_join_shuffle_hash"] = "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"
_year = lambda y, n: f"(SELECT o_custkey, count(*) AS {n} FROM orders WHERE year(o_orderdate) = {y} GROUP BY 1)"
for _how, _name in (("LEFT", "op_join_left"), ("RIGHT", "op_join_right"), ("FULL", "op_join_full")):
    SQL[_name] = f"SELECT o_custkey, before, after FROM {_year(1995, 'before')} {_how} JOIN {_year(1996, 'after')} USING (o_custkey)"
SQL["op_join_semi"] = f"SELECT DISTINCT o_custkey FROM ({_q(1)}) WHERE o_custkey IN ({_q(2)})"
SQL["op_join_anti"] = f"SELECT DISTINCT o_custkey FROM ({_q(1)}) WHERE o_custkey NOT IN ({_q(2)})"
SQL["op_join_cross_positions"] = f"SELECT k, round(min(-ln({u('e', 'p_partkey', 'k')})), 9) AS v FROM part, range(1, 17) t(k) GROUP BY k"
SQL["op_join_theta"] = f"""SELECT k FROM ({wide(ORDERS, ["Q1", "Q2"], S)}) WHERE "Q1" < "Q2" """
SQL["op_join_range"] = "SELECT slot, count(*) AS n FROM events, (VALUES ('night', 0, 6), ('day', 6, 18), ('lunch', 11, 14), ('evening', 18, 24)) s(slot, low, high) WHERE hour(ts) >= low AND hour(ts) < high GROUP BY 1"
SQL["op_join_asof"] = "SELECT event_id, price AS last_price FROM (SELECT * FROM events) e ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_totalprice) AS price FROM orders GROUP BY 1, 2) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate"
SQL["op_join_interval"] = "SELECT c.event_id AS c_id, p.event_id AS p_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR"
SQL["op_join_self_kv"] = f"WITH sk AS ({dense(ORDERS, S)}) SELECT a.set_id AS a, b.set_id AS b, count(*) AS shared FROM sk a JOIN sk b ON a.k = b.k AND a.v = b.v AND a.set_id < b.set_id GROUP BY 1, 2"
SQL["op_join_null_safe"] = "SELECT CASE WHEN c_acctbal > 0 THEN c_mktsegment END AS s, count(*) AS n, count(*) AS m FROM customer GROUP BY 1"
SQL["op_agg_basic"] = "SELECT l_returnflag, min(l_quantity) AS low, max(l_quantity) AS high, sum(l_quantity) AS total, count(l_quantity) AS n, round(avg(l_quantity), 6) AS mean, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_quantity), 6) AS variance FROM lineitem GROUP BY 1"
SQL["op_agg_distinct"] = "SELECT o_orderpriority, count(*) AS customers, round(sum(c_acctbal), 2) AS weight FROM (SELECT DISTINCT o_orderpriority, o_custkey, c_acctbal FROM orders JOIN customer ON o_custkey = c_custkey) GROUP BY 1"
SQL["op_agg_filter"] = f"SELECT count(*) FILTER ({flag('Q1')}) AS q1, count(*) FILTER ({flag('Q1')} AND {flag('Q2')}) AS both, count(*) FILTER (NOT {flag('Q3')}) AS not_q3 FROM ({wide(ORDERS, ['Q1', 'Q2', 'Q3'], S)})"
SQL["op_agg_bool_or_tags"] = f"SELECT mask, in_q1, in_q2, count(*) AS customers FROM (SELECT o_custkey, bit_or((1 << (quarter(o_orderdate) - 1))::INT) AS mask, bool_or(quarter(o_orderdate) = 1) AS in_q1, bool_or(quarter(o_orderdate) = 2) AS in_q2 FROM {_y96} GROUP BY 1) GROUP BY ALL"
_levels = f"(SELECT n_regionkey, n_name, c_mktsegment, -ln({u('e', 'c_custkey', '1')}) AS v FROM customer JOIN nation ON c_nationkey = n_nationkey)"
SQL["op_grouping_sets"] = f"SELECT n_regionkey, n_name, round(min(v) * 1e9, 3) AS low, grouping(n_regionkey, n_name)::INT AS level FROM {_levels} GROUP BY GROUPING SETS ((n_regionkey, n_name), (n_regionkey), ())"
SQL["op_rollup"] = f"SELECT n_regionkey, n_name, round(min(v) * 1e9, 3) AS low, count(*) AS n FROM {_levels} GROUP BY ROLLUP (n_regionkey, n_name)"
SQL["op_cube"] = f"SELECT n_regionkey, c_mktsegment, round(min(v) * 1e9, 3) AS low, count(*) AS n FROM {_levels} GROUP BY CUBE (n_regionkey, c_mktsegment)"
SQL["op_pivot"] = "SELECT substr(o_orderpriority, 1, 1) AS p, " + ", ".join(f"round(sum(o_totalprice) FILTER (quarter(o_orderdate) = {i}), 2) AS q{i}" for i in range(1, 5)) + f" FROM {_y96} GROUP BY 1"
SQL["op_agg_sort_based"] = "SELECT source, array_to_string(list_sort(list(DISTINCT lang)), ',') AS langs, array_to_string(list_sort(list(doc_id))[1:5], ',') AS first_ids FROM documents GROUP BY 1"
SQL["op_agg_min_by_having"] = "SELECT o_custkey, count(*) AS n, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first_order FROM orders GROUP BY 1 HAVING count(*) >= 12"
SQL["op_window_running"] = "SELECT p_partkey, round(coalesce(sum(p_retailprice) OVER (ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0), 2) AS weight_before FROM part"
_w = "OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey)"
SQL["op_window_rank"] = f"SELECT o_orderkey, row_number() {_w} AS rn, rank() {_w} AS rk, dense_rank() {_w} AS dr, ntile(4) {_w} AS quartile, round(percent_rank() {_w}, 9) AS pr, round(cume_dist() {_w}, 9) AS cd FROM orders"
SQL["op_window_lag_lead"] = "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"
SQL["op_window_first_last"] = "SELECT user_id, arg_min(event_type, (ts, event_id)) AS first_type, arg_max(event_type, (ts, event_id)) AS last_type FROM events GROUP BY 1"
SQL["op_window_range_frame"] = f"SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_orderpriority ORDER BY datediff('day', DATE '1996-01-01', o_orderdate::DATE) RANGE BETWEEN 3 PRECEDING AND CURRENT ROW), 2) AS trailing FROM {_y96}"
SQL["op_window_moving"] = "SELECT event_id, round(avg(value) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS moving FROM events"
SQL["op_sort_total"] = f"SELECT set_id, round(estimate, 2) AS estimate FROM ({_est})"
SQL["op_sort_within"] = "SELECT p_brand, min(p_partkey) AS low, count(*) AS n FROM part GROUP BY 1"
SQL["op_topk"] = f"SELECT set_id, round(estimate, 2) AS estimate FROM ({_est}) ORDER BY estimate DESC, set_id LIMIT 5"
SQL["op_topk_group"] = "SELECT c_mktsegment, r, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3"
SQL["op_limit_offset"] = "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10 OFFSET 5"
SQL["op_union_all"] = f"SELECT o_custkey, count(*) AS n FROM ({_q(1)} UNION ALL {_q(2)}) GROUP BY 1"
SQL["op_union_distinct"] = f"{_q(1)} UNION {_q(2)}"
SQL["op_union_by_name"] = "SELECT c_custkey AS id, c_name AS name, NULL::DOUBLE AS balance FROM customer UNION ALL SELECT s_suppkey, s_name, s_acctbal FROM supplier"
SQL["op_intersect"] = f"{_q(1)} INTERSECT {_q(2)}"
SQL["op_intersect_all"] = f"SELECT o_custkey, count(*) AS n FROM ({_q(1)} INTERSECT ALL {_q(2)}) GROUP BY 1"
SQL["op_except"] = f"{_q(1)} EXCEPT {_q(2)}"
SQL["op_except_all"] = f"SELECT o_custkey, count(*) AS n FROM ({_q(1)} EXCEPT ALL {_q(2)}) GROUP BY 1"
SQL["op_string_funcs"] = "SELECT page_id, substr(md5(url), 1, 8) AS h, regexp_extract(url, '^https?://([^/?]+)', 1) AS host, lower(string_split(url, '/')[-1]) AS tail, length(url) AS n, lpad(page_id::VARCHAR, 6, '0') AS padded, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, len(string_split(url, '/')) AS parts, 'x' AS t FROM pages"
SQL["op_element_key"] = "SELECT DISTINCT length(l_orderkey::VARCHAR) || ':' || l_orderkey || '|' || length(l_linenumber::VARCHAR) || ':' || l_linenumber AS elem FROM lineitem"
SQL["op_date_funcs"] = "SELECT event_id, hour(ts) AS h, quarter(ts) AS q, year(ts) AS y, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS trunc, datediff('day', DATE '2023-12-31', ts::DATE) AS days, strftime(ts + INTERVAL 90 MINUTE, '%Y-%m-%d %H:%M:%S') AS later FROM events"
SQL["op_math_funcs"] = "SELECT p_partkey, round(ln(p_retailprice), 9) AS ln, round(ln(1 + p_retailprice), 9) AS log1p, round(exp(-p_retailprice / 1000), 9) AS exp, round(sqrt(p_retailprice), 9) AS root, round(power(p_retailprice, 1.5), 3) AS power, greatest(p_size, 25) AS high, least(p_size, 25) AS low, floor(p_retailprice)::BIGINT AS floor, ceil(p_retailprice)::BIGINT AS ceil, p_partkey << 2 AS left, bit_count(p_partkey)::INT AS bits FROM part"
SQL["op_array_funcs"] = f"SELECT set_id, list_min(v) AS low, list_max(v) AS high, len(list_filter(v, lambda x: x < 100)) AS small, round(list_sum(v), 2) AS total, v[3] AS third, 4 AS sliced, list_max(v) > 1e6 AS any_large FROM (SELECT set_id, list(round(v * 1e9, 3) ORDER BY k) AS v FROM ({dense(ORDERS, S)}) GROUP BY 1)"
SQL["op_map_funcs"] = "SELECT p_partkey, feature, weight FROM (SELECT p_partkey, unnest(['price', 'size', 'one']) AS feature, unnest([p_retailprice, p_size::DOUBLE, 1.0]) AS weight FROM part) WHERE weight > 5"
SQL["op_struct_json"] = "SELECT event_id, json_extract(props, '$.k')::INT AS k, json_extract_string(props, '$.k') AS k_text, '{\"id\":' || event_id || ',\"k\":' || json_extract_string(props, '$.k') || '}' AS json FROM events"
SQL["op_subquery_scalar"] = "SELECT o_orderpriority, round(sum(o_totalprice) / (SELECT sum(o_totalprice) FROM orders), 9) AS share FROM orders GROUP BY 1"
SQL["op_subquery_exists"] = "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000) AND c_nationkey IN (SELECT c_nationkey FROM customer WHERE c_acctbal > 9000)"
SQL["op_cte"] = f"WITH d AS (SELECT quarter(o_orderdate) AS q, count(DISTINCT o_custkey) AS n FROM {_y96} GROUP BY 1) SELECT q, n FROM d WHERE n > (SELECT min(n) FROM d)"
SQL["op_recursive_cte"] = f"SELECT p_partkey AS elem, k, round(sum(-ln({u('e', 'p_partkey', 'k')}) / (8 - k + 1)) OVER (PARTITION BY p_partkey ORDER BY k), 9) AS x FROM part, range(1, 9) t(k)"
SQL["op_nulls_casts"] = "SELECT c_custkey, try_cast(substr(c_name, 10) AS BIGINT) AS number, CASE WHEN c_acctbal > 0 THEN c_acctbal ELSE 0.0 END AS positive, true AS known, trunc(c_acctbal)::INT AS whole FROM customer"
SQL["op_udf_scalar"] = total(dense(ORDERS, S), S)
SQL["op_udaf_grouped"] = total(f"SELECT 'quarters' AS set_id, k, min(v) AS v FROM ({dense(ORDERS, S)}) WHERE set_id LIKE 'Q%' GROUP BY k", S)
SQL["op_udtf_positions"] = f"SELECT p_partkey AS elem, k, round(-ln({u('e', 'p_partkey', 'k')}) / p_retailprice * 1e9, 3) AS v_nano FROM part, range(1, 5) t(k)"
SQL["op_map_in_arrow"] = "SELECT count(*) AS n, min(p_retailprice) AS low FROM part"
_seg = lambda c: dense(f"SELECT c_mktsegment AS set_id, c_custkey AS elem, 1.0 AS weight FROM customer WHERE {c}", S)
SQL["op_cogroup"] = f"SELECT a.set_id, sum((a.v = b.v)::INT) / {S} AS jaccard FROM ({_seg('c_acctbal > 0')}) a JOIN ({_seg('c_acctbal > 2000')}) b ON a.set_id = b.set_id AND a.k = b.k GROUP BY 1"
SQL["op_checkpoint_cache"] = f"SELECT set_id, count(*) AS n FROM ({dense(ORDERS, S)}) GROUP BY 1"
