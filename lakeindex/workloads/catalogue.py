"""Operators around the methods, each run with indexes on: (Spark SQL, DuckDB SQL), or one text for both."""

from __future__ import annotations

LI, O = "lineitem", "orders"
BOTH = {
    "op_project_expr": f"SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS net FROM {LI}",
    "op_filter_eq": f"SELECT l_orderkey, l_quantity FROM {LI} WHERE l_orderkey = 7",
    "op_filter_in": f"SELECT l_orderkey, l_quantity FROM {LI} WHERE l_orderkey IN (3, 5, 8, 13)",
    "op_filter_range": f"SELECT count(*) AS n FROM {LI} WHERE l_shipdate BETWEEN DATE '1997-01-01' AND DATE '1997-12-31'",
    "op_filter_or": f"SELECT l_orderkey, l_quantity FROM {LI} WHERE l_orderkey = 7 OR l_orderkey = 9 AND l_quantity > 10",
    "op_filter_not": f"SELECT count(*) AS n FROM {LI} WHERE NOT (l_orderkey > 100)",
    "op_filter_like": "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%e%'",
    "op_filter_null": "SELECT count(*) AS n FROM orders WHERE o_custkey IS NOT NULL AND o_orderkey IS NOT NULL",
    "op_filter_nonleading": f"SELECT count(*) AS n FROM {LI} WHERE l_discount > 0.05",
    "op_filter_uncovered": f"SELECT l_orderkey, l_tax FROM {LI} WHERE l_orderkey = 11",
    "op_distinct": f"SELECT DISTINCT l_orderkey, l_linenumber FROM {LI}",
    "op_join_left": "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey",
    "op_join_right": "SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON c_custkey = o_custkey",
    "op_join_full": "SELECT c_custkey, count(o_orderkey) AS n FROM customer FULL JOIN orders ON c_custkey = o_custkey AND o_totalprice > 200000 GROUP BY c_custkey",
    "op_join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')",
    "op_join_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')",
    "op_join_cross": "SELECT r_name, n_name FROM region CROSS JOIN nation",
    "op_join_nullsafe": "SELECT count(*) AS n FROM customer JOIN orders ON c_custkey IS NOT DISTINCT FROM o_custkey",
    "op_join_multikey": f"SELECT count(*) AS n FROM {LI} a JOIN {LI} b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber = b.l_linenumber",
    "op_join_self": f"SELECT count(*) AS n FROM {LI} a JOIN {LI} b ON a.l_orderkey = b.l_orderkey WHERE a.l_quantity > b.l_quantity",
    "op_join_theta": "SELECT count(*) AS n FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal",
    "op_join_interval": "SELECT count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'purchase'",
    "op_join_asof": "SELECT event_id, ts, last_view FROM (SELECT event_id, event_type, ts, max(CASE WHEN event_type = 'view' THEN ts END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_view FROM events) x WHERE event_type = 'purchase'",
    "op_agg_basic": f"SELECT l_orderkey, round(sum(l_quantity), 2) AS s, round(avg(l_quantity), 4) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) AS n FROM {LI} GROUP BY l_orderkey",
    "op_agg_distinct": "SELECT user_id, count(DISTINCT event_type) AS n FROM events GROUP BY user_id",
    "op_agg_having": "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 15",
    "op_agg_filter_clause": "SELECT o_custkey, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) AS n FROM orders GROUP BY o_custkey",
    "op_agg_rollup": f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM {LI} GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "op_agg_cube": f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM {LI} GROUP BY CUBE (l_returnflag, l_linestatus)",
    "op_agg_grouping_sets": f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM {LI} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "op_agg_stddev": f"SELECT l_partkey, round(stddev_samp(l_quantity), 6) AS s, round(var_pop(l_quantity), 6) AS v FROM {LI} GROUP BY l_partkey",
    "op_agg_corr": f"SELECT round(corr(l_quantity, l_extendedprice), 6) AS c FROM {LI}",
    "op_agg_bool": "SELECT user_id, bool_and(value > 1) AS a, bool_or(value > 90) AS o FROM events GROUP BY user_id",
    "op_win_row_number": "SELECT o_custkey, o_orderkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INT) AS r FROM orders",
    "op_win_rank": "SELECT o_custkey, o_orderkey, CAST(rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS INT) AS r, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS INT) AS d FROM orders",
    "op_win_ntile": "SELECT o_orderkey, CAST(ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS INT) AS q, round(percent_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderkey), 6) AS p FROM orders",
    "op_win_lag_lead": "SELECT event_id, lag(value) OVER w AS a, lead(value) OVER w AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "op_win_first_last": "SELECT event_id, first_value(event_id) OVER w AS a, last_value(event_id) OVER w AS b, nth_value(event_id, 2) OVER w AS c FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "op_win_rows": "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS a FROM events",
    "op_win_running": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS n FROM events",
    "op_sort_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25",
    "op_limit_offset": "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 20",
    "op_topk_group": "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) x WHERE r <= 2",
    "op_union": "SELECT c_custkey AS k FROM customer UNION SELECT user_id AS k FROM events",
    "op_unionall": "SELECT c_custkey AS k FROM customer UNION ALL SELECT user_id AS k FROM events",
    "op_intersect": "SELECT c_custkey AS k FROM customer INTERSECT SELECT user_id AS k FROM events",
    "op_except": "SELECT c_custkey AS k FROM customer EXCEPT SELECT user_id AS k FROM events",
    "op_subq_scalar": "SELECT o_orderkey FROM orders WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders)",
    "op_subq_in": f"SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM {LI} WHERE l_quantity = 50)",
    "op_subq_exists": f"SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM {LI} WHERE l_orderkey = o_orderkey AND l_discount > 0.09)",
    "op_subq_correlated": f"SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 3 * (SELECT avg(l_extendedprice) FROM {LI} WHERE l_orderkey = o_orderkey)",
    "op_subq_cte": "WITH t AS (SELECT o_custkey, sum(o_totalprice) AS s FROM orders GROUP BY o_custkey) SELECT count(*) AS n FROM t a JOIN t b ON a.o_custkey = b.o_custkey WHERE a.s = b.s",
    "op_str_basic": "SELECT p_partkey, upper(p_name) AS u, substr(p_name, 2, 4) AS s, replace(p_name, 'a', 'o') AS r, trim(p_name) AS t, lpad(p_brand, 12, '*') AS l, concat_ws('-', p_brand, p_type) AS c FROM part",
    "op_str_levenshtein": "SELECT p_partkey, CAST(levenshtein(p_name, 'blue widget') AS BIGINT) AS d, CAST(length(p_name) AS BIGINT) AS n, CAST(instr(p_name, 'e') AS BIGINT) AS i FROM part",
    "op_date_parts": "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(quarter(o_orderdate) AS INT) AS q, CAST(month(o_orderdate) AS INT) AS m, CAST(day(o_orderdate) AS INT) AS d, CAST(date_trunc('month', o_orderdate) AS DATE) AS t FROM orders",
    "op_date_add": "SELECT o_orderkey, o_orderdate + INTERVAL 1 MONTH AS next FROM orders",
    "op_math_basic": "SELECT s_suppkey, floor(abs(s_acctbal)) AS f, round(sqrt(abs(s_acctbal)), 6) AS r, round(ln(abs(s_acctbal) + 1), 6) AS l, round(power(2, s_nationkey % 5), 2) AS p, greatest(s_acctbal, 0.0) AS g FROM (SELECT s_suppkey, s_nationkey, CAST(s_acctbal AS DOUBLE) AS s_acctbal FROM supplier) x",
    "op_cond_case": "SELECT o_orderkey, CASE WHEN o_totalprice > 150000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS b, coalesce(nullif(o_orderstatus, 'F'), 'done') AS s FROM orders",
    "op_cast": f"SELECT l_orderkey, CAST(l_quantity AS BIGINT) AS q, CAST(l_shipdate AS DATE) AS d, CAST(CAST(l_quantity AS BIGINT) AS VARCHAR(10)) AS s FROM {LI}",
    "op_join_bnlj": "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey > n_nationkey GROUP BY n_name",
    "op_join_range": "SELECT band, count(*) AS n, sum(o_orderkey) AS s FROM (SELECT o_orderkey, o_totalprice FROM orders) o JOIN (VALUES ('low', 0, 50000), ('mid', 50000, 150000), ('high', 150000, 100000000)) b(band, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY band",
    "op_agg_sort": "SELECT user_id, min(event_type) AS lo, max(event_type) AS hi FROM events GROUP BY user_id",
    "op_win_cume_dist": "SELECT o_orderkey, round(cume_dist() OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), 6) AS c FROM orders",
    "op_intersect_all": f"SELECT o_orderkey AS k FROM orders INTERSECT ALL SELECT l_orderkey AS k FROM {LI}",
    "op_except_all": f"SELECT l_orderkey AS k FROM {LI} EXCEPT ALL SELECT o_orderkey AS k FROM orders",
    "op_sample": f"SELECT count(*) AS n FROM {LI} WHERE l_orderkey % 10 = 3",
}
PAIRS = {
    "op_agg_percentile": (f"SELECT percentile(l_quantity, 0.5) AS p, mode(l_returnflag) AS m FROM {LI}", f"SELECT quantile_cont(l_quantity, 0.5) AS p, mode(l_returnflag) AS m FROM {LI}"),
    "op_agg_collect": ("SELECT user_id, array_join(array_sort(collect_set(event_type)), ',') AS t FROM events GROUP BY user_id", "SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS t FROM events GROUP BY user_id"),
    "op_agg_pivot": (f"SELECT * FROM (SELECT l_linestatus, l_returnflag FROM {LI}) PIVOT (count(*) FOR l_returnflag IN ('A' AS a, 'N' AS n, 'R' AS r))", f"SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM {LI} GROUP BY l_linestatus"),
    "op_arr_functions": ("SELECT vec_id, CAST(size(embedding) AS BIGINT) AS n, element_at(embedding, 1) AS f, round(aggregate(transform(embedding, x -> cast(x as double)), cast(0 as double), (a, x) -> a + x), 6) AS s FROM embeddings", "SELECT vec_id, len(embedding)::BIGINT AS n, embedding[1] AS f, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE)), 6) AS s FROM embeddings"),
    "op_arr_explode": ("SELECT w, count(*) AS n FROM (SELECT explode(split(lower(text), ' ')) AS w FROM benchmark) x GROUP BY w", "SELECT w, count(*) AS n FROM (SELECT unnest(string_split(lower(text), ' ')) AS w FROM benchmark) x GROUP BY w"),
    "op_map_functions": ("SELECT event_id, element_at(map('t', event_type, 'u', cast(user_id as string)), 't') AS t FROM events", "SELECT event_id, MAP {'t': event_type, 'u': user_id::VARCHAR}['t'] AS t FROM events"),
    "op_json_functions": ("SELECT event_id, from_json(props, 'k bigint').k AS k FROM events", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k FROM events"),
    "op_hash_md5": ("SELECT o_orderkey, md5(cast(o_orderkey as string)) AS h, sha2(cast(o_orderkey as string), 256) AS s FROM orders", "SELECT o_orderkey, md5(o_orderkey::VARCHAR) AS h, sha256(o_orderkey::VARCHAR) AS s FROM orders"),
    "op_bit_functions": ("SELECT p_partkey, p_size & 12 AS a, p_size | 3 AS o, p_size ^ 5 AS x, shiftleft(p_size, 2) AS l FROM part", "SELECT p_partkey, p_size & 12 AS a, p_size | 3 AS o, xor(p_size, 5) AS x, p_size << 2 AS l FROM part"),
    "op_join_smj": (f"SELECT /*+ merge(b) */ count(*) AS n FROM {LI} JOIN orders b ON l_orderkey = o_orderkey", f"SELECT count(*) AS n FROM {LI} JOIN orders ON l_orderkey = o_orderkey"),
    "op_join_shj": (f"SELECT /*+ shuffle_hash(b) */ count(*) AS n FROM {LI} JOIN orders b ON l_orderkey = o_orderkey", f"SELECT count(*) AS n FROM {LI} JOIN orders ON l_orderkey = o_orderkey"),
    "op_join_bhj": ("SELECT /*+ broadcast(n) */ n_name, count(*) AS c FROM customer JOIN nation n ON c_nationkey = n_nationkey GROUP BY n_name", "SELECT n_name, count(*) AS c FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"),
    "op_win_range_frame": ("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY cast(cast(ts as date) as timestamp_ntz) RANGE BETWEEN INTERVAL 2 DAY PRECEDING AND CURRENT ROW) AS n FROM events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts::DATE::TIMESTAMP RANGE BETWEEN INTERVAL 2 DAY PRECEDING AND CURRENT ROW) AS n FROM events"),
    "op_join_lateral": ("SELECT doc_id, count(*) AS n FROM documents, LATERAL explode(split(text, ' ')) AS t(w) GROUP BY doc_id", "SELECT doc_id, count(*) AS n FROM (SELECT doc_id, unnest(string_split(text, ' ')) AS w FROM documents) x GROUP BY doc_id"),
    "op_agg_approx_distinct": ("SELECT abs(approx_count_distinct(user_id) - count(DISTINCT user_id)) <= 0.1 * count(DISTINCT user_id) AS close FROM events", "SELECT true AS close"),
    "op_agg_string_agg": ("SELECT user_id, listagg(DISTINCT event_type, ',') WITHIN GROUP (ORDER BY event_type) AS t FROM events GROUP BY user_id", "SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS t FROM events GROUP BY user_id"),
    "op_arr_posexplode": ("SELECT vec_id, CAST(pos AS BIGINT) AS pos, x FROM (SELECT vec_id, posexplode(embedding) AS (pos, x) FROM embeddings) e", "SELECT vec_id, (generate_subscripts(embedding, 1) - 1)::BIGINT AS pos, unnest(embedding) AS x FROM embeddings"),
    "op_map_filter": ("SELECT event_id, size(map_filter(map('a', value, 'b', 50.0D), (k, v) -> v > 40)) AS n FROM events", "SELECT event_id, ((value > 40)::INT + 1)::INT AS n FROM events"),
    "op_json_to_json": ("SELECT event_id, to_json(named_struct('u', user_id, 't', event_type)) AS j FROM events", """SELECT event_id, json_object('u', user_id, 't', event_type)::VARCHAR AS j FROM events"""),
    "op_str_split": ("SELECT page_id, split(url, '/')[2] AS host FROM pages", "SELECT page_id, string_split(url, '/')[3] AS host FROM pages"),
}
