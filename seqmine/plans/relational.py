"""The relational operators that users need around mining, each as a query with the SQL that both engines run.

The tables are temporary views over Parquet, so column pruning and filter pushdown are Catalyst's."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

_P = "SELECT o.o_custkey AS cid, o.o_orderdate AS t, l.l_partkey AS part FROM orders o JOIN lineitem l ON l.l_orderkey = o.o_orderkey"
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "conversations", "labels")

#: name -> SQL for both engines.
SHARED = {
    "op_window_distribution": "SELECT p_partkey, round(percent_rank() OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey), 9) AS rank_share, nth_value(p_partkey, 2) OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_part FROM part",
    "op_scan_pruned": "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'F'",
    "op_projection_cast": "SELECT l_orderkey, l_linenumber, CAST(l_quantity AS BIGINT) AS qty, l_extendedprice * (1 - l_discount) AS net FROM lineitem",
    "op_predicates": "SELECT p_partkey FROM part WHERE (p_size BETWEEN 5 AND 20 AND p_type IN (SELECT max(p_type) FROM part)) OR p_name LIKE 'a%' OR p_brand IS NULL",
    "op_join_inner": "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "op_join_left": "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey",
    "op_join_right": "SELECT c_custkey, coalesce(o_orderkey, -1) AS o_orderkey FROM orders RIGHT JOIN customer ON o_custkey = c_custkey AND o_orderpriority = '1-URGENT'",
    "op_join_full": "SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY c_nationkey) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY s_nationkey) b ON a.k = b.k",
    "op_join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)",
    "op_join_anti": "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)",
    "op_join_theta": "SELECT a.r_name AS low, b.r_name AS high FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey",
    "op_join_self_pairs": f"SELECT x.part AS a, y.part AS b, count(*) AS n FROM ({_P}) x JOIN ({_P}) y ON x.cid = y.cid AND x.t = y.t AND x.part < y.part GROUP BY x.part, y.part",
    "op_join_range": "SELECT p.event_id AS purchase, c.event_id AS click FROM events p JOIN events c ON p.user_id = c.user_id AND c.ts < p.ts AND c.ts >= p.ts - INTERVAL 2 HOURS WHERE p.event_type = 'purchase' AND c.event_type = 'click'",
    "op_agg_hash": "SELECT p_brand, count(*) AS n, min(p_size) AS smallest, max(p_size) AS largest FROM part GROUP BY p_brand",
    "op_agg_distinct": f"SELECT part, count(DISTINCT cid) AS support FROM ({_P}) GROUP BY part HAVING count(DISTINCT cid) >= 5",
    "op_agg_rollup": "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
    "op_agg_cube": "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)",
    "op_agg_grouping_sets": "SELECT coalesce(c_mktsegment, '-') AS segment, coalesce(CAST(c_nationkey AS BIGINT), -1) AS nation, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())",
    "op_agg_min_by": "SELECT user_id, min_by(event_type, event_id) AS first_event, max_by(event_type, event_id) AS last_event FROM events GROUP BY user_id",
    "op_agg_statistics": "SELECT event_type, round(avg(value), 4) AS mean, round(stddev_samp(value), 4) AS deviation FROM events GROUP BY event_type",
    "op_agg_regression": "SELECT round(regr_slope(l_extendedprice, l_quantity), 3) AS slope, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2 FROM lineitem",
    "op_window_rank": "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "op_window_ntile": "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS quarter FROM customer",
    "op_window_lag_lead": "SELECT o_orderkey, coalesce(lag(o_orderkey) OVER w, -1) AS before, coalesce(lead(o_orderkey) OVER w, -1) AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "op_window_rows_frame": "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS recent FROM events",
    "op_window_partition": "SELECT o_orderkey, round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 6) AS share FROM orders",
    "op_sort_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5",
    "op_topk_per_group": "SELECT * FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) WHERE place <= 3",
    "op_set_union": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey AS k FROM supplier",
    "op_set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey AS k FROM supplier",
    "op_set_except": "SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '1-URGENT'",
    "op_string_functions": "SELECT p_partkey, lower(p_name) AS low, length(p_name) AS n, substring(p_brand, 1, 5) AS head, concat_ws('/', p_brand, p_type) AS both_names, trim(p_type) AS kind FROM part",
    "op_math_functions": "SELECT l_orderkey, l_linenumber, CAST(ceil(l_discount * 10) AS BIGINT) AS up, CAST(floor(l_tax * 10) AS BIGINT) AS down, greatest(l_discount, l_tax) AS more, least(l_discount, l_tax) AS less FROM lineitem",
    "op_case_expression": "SELECT event_type, CAST(sum(CASE WHEN value > 50 THEN 1 ELSE 0 END) AS BIGINT) AS high, count(*) AS n FROM events GROUP BY event_type",
    "op_recursive": "WITH RECURSIVE steps(n, v) AS (SELECT 1 AS n, CAST(sum(o_custkey) AS BIGINT) AS v FROM orders UNION ALL SELECT n + 1, v * 2 FROM steps WHERE n < 10) SELECT n, v FROM steps",
}
#: name -> (Spark SQL, DuckDB SQL) where functions go by other names.
SEPARATE = {
    "op_agg_approx_distinct": (
        "SELECT o_orderpriority, abs(approx_count_distinct(o_custkey, 0.02) - count(DISTINCT o_custkey)) <= 0.1 * count(DISTINCT o_custkey) AS close FROM orders GROUP BY o_orderpriority",
        "SELECT DISTINCT o_orderpriority, true AS close FROM orders",
    ),
    "op_map_functions": (
        "SELECT user_id, coalesce(try_element_at(m, 'click'), 0) AS clicks, cardinality(m) AS kinds FROM (SELECT user_id, map_from_entries(collect_list(struct(event_type, n))) AS m FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY user_id, event_type) GROUP BY user_id)",
        "SELECT user_id, coalesce(max(n) FILTER (WHERE event_type = 'click'), 0) AS clicks, CAST(count(*) AS INT) AS kinds FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY user_id, event_type) GROUP BY user_id",
    ),
    "op_hash_struct": (
        "SELECT s.k, s.h FROM (SELECT named_struct('k', n_nationkey, 'h', md5(n_name)) AS s FROM nation)",
        "SELECT n_nationkey AS k, md5(n_name) AS h FROM nation",
    ),
    "op_date_functions": (
        "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, datediff(o_orderdate, DATE'1995-01-01') AS days FROM orders",
        "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders",
    ),
    "op_json": (
        "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events",
        "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
    ),
    "op_regexp": (
        "SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1) AS number FROM part WHERE p_brand RLIKE '[0-9]'",
        "SELECT p_partkey, regexp_extract(p_brand, '([0-9]+)', 1) AS number FROM part WHERE regexp_matches(p_brand, '[0-9]')",
    ),
    "op_window_range_frame": (
        "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 30 DAYS PRECEDING AND CURRENT ROW) AS recent FROM orders",
        "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 30 DAYS PRECEDING AND CURRENT ROW) AS recent FROM orders",
    ),
    "op_pivot": (
        "SELECT user_id, coalesce(clicks, 0) AS clicks, coalesce(purchases, 0) AS purchases FROM (SELECT user_id, event_type, event_id FROM events) PIVOT (count(event_id) FOR event_type IN ('click' AS clicks, 'purchase' AS purchases))",
        "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'purchase') AS purchases FROM events GROUP BY user_id",
    ),
    "op_array_basket": (
        f"SELECT cid, size(b) AS n, array_contains(b, 1) AS has_one, concat_ws(',', transform(slice(array_sort(b), 1, 3), x -> CAST(x AS STRING))) AS head FROM (SELECT cid, collect_set(part) AS b FROM ({_P}) GROUP BY cid)",
        f"SELECT cid, len(b) AS n, list_contains(b, 1) AS has_one, array_to_string(list_sort(b)[1:3], ',') AS head FROM (SELECT cid, list(DISTINCT part) AS b FROM ({_P}) GROUP BY cid)",
    ),
    "op_lateral": (
        "SELECT c.conv_id, c.turn, w.word FROM conversations c, LATERAL explode(split(c.text, ' ')) AS w(word)",
        "SELECT conv_id, turn, unnest(string_split(text, ' ')) AS word FROM conversations",
    ),
    "op_percentile": (
        "SELECT event_type, round(percentile(value, 0.5), 4) AS median FROM events GROUP BY event_type",
        "SELECT event_type, round(quantile_cont(value, 0.5), 4) AS median FROM events GROUP BY event_type",
    ),
    "op_join_asof": (
        """SELECT event_id, coalesce(last_click, -1) AS last_click FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'click' THEN event_id END, true)
           OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_click FROM events) WHERE event_type = 'purchase'""",
        "SELECT p.event_id, coalesce(c.event_id, -1) AS last_click FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts > c.ts",
    ),
}


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    for t in TABLES:
        if t in sql:
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
    return spark.sql(sql)


def queries() -> dict:
    both = {**{n: (s, s) for n, s in SHARED.items()}, **SEPARATE}
    return {n: (lambda spark, sf_dir, q=spark_sql: run_sql(spark, sf_dir, q)) for n, (spark_sql, _) in both.items()}


def oracles() -> dict[str, str]:
    return {**SHARED, **{n: d for n, (_, d) in SEPARATE.items()}}
