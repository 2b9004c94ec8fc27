"""Reports around the clustering, one for each relational operator a user needs.

Each is Spark SQL over the given tables; the second text, where there is one, is the DuckDB twin of a construct that the
two dialects write differently.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "embeddings")

SAME = {
    "rel_scan_pruned": "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE event_type IN ('click', 'purchase') AND ts >= TIMESTAMP '2024-01-05 00:00:00' AND ts < TIMESTAMP '2024-01-15 00:00:00' GROUP BY event_type",
    "rel_predicates": "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_totalprice BETWEEN 10000 AND 200000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%-%' AND NOT o_custkey IS NULL AND o_orderstatus IS NOT DISTINCT FROM 'O' GROUP BY o_orderpriority",
    "rel_join_inner": "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment",
    "rel_join_left": "SELECT c_mktsegment, count(o_orderkey) AS n, count(*) AS r FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_mktsegment",
    "rel_join_right": "SELECT c_mktsegment, count(*) AS n FROM orders RIGHT JOIN customer ON o_custkey = c_custkey AND o_totalprice > 100000 GROUP BY c_mktsegment",
    "rel_join_full": "SELECT coalesce(c_mktsegment, 'none') AS segment, count(*) AS n, count(o_orderkey) AS o FROM customer FULL JOIN orders ON o_custkey = c_custkey AND o_orderstatus = 'F' GROUP BY 1",
    "rel_semi": "SELECT c_mktsegment, count(*) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000) GROUP BY c_mktsegment",
    "rel_anti": "SELECT c_mktsegment, count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000) GROUP BY c_mktsegment",
    "rel_range_join": "SELECT band, count(*) AS n FROM events JOIN (VALUES (0, 0.0, 20.0), (1, 20.0, 60.0), (2, 60.0, 1000.0)) AS b(band, lo, hi) ON value >= lo AND value < hi GROUP BY band",
    "rel_asof": "SELECT event_id, CAST(date_trunc('second', prev) AS STRING) AS prev FROM (SELECT event_id, event_type, max(CASE WHEN event_type <> 'purchase' THEN ts END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev FROM events) x WHERE event_type = 'purchase'",
    "rel_interval_join": "SELECT p.event_id, count(*) AS clicks FROM events p JOIN events c ON p.user_id = c.user_id AND c.ts >= p.ts - INTERVAL '1' HOUR AND c.ts < p.ts WHERE p.event_type = 'purchase' AND c.event_type = 'click' GROUP BY p.event_id",
    "rel_hash_agg": "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, round(stddev_samp(value), 6) AS dev, round(var_pop(value), 4) AS var FROM events GROUP BY event_type",
    "rel_distinct_agg": "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY event_type",
    "rel_rollup": "SELECT r_name, n_name, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
    "rel_cube": "SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)",
    "rel_grouping_sets": "SELECT r_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())",
    "rel_rank_family": "SELECT o_custkey, spend, CAST(row_number() OVER (ORDER BY spend DESC, o_custkey) AS BIGINT) AS rn, CAST(rank() OVER (ORDER BY spend DESC) AS BIGINT) AS rk, CAST(dense_rank() OVER (ORDER BY spend DESC) AS BIGINT) AS dr, CAST(ntile(4) OVER (ORDER BY spend DESC, o_custkey) AS BIGINT) AS q FROM (SELECT o_custkey, round(sum(o_totalprice), 2) AS spend FROM orders GROUP BY o_custkey) x",
    "rel_lag_lead": "SELECT event_type, d, n, coalesce(lag(n) OVER (PARTITION BY event_type ORDER BY d), 0) AS prev, coalesce(lead(n) OVER (PARTITION BY event_type ORDER BY d), 0) AS nxt FROM (SELECT event_type, CAST(CAST(ts AS DATE) AS STRING) AS d, count(*) AS n FROM events GROUP BY 1, 2) x",
    "rel_running": "SELECT event_type, d, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY d ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS upto FROM (SELECT event_type, CAST(CAST(ts AS DATE) AS STRING) AS d, count(*) AS n FROM events GROUP BY 1, 2) x",
    "rel_frame_rows": "SELECT event_type, d, round(avg(n) OVER (PARTITION BY event_type ORDER BY d ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS mean FROM (SELECT event_type, CAST(CAST(ts AS DATE) AS STRING) AS d, count(*) AS n FROM events GROUP BY 1, 2) x",
    "rel_frame_range": "SELECT event_type, CAST(d AS BIGINT) AS d, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY d RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS recent FROM (SELECT event_type, day(ts) AS d, count(*) AS n FROM events GROUP BY 1, 2) x",
    "rel_topk": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 5",
    "rel_topk_group": "SELECT c_nationkey, c_custkey, c_acctbal FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) x WHERE r <= 5",
    "rel_union": "SELECT user_id FROM events WHERE event_type = 'click' UNION SELECT user_id FROM events WHERE event_type = 'purchase'",
    "rel_intersect": "SELECT user_id FROM events WHERE event_type = 'click' INTERSECT SELECT user_id FROM events WHERE event_type = 'purchase'",
    "rel_except": "SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders",
    "rel_date": "SELECT CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS m, count(*) AS n, CAST(sum(year(o_orderdate)) AS BIGINT) AS y, CAST(sum(month(o_orderdate)) AS BIGINT) AS mo FROM orders GROUP BY 1",
    "rel_math": "SELECT l_returnflag, round(sum(ln(l_extendedprice)), 3) AS a, round(sum(sqrt(l_quantity)), 3) AS b, round(sum(exp(-l_discount)), 3) AS c, round(sum(abs(sign(l_tax - 0.04))), 3) AS d, CAST(sum(floor(l_quantity / 7)) AS BIGINT) AS e FROM lineitem GROUP BY l_returnflag",
    "rel_decimal": "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS STRING) AS total FROM lineitem GROUP BY l_returnflag",
    "rel_subquery": "SELECT count(*) AS n FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)",
    "rel_cte": "WITH s AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY o_custkey), b AS (SELECT o_custkey, CASE WHEN t > 500000 THEN 'high' ELSE 'low' END AS class FROM s) SELECT class, count(*) AS n FROM b GROUP BY class HAVING count(*) > 0",
    "rel_session_batch": "SELECT user_id, CAST(sum(starts) AS BIGINT) AS sessions FROM (SELECT user_id, CASE WHEN prev IS NULL OR ts > prev + INTERVAL '30' MINUTE THEN 1 ELSE 0 END AS starts FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events) x) y GROUP BY user_id",
    "rel_string": "SELECT substr(p_name, 1, 1) AS initial, count(*) AS n, CAST(max(length(p_name)) AS BIGINT) AS longest, min(upper(p_name)) AS first FROM part GROUP BY 1",
    "rel_lookup": "SELECT r_name, n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name",
}

TWINS = {
    "rel_percentile": ("SELECT event_type, round(percentile(value, 0.5), 6) AS median, round(percentile(value, 0.99), 6) AS p99 FROM events GROUP BY event_type", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.99), 6) AS p99 FROM events GROUP BY event_type"),
    "rel_approx_distinct": ("SELECT event_type, approx_count_distinct(user_id) AS users FROM events GROUP BY event_type", None),
    "rel_pivot": ("SELECT * FROM (SELECT CAST(CAST(ts AS DATE) AS STRING) AS d, event_type FROM events) PIVOT (count(*) FOR event_type IN ('click' AS clicks, 'purchase' AS purchases))", "SELECT CAST(CAST(ts AS DATE) AS STRING) AS d, nullif(count(*) FILTER (WHERE event_type = 'click'), 0) AS clicks, nullif(count(*) FILTER (WHERE event_type = 'purchase'), 0) AS purchases FROM events GROUP BY 1"),
    "rel_array_fns": ("SELECT label, round(sum(aggregate(embedding, 0D, (s, x) -> s + CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS norm, round(sum(CAST(array_max(embedding) AS DOUBLE)), 4) AS top, CAST(sum(size(filter(embedding, x -> x > 0))) AS BIGINT) AS positive FROM embeddings GROUP BY label", "SELECT label, round(sum(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 4) AS norm, round(sum(list_max(embedding)::DOUBLE), 4) AS top, CAST(sum(len(list_filter(embedding, lambda x: x > 0))) AS BIGINT) AS positive FROM embeddings GROUP BY label"),
    "rel_json": ("SELECT CAST(get_json_object(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1", "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1"),
    "rel_map": ("SELECT m['click'] AS clicks, cardinality(m) AS types FROM (SELECT map_from_entries(collect_list(struct(event_type, n))) AS m FROM (SELECT event_type, count(*) AS n FROM events GROUP BY event_type))", "SELECT count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type)::INT AS types FROM events"),
    "rel_lateral": ("SELECT label, count(*) AS n FROM embeddings, LATERAL explode(slice(embedding, 1, 3)) AS t(x) WHERE x > 0 GROUP BY label", "SELECT label, count(*) AS n FROM (SELECT label, unnest(embedding[1:3]) AS x FROM embeddings) WHERE x > 0 GROUP BY label"),
}


def run(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    text = SAME.get(name) or TWINS[name][0]
    for t in TABLES:
        if t in text:
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
    return spark.sql(text)


def oracle() -> dict[str, str]:
    return SAME | {k: v[1] for k, v in TWINS.items() if v[1]}
