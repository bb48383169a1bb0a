"""Relational operators around the methods, each as Spark SQL over views of the tables and as SQL for comparison.

Scans name only the columns they read, so Parquet prunes the rest; joins state no hints, so sizes decide.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = {
    "region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey",
    "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id",
}

#: name: (Spark SQL, other SQL where the dialects differ).
SQL: dict[str, tuple[str, str | None]] = {f"scan_{t}": (f"SELECT count(*) AS n, min({k}) AS low, max({k}) AS high FROM {t}", None) for t, k in TABLES.items()}
SQL |= {
    "filter_split_left": ("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity < 10 AND l_discount BETWEEN 0.03 AND 0.05", None),
    "join_features": ("SELECT o_orderpriority, count(*) AS n, round(sum(p_retailprice), 2) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY o_orderpriority", None),
    "join_semi_requests": ("SELECT o_orderkey FROM orders LEFT SEMI JOIN (SELECT user_id FROM events WHERE event_type = 'error') q ON o_custkey = user_id", "SELECT o_orderkey FROM orders WHERE o_custkey IN (SELECT user_id FROM events WHERE event_type = 'error')"),
    "join_anti_requests": ("SELECT o_orderkey FROM orders LEFT ANTI JOIN (SELECT user_id FROM events WHERE event_type = 'error') q ON o_custkey = user_id", "SELECT o_orderkey FROM orders WHERE o_custkey NOT IN (SELECT user_id FROM events WHERE event_type = 'error')"),
    "join_full_users": ("SELECT coalesce(c_custkey, user_id) AS k, c_custkey IS NULL AS no_customer, user_id IS NULL AS no_event FROM customer FULL OUTER JOIN (SELECT DISTINCT user_id FROM events) e ON c_custkey = user_id", None),
    "join_value_to_bin": ("SELECT b.id AS bin, count(*) AS n FROM lineitem JOIN (SELECT id, 1000 * id * id AS lo, 1000 * (id + 1) * (id + 1) AS hi FROM range(12)) b ON l_extendedprice >= lo AND l_extendedprice < hi GROUP BY b.id", "SELECT b.id AS bin, count(*) AS n FROM lineitem JOIN (SELECT range AS id, 1000 * range * range AS lo, 1000 * (range + 1) * (range + 1) AS hi FROM range(12)) b ON l_extendedprice >= lo AND l_extendedprice < hi GROUP BY b.id"),
    "join_cross_thresholds": ("SELECT a.r_regionkey AS a, b.r_regionkey AS b FROM region a CROSS JOIN region b WHERE a.r_regionkey < b.r_regionkey", None),
    "asof_request_version": ("SELECT event_id, last_value(CASE WHEN event_type = 'signup' THEN event_id END) IGNORE NULLS OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS version FROM events", "SELECT event_id, last_value(CASE WHEN event_type = 'signup' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS version FROM events"),
    "interval_join_requests": ("SELECT r.event_id AS request, count(*) AS purchases FROM events r JOIN events p ON r.user_id = p.user_id AND r.event_type = 'error' AND p.event_type = 'purchase' AND p.ts >= r.ts - INTERVAL 1 DAY AND p.ts <= r.ts GROUP BY r.event_id", None),
    "agg_basic": ("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS quantity, round(avg(l_extendedprice), 4) AS price, count(*) FILTER (WHERE l_discount > 0.05) AS cheap FROM lineitem GROUP BY l_returnflag, l_linestatus", None),
    "agg_distinct": ("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag", None),
    "agg_percentile": ("SELECT l_returnflag, round(percentile(l_extendedprice, 0.5), 4) AS mid, round(percentile(l_extendedprice, 0.9), 4) AS high FROM lineitem GROUP BY l_returnflag", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS mid, round(quantile_cont(l_extendedprice, 0.9), 4) AS high FROM lineitem GROUP BY l_returnflag"),
    "agg_corr": ("SELECT round(corr(l_quantity, l_extendedprice), 6) AS r, round(stddev_samp(l_tax), 9) AS sd, round(covar_samp(l_quantity, l_tax), 6) AS cov FROM lineitem", None),
    "rollup_prefix_counts": ("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)", None),
    "cube_segments": ("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)", None),
    "grouping_sets_flags": ("SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type), (p_brand), ())", None),
    "unpivot_features": ("SELECT f, count(*) AS n, round(sum(v), 4) AS total FROM (SELECT stack(3, 'quantity', l_quantity, 'discount', l_discount, 'tax', l_tax) AS (f, v) FROM lineitem) GROUP BY f", "SELECT f, count(*) AS n, round(sum(v), 4) AS total FROM (SELECT 'quantity' AS f, l_quantity AS v FROM lineitem UNION ALL SELECT 'discount', l_discount FROM lineitem UNION ALL SELECT 'tax', l_tax FROM lineitem) GROUP BY f"),
    "pivot_errors": ("SELECT * FROM (SELECT user_id, event_type, event_id FROM events) PIVOT (count(event_id) FOR event_type IN ('error' AS error, 'purchase' AS purchase))", "SELECT user_id, nullif(count(*) FILTER (event_type = 'error'), 0) AS error, nullif(count(*) FILTER (event_type = 'purchase'), 0) AS purchase FROM events GROUP BY user_id"),
    "win_rank_family": ("SELECT p_partkey, row_number() OVER w AS r, rank() OVER (ORDER BY p_size) AS k, dense_rank() OVER (ORDER BY p_size) AS d, ntile(4) OVER w AS q, round(percent_rank() OVER (ORDER BY p_size), 9) AS pr, round(cume_dist() OVER (ORDER BY p_size), 9) AS cd FROM part WINDOW w AS (ORDER BY p_size, p_partkey)", None),
    "win_lead_gap": ("SELECT l_partkey, l_extendedprice - lag(l_extendedprice) OVER w AS gap, first_value(l_extendedprice) OVER w AS low FROM lineitem WINDOW w AS (PARTITION BY l_partkey ORDER BY l_extendedprice, l_orderkey, l_linenumber, l_quantity, l_suppkey)", None),
    "win_rows_frame": ("SELECT o_orderkey, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN CURRENT ROW AND 3 FOLLOWING), 4) AS mean FROM orders", None),
    "win_range_frame": ("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAYS PRECEDING AND CURRENT ROW) AS recent FROM orders", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAYS PRECEDING AND CURRENT ROW) AS recent FROM orders"),
    "topk_per_feature": ("SELECT p_type, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3", None),
    "topk_gain": ("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey LIMIT 10", None),
    "set_union_ids": ("SELECT o_custkey AS k FROM orders UNION SELECT user_id FROM events", None),
    "set_intersect_ids": ("SELECT o_custkey AS k FROM orders INTERSECT SELECT user_id FROM events", None),
    "set_except_all": ("SELECT k, count(*) AS n FROM (SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT user_id FROM events) GROUP BY k", None),
    "set_intersect_all": ("SELECT k, count(*) AS n FROM (SELECT o_custkey AS k FROM orders INTERSECT ALL SELECT user_id FROM events) GROUP BY k", None),
    "sample_hash": (
        "SELECT o_orderkey FROM orders WHERE cast(conv(substr(md5(cast(o_orderkey AS string)), 1, 8), 16, 10) AS bigint) < 429496729",
        "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT < 429496729",
    ),
    "sample_exact_n": (
        "SELECT o_orderkey FROM orders ORDER BY md5(cast(o_orderkey AS string)), o_orderkey LIMIT 100",
        "SELECT o_orderkey FROM orders ORDER BY md5(o_orderkey::VARCHAR), o_orderkey LIMIT 100",
    ),
    "stratified_sample": (
        "SELECT o_orderstatus, count(*) AS n FROM orders WHERE cast(conv(substr(md5(cast(o_orderkey AS string)), 1, 8), 16, 10) AS bigint) < CASE o_orderstatus WHEN 'F' THEN 429496729 ELSE 2147483648 END GROUP BY o_orderstatus",
        "SELECT o_orderstatus, count(*) AS n FROM orders WHERE ('0x' || substr(md5(o_orderkey::VARCHAR), 1, 8))::BIGINT < CASE o_orderstatus WHEN 'F' THEN 429496729 ELSE 2147483648 END GROUP BY o_orderstatus",
    ),
    "math_codes": (
        "SELECT l_orderkey, l_linenumber, cast(floor(l_quantity / 4) AS bigint) AS low, cast(ceil(l_quantity / 4) AS bigint) AS high, round(exp(l_tax), 9) AS e, round(ln(1 + l_discount), 9) AS l, round(sqrt(l_extendedprice), 6) AS r, greatest(l_tax, l_discount) AS g, shiftright(cast(l_orderkey AS bigint), 3) AS up, pmod(l_orderkey, 7) AS m FROM lineitem",
        "SELECT l_orderkey, l_linenumber, floor(l_quantity / 4)::BIGINT AS low, ceil(l_quantity / 4)::BIGINT AS high, round(exp(l_tax), 9) AS e, round(ln(1 + l_discount), 9) AS l, round(sqrt(l_extendedprice), 6) AS r, greatest(l_tax, l_discount) AS g, (l_orderkey::BIGINT >> 3) AS up, l_orderkey % 7 AS m FROM lineitem",
    ),
    "cross_candidates": (
        "SELECT a.q AS low, b.q AS high, b.n - a.n AS between FROM (SELECT l_quantity AS q, sum(count(*)) OVER (ORDER BY l_quantity) AS n FROM lineitem GROUP BY l_quantity) a CROSS JOIN (SELECT l_quantity AS q, sum(count(*)) OVER (ORDER BY l_quantity) AS n FROM lineitem GROUP BY l_quantity) b WHERE a.q < b.q",
        "SELECT a.q AS low, b.q AS high, (b.n - a.n)::BIGINT AS between FROM (SELECT l_quantity AS q, sum(count(*)) OVER (ORDER BY l_quantity) AS n FROM lineitem GROUP BY l_quantity) a CROSS JOIN (SELECT l_quantity AS q, sum(count(*)) OVER (ORDER BY l_quantity) AS n FROM lineitem GROUP BY l_quantity) b WHERE a.q < b.q",
    ),
    "set_except_ids": ("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders", None),
    "date_features": ("SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, day(o_orderdate) AS d, dayofyear(o_orderdate) AS doy FROM orders", None),
    "json_props": ("SELECT event_type, sum(CAST(get_json_object(props, '$.k') AS BIGINT)) AS k FROM events GROUP BY event_type", "SELECT event_type, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS k FROM events GROUP BY event_type"),
    "array_codes": ("SELECT vec_id, size(filter(embedding, x -> x > 0)) AS positive, position FROM (SELECT vec_id, embedding, array_position(transform(embedding, x -> x > 0.2), true) AS position FROM embeddings)", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, coalesce(list_position(list_transform(embedding, lambda x: x > 0.2), true), 0)::BIGINT AS position FROM embeddings"),
    "vector_norms": ("SELECT vec_id, round(aggregate(embedding, CAST(0 AS DOUBLE), (a, x) -> a + CAST(x AS DOUBLE) * x), 4) AS norm FROM embeddings", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 4) AS norm FROM embeddings"),
    "token_counts": ("SELECT doc_id, count(*) AS n, count(DISTINCT w) AS kinds FROM (SELECT doc_id, explode(split(lower(text), ' ')) AS w FROM documents) GROUP BY doc_id", "SELECT doc_id, count(*) AS n, count(DISTINCT w) AS kinds FROM (SELECT doc_id, unnest(string_split(lower(text), ' ')) AS w FROM documents) GROUP BY doc_id"),
    "text_shape_features": ("SELECT doc_id, length(text) AS chars, length(text) - length(replace(text, ' ', '')) AS spaces, length(regexp_replace(text, '[^0-9]', '')) AS digits FROM documents", "SELECT doc_id, length(text) AS chars, length(text) - length(replace(text, ' ', '')) AS spaces, length(regexp_replace(text, '[^0-9]', '', 'g')) AS digits FROM documents"),
    "sql_exists_orders": ("SELECT count(*) AS n FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > (SELECT avg(o_totalprice) FROM orders))", None),
    "req_tumbling": ("SELECT window.start AS start, count(*) AS requests FROM (SELECT window(ts, '1 hour') AS window FROM events WHERE event_type = 'error') GROUP BY window", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS requests FROM events WHERE event_type = 'error' GROUP BY 1"),
    "req_sliding": ("SELECT window.start AS start, count(*) AS requests FROM (SELECT window(ts, '1 hour', '30 minutes') AS window FROM events WHERE event_type = 'error') GROUP BY window", "SELECT start, count(*) AS requests FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start FROM events, range(2) t(k) WHERE event_type = 'error') GROUP BY start"),
    "req_session": ("SELECT user_id, w.start AS start, count(*) AS requests FROM (SELECT user_id, session_window(ts, '1 hour') AS w FROM events WHERE event_type = 'error') GROUP BY user_id, w", "SELECT user_id, min(ts) AS start, count(*) AS requests FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS new FROM events WHERE event_type = 'error')) GROUP BY user_id, s"),
}


def _query(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        text = SQL[name][0]
        for t in TABLES:
            if t in text:
                spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
        return spark.sql(text)

    run.__name__ = name
    return run


QUERIES = {name: _query(name) for name in SQL}
ORACLES = {name: other or text for name, (text, other) in SQL.items()}
