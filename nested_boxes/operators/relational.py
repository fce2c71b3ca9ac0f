"""Surrounding operators on the given tables: one SQL text each, for Spark, with its twin where the dialects differ.

Each entry: name -> (Spark SQL over temporary views, DuckDB SQL or None for the same text).
"""

from __future__ import annotations

TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]

STATEMENTS: dict[str, tuple[str, str | None]] = {
    # scans, projections, filters
    "scan_pruned_columns": ("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45", None),
    "scan_filtered_pushdown": ("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus = 'F' AND o_totalprice > 200000", None),
    "vec_slice": ("SELECT vec_id, round(aggregate(slice(embedding, 1, 8), 0D, (a, x) -> a + x), 6) AS s FROM embeddings", "SELECT vec_id, round(list_reduce(list_concat([0::DOUBLE], embedding[1:8]::DOUBLE[]), lambda a, x: a + x), 6) AS s FROM embeddings"),
    "vec_unpivot": ("SELECT vec_id, pos AS dim, round(CAST(v AS DOUBLE), 6) AS v FROM embeddings LATERAL VIEW posexplode(embedding) t AS pos, v", "SELECT vec_id, CAST(unnest(range(64)) AS INTEGER) AS dim, round(unnest(embedding::DOUBLE[]), 6) AS v FROM embeddings"),
    "normalize_l2": ("SELECT vec_id, round(sqrt(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0D, (a, x) -> a + x)), 5) AS norm FROM embeddings", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x))), 5) AS norm FROM embeddings"),
    "range_on_dim": ("SELECT vec_id FROM embeddings WHERE embedding[0] BETWEEN -0.05 AND 0.05", "SELECT vec_id FROM embeddings WHERE embedding[1] BETWEEN -0.05 AND 0.05"),
    "null_or_ragged_rejects": ("SELECT count_if(embedding IS NULL OR size(embedding) <> 64) AS bad FROM embeddings", "SELECT CAST(count_if(embedding IS NULL OR len(embedding) <> 64) AS BIGINT) AS bad FROM embeddings"),
    # joins
    "join_equi": ("SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority", None),
    "join_merge": ("SELECT /*+ MERGE(orders) */ o_orderstatus, sum(l_linenumber) AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus", "SELECT o_orderstatus, CAST(sum(l_linenumber) AS BIGINT) AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus"),
    "join_broadcast": ("SELECT /*+ BROADCAST(nation) */ n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"),
    "join_semi": ("SELECT p_partkey FROM part LEFT SEMI JOIN lineitem ON p_partkey = l_partkey AND l_quantity >= 50", "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE p_partkey = l_partkey AND l_quantity >= 50)"),
    "join_anti": ("SELECT c_custkey FROM customer LEFT ANTI JOIN orders ON c_custkey = o_custkey", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE c_custkey = o_custkey)"),
    "labels_left_join": ("SELECT d.doc_id, coalesce(l.quality, -1) AS quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", None),
    "events_asof_previous": ("SELECT event_id, coalesce(prev, -1) AS prev FROM (SELECT event_id, event_type, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events) WHERE event_type = 'purchase'", None),
    "join_lateral": ("SELECT n_name, t.c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t", None),
    # aggregations
    "dim_min_max": ("SELECT pos AS dim, round(min(CAST(v AS DOUBLE)), 6) AS low, round(max(CAST(v AS DOUBLE)), 6) AS up FROM embeddings LATERAL VIEW posexplode(embedding) t AS pos, v GROUP BY pos", "SELECT CAST(dim AS INTEGER) AS dim, round(min(v), 6) AS low, round(max(v), 6) AS up FROM (SELECT unnest(range(64)) AS dim, unnest(embedding::DOUBLE[]) AS v FROM embeddings) GROUP BY dim"),
    "dim_variance": ("SELECT pos AS dim, round(var_pop(v), 6) AS var FROM embeddings LATERAL VIEW posexplode(embedding) t AS pos, v GROUP BY pos", "SELECT CAST(dim AS INTEGER) AS dim, round(var_pop(v), 6) AS var FROM (SELECT unnest(range(64)) AS dim, unnest(embedding::DOUBLE[]) AS v FROM embeddings) GROUP BY dim"),
    "centroids_by_label": ("SELECT label, pos AS dim, round(avg(v), 6) AS c FROM embeddings LATERAL VIEW posexplode(embedding) t AS pos, v GROUP BY label, pos", "SELECT label, CAST(dim AS INTEGER) AS dim, round(avg(v), 6) AS c FROM (SELECT label, unnest(range(64)) AS dim, unnest(embedding::DOUBLE[]) AS v FROM embeddings) GROUP BY label, dim"),
    "covariance_pairs": ("SELECT round(covar_pop(l_quantity, l_extendedprice), 2) AS c, round(corr(l_discount, l_tax), 8) AS r FROM lineitem", None),
    "cube_docs": ("SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)", None),
    "rollup_docs": ("SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)", None),
    "grouping_sets_docs": ("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())", None),
    "median_price": ("SELECT o_orderstatus, round(percentile(o_totalprice, 0.5), 4) AS m FROM orders GROUP BY o_orderstatus", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS m FROM orders GROUP BY o_orderstatus"),
    "top_by_group": ("SELECT c_nationkey, max_by(c_custkey, struct(c_acctbal, c_custkey)) AS best FROM customer GROUP BY c_nationkey", "SELECT c_nationkey, arg_max(c_custkey, (c_acctbal, c_custkey)) AS best FROM customer GROUP BY c_nationkey"),
    "count_distinct_users": ("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type", None),
    "histogram_dims": ("SELECT CAST(floor(v * 10) AS INT) AS bin, count(*) AS n FROM (SELECT CAST(v AS DOUBLE) AS v FROM embeddings LATERAL VIEW explode(embedding) t AS v) GROUP BY 1", "SELECT CAST(floor(v * 10) AS INTEGER) AS bin, count(*) AS n FROM (SELECT unnest(embedding::DOUBLE[]) AS v FROM embeddings) GROUP BY 1"),
    # windows
    "dense_rank_ties": ("SELECT p_partkey, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r FROM part", None),
    "gap_to_previous": ("SELECT event_id, round(value - lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS step FROM events", None),
    "kth_value": ("SELECT DISTINCT l_suppkey, nth_value(l_extendedprice, 5) OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS k5 FROM lineitem", None),
    "running_bound": ("SELECT event_id, min(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS bound FROM events", None),
    "moving_average_events": ("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS m FROM events", None),
    "ntile_tiles": ("SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS tile FROM customer", None),
    "range_frame_events": ("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events", None),
    # sort, limit, sets
    "closest_to_origin": ("SELECT c_custkey, c_acctbal FROM customer ORDER BY abs(c_acctbal), c_custkey LIMIT 10", None),
    "offset_page": ("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20", None),
    "union_all_keys": ("SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier", None),
    "intersect_keys": ("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier", None),
    "except_keys": ("SELECT o_custkey AS k FROM orders EXCEPT SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'", None),
    "except_all_dups": ("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier", None),
    # scalars
    "ship_lag_days": ("SELECT l_orderkey, l_partkey, l_suppkey, datediff(l_shipdate, o_orderdate) AS lag FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT l_orderkey, l_partkey, l_suppkey, CAST(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS INTEGER) AS lag FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "event_hour": ("SELECT hour(ts) AS h, count(*) AS n FROM events GROUP BY hour(ts)", "SELECT CAST(hour(ts) AS INTEGER) AS h, count(*) AS n FROM events GROUP BY hour(ts)"),
    "json_event_k": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events"),
    "log_scale": ("SELECT o_orderkey, round(ln(o_totalprice + 1), 8) AS v FROM orders", None),
    "html_strip_len": ("SELECT page_id, length(regexp_replace(html, '<[^>]*>', '')) AS n FROM pages", "SELECT page_id, CAST(length(regexp_replace(html, '<[^>]*>', '', 'g')) AS INTEGER) AS n FROM pages"),
    "word_counts": ("SELECT doc_id, size(split(trim(text), ' ')) AS n FROM documents", "SELECT doc_id, CAST(len(string_split(trim(text, ' '), ' ')) AS INTEGER) AS n FROM documents"),
    "month_bucket": ("SELECT date_format(o_orderdate, 'yyyy-MM') AS m, count(*) AS n FROM orders GROUP BY 1", "SELECT strftime(o_orderdate, '%Y-%m') AS m, count(*) AS n FROM orders GROUP BY 1"),
    # batch twins of the streams
    "tumbling_events": ("SELECT CAST(unix_micros(CAST(w.start AS TIMESTAMP)) AS BIGINT) AS start, event_type, n, total FROM (SELECT window(CAST(ts AS TIMESTAMP), '1 hour') AS w, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2)", "SELECT epoch_us(date_trunc('hour', ts)) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL"),
}
