"""Relational operators around the methods.  One standard SQL text runs in Spark and in DuckDB where their dialects agree; else two are given."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def twin(name: str, text: str, duck: str | None = None) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        used = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in text}
        return spark.sql(text, **used)

    QUERIES[name] = run
    ORACLES[name] = duck or text.replace("{", "").replace("}", "")


# Scans, filters, projections.
twin("scan_pruned", "SELECT l_orderkey, l_partkey, l_quantity, l_extendedprice FROM {lineitem} WHERE l_shipdate >= TIMESTAMP_NTZ '1998-01-01' AND l_shipdate < TIMESTAMP_NTZ '1999-01-01'", "SELECT l_orderkey, l_partkey, l_quantity, l_extendedprice FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1999-01-01'")
twin("filter_range", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM {lineitem} WHERE l_extendedprice BETWEEN 20000 AND 30000 AND l_discount < 0.05D AND l_quantity > 25", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_extendedprice BETWEEN 20000 AND 30000 AND l_discount < 0.05e0 AND l_quantity > 25")
twin("filter_in_like", "SELECT p_partkey, p_name FROM {part} WHERE p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') OR p_name LIKE '%ring'")
twin("filter_nullsafe", "SELECT d.doc_id, l.quality FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id WHERE l.quality IS NULL OR l.quality IS NOT DISTINCT FROM 1")
twin("filter_disjunction", "SELECT o_orderkey FROM {orders} WHERE year(o_orderdate) = 1995 AND month(o_orderdate) < 3 OR year(o_orderdate) = 1997 AND month(o_orderdate) = 6 OR year(o_orderdate) = 1999")
twin("project_case", "SELECT event_id, CASE WHEN value < 10 THEN 'low' WHEN value < 100 THEN 'mid' ELSE 'high' END AS class FROM {events}")
twin("project_cast", "SELECT l_orderkey, l_linenumber, CAST(l_shipdate AS DATE) AS ship, CAST(l_quantity AS INT) AS quantity FROM {lineitem}")
twin("project_box_struct", "SELECT l_orderkey, b.x_lo, b.x_hi FROM (SELECT l_orderkey, named_struct('x_lo', l_extendedprice * (1 - l_discount), 'x_hi', l_extendedprice * (1 + l_tax)) AS b FROM {lineitem})", "SELECT l_orderkey, l_extendedprice * (1 - l_discount) AS x_lo, l_extendedprice * (1 + l_tax) AS x_hi FROM lineitem")
# Joins.
twin("join_orders_lineitem", "SELECT /*+ MERGE(o) */ o_orderstatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM {orders} o JOIN {lineitem} l ON o_orderkey = l_orderkey GROUP BY o_orderstatus")
twin("join_orders_lineitem_hash", "SELECT /*+ SHUFFLE_HASH(o) */ o_orderstatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM {orders} o JOIN {lineitem} l ON o_orderkey = l_orderkey GROUP BY o_orderstatus")
twin("join_star", "SELECT r_name, count(*) AS n, CAST(round(sum(CAST(l_extendedprice AS DECIMAL(14, 2))), 2) AS DOUBLE) AS price FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY r_name")
twin("join_left", "SELECT d.doc_id, l.quality FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id")
twin("join_right", "SELECT d.doc_id, l.quality FROM {labels} l RIGHT JOIN {documents} d ON d.doc_id = l.doc_id")
twin("join_full", "SELECT d.doc_id, l.doc_id AS label_id, l.quality FROM (SELECT doc_id FROM {documents} WHERE n_chars > 1000) d FULL JOIN (SELECT doc_id, quality FROM {labels} WHERE toxic = 0) l ON d.doc_id = l.doc_id")
twin("join_asof", "SELECT event_id, seen FROM (SELECT event_id, event_type, max(CASE WHEN event_type = 'view' THEN ts END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM {events}) t WHERE event_type = 'purchase'")
twin("join_cross_regions", "SELECT r_name, s.seg FROM {region} CROSS JOIN (SELECT DISTINCT c_mktsegment AS seg FROM {customer}) s")
# Aggregates.
twin("agg_distinct_parts", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM {lineitem} GROUP BY l_suppkey")
for _kind, _text in (("rollup", "ROLLUP (l_returnflag, l_linestatus, y)"), ("cube", "CUBE (l_returnflag, l_linestatus, y)"), ("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus, y), ())")):
    _lines = "(SELECT l_returnflag, l_linestatus, year(l_shipdate) AS y FROM {lineitem}) t"
    twin(f"agg_{_kind}", f"SELECT l_returnflag, l_linestatus, y, CAST(grouping(l_returnflag) * 4 + grouping(l_linestatus) * 2 + grouping(y) AS INT) AS g, count(*) AS n FROM {_lines} GROUP BY {_text}")
twin("agg_pivot_status", "SELECT o_orderpriority, count(CASE WHEN o_orderstatus = 'O' THEN 1 END) AS o, count(CASE WHEN o_orderstatus = 'F' THEN 1 END) AS f, count(CASE WHEN o_orderstatus = 'P' THEN 1 END) AS p FROM {orders} GROUP BY o_orderpriority")
twin("agg_filtered", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE value > 100) AS dear FROM {events} GROUP BY user_id")
twin("agg_stats", "SELECT c_mktsegment, round(avg(c_acctbal), 4) AS mean, round(stddev_samp(c_acctbal), 4) AS spread, min(c_acctbal) AS low, max(c_acctbal) AS high FROM {customer} GROUP BY c_mktsegment")
twin("agg_percentile", "SELECT l_returnflag, percentile(l_quantity, 0.25) AS q1, percentile(l_quantity, 0.5) AS q2 FROM {lineitem} GROUP BY l_returnflag", "SELECT l_returnflag, quantile_cont(l_quantity, 0.25) AS q1, quantile_cont(l_quantity, 0.5) AS q2 FROM lineitem GROUP BY l_returnflag")
twin("agg_max_by", "SELECT o_custkey, max_by(o_orderkey, struct(o_totalprice, -o_orderkey)) AS dearest, count(*) AS n FROM {orders} GROUP BY o_custkey", "SELECT o_custkey, first(o_orderkey ORDER BY o_totalprice DESC, o_orderkey) AS dearest, count(*) AS n FROM orders GROUP BY o_custkey")
twin("agg_collect", "SELECT o_custkey, concat_ws(',', transform(array_sort(collect_list(o_orderkey)), x -> CAST(x AS STRING))) AS keys FROM {orders} GROUP BY o_custkey", "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS keys FROM orders GROUP BY o_custkey")
twin("agg_grid_histogram", "SELECT CAST(floor(value / 25) AS BIGINT) AS cx, CAST(floor(user_id / 10) AS BIGINT) AS cy, count(*) AS n FROM {events} GROUP BY 1, 2", "SELECT floor(value / 25)::BIGINT AS cx, floor(user_id / 10)::BIGINT AS cy, count(*) AS n FROM events GROUP BY 1, 2")
twin("agg_equiwidth", "SELECT width_bucket(value, 0, 500, 20) AS bucket, count(*) AS n FROM {events} GROUP BY 1", "SELECT (CASE WHEN value >= 500 THEN 21 ELSE floor(value / 25) + 1 END)::BIGINT AS bucket, count(*) AS n FROM events GROUP BY 1")
twin("agg_having", "SELECT l_suppkey, count(*) AS n FROM {lineitem} GROUP BY l_suppkey HAVING count(*) > 600")
# Windows, sorts, sets.
twin("win_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC)")
twin("win_ntile_slabs", "SELECT o_orderkey, o_orderpriority, (row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) - 1) div 100 AS slab FROM {orders}", "SELECT o_orderkey, o_orderpriority, (row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) - 1) // 100 AS slab FROM orders")
twin("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
twin("win_running_chars", "SELECT doc_id, sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS chars FROM {documents}", "SELECT doc_id, (sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::BIGINT AS chars FROM documents")
twin("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS recent FROM {events}")
twin("win_first_last", "SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
twin("win_cume", "SELECT o_orderkey, round(percent_rank() OVER w, 8) AS p, round(cume_dist() OVER w, 8) AS c FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice)")
twin("win_gaps_islands", "SELECT user_id, island, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS island FROM (SELECT user_id, ts, event_id, CASE WHEN event_type = lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) THEN 0 ELSE 1 END AS fresh FROM {events}) a) b GROUP BY user_id, island", "SELECT user_id, island::BIGINT AS island, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS island FROM (SELECT user_id, ts, event_id, CASE WHEN event_type = lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, island")
twin("sort_topk", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
twin("limit_offset", "SELECT o_orderkey FROM {orders} ORDER BY o_orderkey LIMIT 10 OFFSET 25")
twin("sort_nulls", "SELECT doc_id, quality FROM (SELECT d.doc_id, l.quality FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id) t ORDER BY quality ASC NULLS LAST, doc_id LIMIT 50")
twin("topk_per_group", "SELECT l_suppkey, l_orderkey, l_linenumber, l_partkey, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey) AS r FROM {lineitem}) t WHERE r <= 3")
for _kind in ("UNION ALL", "UNION", "INTERSECT", "INTERSECT ALL", "EXCEPT", "EXCEPT ALL"):
    _name = {"UNION ALL": "set_union", "UNION": "set_union_distinct"}.get(_kind, "set_" + _kind.lower().replace(" ", "_"))
    twin(_name, f"SELECT l_partkey FROM {{lineitem}} WHERE l_extendedprice < 30000 {_kind} SELECT l_partkey FROM {{lineitem}} WHERE l_extendedprice > 80000")
# Scalar functions.
twin("fn_string", "SELECT p_partkey, substring(p_name, 2, 4) AS a, upper(p_name) AS b, length(p_name) AS c, replace(p_name, 'e', 'E') AS d, trim(p_name) AS e, lpad(p_brand, 12, '*') AS f, concat_ws('-', p_brand, p_type) AS g, split(p_name, ' ')[0] AS h, regexp_extract(p_brand, '([0-9]+)', 1) AS i FROM {part}", "SELECT p_partkey, substring(p_name, 2, 4) AS a, upper(p_name) AS b, length(p_name) AS c, replace(p_name, 'e', 'E') AS d, trim(p_name) AS e, lpad(p_brand, 12, '*') AS f, concat_ws('-', p_brand, p_type) AS g, split_part(p_name, ' ', 1) AS h, regexp_extract(p_brand, '([0-9]+)', 1) AS i FROM part")
twin("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, CAST(date_trunc('month', o_orderdate) AS DATE) AS t, datediff(o_orderdate, DATE '1995-01-01') AS since, date_add(CAST(o_orderdate AS DATE), 30) AS due, dayofweek(o_orderdate) AS w FROM {orders}", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS d, CAST(date_trunc('month', o_orderdate) AS DATE) AS t, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS since, o_orderdate::DATE + 30 AS due, dayofweek(o_orderdate) + 1 AS w FROM orders")
twin("fn_interval", "SELECT event_id, ts + INTERVAL '90' MINUTE AS later, ts - INTERVAL '2' DAY AS earlier FROM {events}")
twin("fn_math", "SELECT o_orderkey, abs(o_totalprice) AS a, CAST(floor(o_totalprice) AS BIGINT) AS b, CAST(ceil(o_totalprice) AS BIGINT) AS c, round(sqrt(o_totalprice), 6) AS d, round(ln(o_totalprice), 6) AS e, greatest(o_totalprice, 1000D) AS f, least(o_totalprice, 1000D) AS g, round(pow(o_totalprice, 1.5D), 2) AS h, pmod(-o_orderkey, 7) AS i FROM {orders}", "SELECT o_orderkey, abs(o_totalprice) AS a, floor(o_totalprice)::BIGINT AS b, ceil(o_totalprice)::BIGINT AS c, round(sqrt(o_totalprice), 6) AS d, round(ln(o_totalprice), 6) AS e, greatest(o_totalprice, 1000e0) AS f, least(o_totalprice, 1000e0) AS g, round(pow(o_totalprice, 1.5e0), 2) AS h, (7 - o_orderkey % 7) % 7 AS i FROM orders")
twin("fn_bits", "SELECT c_custkey, (c_custkey & 7) | ((c_custkey & 8) << 2) AS mixed, shiftright(c_custkey, 3) AS high, shiftleft(c_custkey, 2) ^ c_custkey AS turned FROM {customer}", "SELECT c_custkey, (c_custkey & 7) | ((c_custkey & 8) << 2) AS mixed, c_custkey >> 3 AS high, xor(c_custkey << 2, c_custkey) AS turned FROM customer")
twin("fn_array", "SELECT vec_id, size(v) AS n, element_at(v, 1) AS first, round(aggregate(transform(v, x -> x * x), 0D, (s, x) -> s + x), 5) AS norm, size(filter(v, x -> x > 0)) AS above, array_max(v) AS most, round(aggregate(zip_with(slice(v, 1, 8), slice(v, 9, 8), (x, y) -> x * y), 0D, (s, x) -> s + x), 5) AS dot FROM (SELECT vec_id, transform(embedding, x -> CAST(x AS DOUBLE)) AS v FROM {embeddings}) t", "SELECT vec_id, len(v)::INT AS n, v[1] AS first, round(list_sum(list_transform(v, lambda x: x * x)), 5) AS norm, len(list_filter(v, lambda x: x > 0))::INT AS above, list_max(v) AS most, round(list_dot_product(v[1:8], v[9:16]), 5) AS dot FROM (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings)")
twin("fn_map", "SELECT user_id, m['view'] AS views, k AS kind, v AS n FROM (SELECT user_id, map_from_arrays(transform(e, x -> x.event_type), transform(e, x -> x.n)) AS m FROM (SELECT user_id, collect_list(struct(event_type, n)) AS e FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY 1, 2) a GROUP BY user_id) b) c LATERAL VIEW explode(m) x AS k, v WHERE array_contains(map_keys(m), k)", "SELECT user_id, max(n) FILTER (WHERE event_type = 'view') OVER (PARTITION BY user_id) AS views, event_type AS kind, n FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2)")
twin("fn_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k + 1 AS next, to_json(named_struct('id', event_id, 'user', user_id)) AS told FROM {events}", """SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) + 1 AS next, '{"id":' || event_id || ',"user":' || user_id || '}' AS told FROM events""")
twin("fn_struct", "SELECT c_custkey, s.lo, s.hi FROM (SELECT c_custkey, named_struct('lo', c_acctbal - 1, 'hi', c_acctbal + 1) AS s FROM {customer}) t", "SELECT c_custkey, c_acctbal - 1 AS lo, c_acctbal + 1 AS hi FROM customer")
twin("fn_conditional", "SELECT d.doc_id, coalesce(nullif(lang, 'en'), 'other') AS l, CASE WHEN n_chars > 1000 THEN 'long' ELSE 'short' END AS s, if(n_chars > 100, 1, 0) AS i, nvl2(quality, 'marked', 'open') AS m FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id", "SELECT d.doc_id, coalesce(nullif(lang, 'en'), 'other') AS l, CASE WHEN n_chars > 1000 THEN 'long' ELSE 'short' END AS s, CASE WHEN n_chars > 100 THEN 1 ELSE 0 END AS i, CASE WHEN quality IS NULL THEN 'open' ELSE 'marked' END AS m FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
twin("fn_hash", "SELECT c_custkey, md5(c_name) AS m, sha2(c_name, 256) AS s FROM {customer}", "SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s FROM customer")
