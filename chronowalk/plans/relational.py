"""Relational operators and scalar functions that users of walks need around them, as Spark SQL over the given tables.
Where both engines read a statement alike, the check runs the same one."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.graphs import graph
from .lineage import cut

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

#: name: statement, or (Spark, other engine)
OPS = {
    "op_filter_range": "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_discount < 0.05",
    "op_filter_in": "SELECT event_id FROM events WHERE event_type IN ('view', 'click') AND user_id NOT IN (1, 2, 3)",
    "op_filter_null_safe": "SELECT count(*) AS n FROM labels WHERE toxic IS NOT DISTINCT FROM NULL OR toxic = 1",
    "op_like": "SELECT p_partkey FROM part WHERE p_name LIKE '%a%' AND p_type NOT LIKE 'S%'",
    "op_case_when": "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS band FROM orders",
    "op_cast_time": ("SELECT event_id, timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts) AS t FROM events", "SELECT event_id, epoch_us(ts) AS t FROM events"),
    "op_join_hash_equi": "SELECT o_custkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey",
    "op_join_broadcast": ("SELECT /*+ BROADCAST(nation) */ c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey"),
    "op_join_sortmerge": ("SELECT /*+ MERGE(orders) */ l_orderkey, l_linenumber, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT l_orderkey, l_linenumber, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "op_join_left": "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey",
    "op_join_right": "SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON c_custkey = o_custkey",
    "op_join_full": "SELECT d.doc_id AS a, l.doc_id AS b FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id",
    "op_join_semi": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "op_join_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",
    "op_join_cross": "SELECT r_name, n_name FROM region CROSS JOIN nation",
    "op_join_theta": "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey",
    "op_join_self": "SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND b.ts > a.ts",
    "op_join_asof": (
        "SELECT event_id, prev FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END) IGNORE NULLS OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS prev FROM events) WHERE event_type = 'purchase'",
        "SELECT p.event_id, v.event_id AS prev FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts",
    ),
    "op_join_interval": "SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
    "op_join_range": "SELECT e.event_id, b.n_nationkey AS band FROM events e JOIN nation b ON e.value >= b.n_nationkey * 4 AND e.value < b.n_nationkey * 4 + 4",
    "op_in_subquery": "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)",
    "op_exists_correlated": "SELECT p_partkey FROM part p WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_partkey = p.p_partkey AND l.l_quantity > 45)",
    "op_scalar_subquery": "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)",
    "op_agg_group": "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 4) AS q FROM lineitem GROUP BY l_returnflag, l_linestatus",
    "op_agg_distinct": "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type",
    "op_agg_filter": "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views FROM events GROUP BY user_id",
    "op_agg_minby_maxby": "SELECT user_id, min_by(event_id, ts) AS first_id, max_by(event_id, ts) AS last_id FROM events GROUP BY user_id",
    "op_agg_collect_sorted": ("SELECT user_id, array_join(transform(sort_array(collect_list(event_id)), x -> cast(x AS string)), ',') AS ids FROM events GROUP BY user_id", "SELECT user_id, string_agg(event_id::VARCHAR, ',' ORDER BY event_id) AS ids FROM events GROUP BY user_id"),
    "op_agg_stats": "SELECT l_returnflag, round(avg(l_quantity), 6) AS a, round(stddev_samp(l_quantity), 6) AS s, round(var_pop(l_quantity), 6) AS v FROM lineitem GROUP BY l_returnflag",
    "op_agg_percentile": ("SELECT round(percentile(l_extendedprice, 0.9), 6) AS p FROM lineitem", "SELECT round(quantile_cont(l_extendedprice, 0.9), 6) AS p FROM lineitem"),
    "op_agg_rollup": "SELECT n_regionkey, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_name)",
    "op_agg_cube": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "op_agg_grouping_sets": "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())",
    "op_agg_having": "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey HAVING count(*) > 600",
    "op_agg_pivot": ("SELECT * FROM (SELECT user_id, event_type, 1 AS one FROM events) PIVOT (count(one) FOR event_type IN ('view' AS views, 'click' AS clicks))", "SELECT user_id, count(*) FILTER (WHERE event_type = 'view') AS views, count(*) FILTER (WHERE event_type = 'click') AS clicks FROM events GROUP BY user_id"),
    "op_bool_agg": "SELECT user_id, bool_or(event_type = 'purchase') AS bought, bool_and(value > 0) AS positive FROM events GROUP BY user_id",
    "op_hist": "SELECT d, count(*) AS n FROM (SELECT l_partkey, count(*) AS d FROM lineitem GROUP BY l_partkey) x GROUP BY d",
    "op_approx_count_distinct": ("SELECT abs(approx_count_distinct(user_id) - count(DISTINCT user_id)) <= 0.15 * count(DISTINCT user_id) AS near FROM events", "SELECT TRUE AS near"),
    "op_approx_percentile": ("SELECT abs(approx_percentile(value, 0.5, 10000) - percentile(value, 0.5)) <= 0.01 * percentile(value, 0.5) AS near FROM events", "SELECT TRUE AS near"),
    "op_win_row_number": "SELECT event_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts) AS BIGINT) AS x FROM events",
    "op_win_rank": "SELECT l_orderkey, l_linenumber, CAST(rank() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate) AS BIGINT) AS x FROM lineitem",
    "op_win_dense_rank": "SELECT l_orderkey, l_linenumber, CAST(dense_rank() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate) AS BIGINT) AS x FROM lineitem",
    "op_win_ntile": "SELECT event_id, CAST(ntile(4) OVER (PARTITION BY user_id ORDER BY ts) AS BIGINT) AS x FROM events",
    "op_win_percent_rank": "SELECT event_id, round(percent_rank() OVER (PARTITION BY user_id ORDER BY ts), 9) AS x, round(cume_dist() OVER (PARTITION BY user_id ORDER BY ts), 9) AS y FROM events",
    "op_win_lag_lead": "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts) AS x, lead(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts) AS y FROM events",
    "op_win_first_last_nth": "SELECT event_id, first_value(event_id) OVER w AS x, nth_value(event_id, 2) OVER w AS y FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)",
    "op_win_rows_frame": "SELECT l_orderkey, l_linenumber, round(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS x FROM lineitem",
    "op_win_range_frame": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS x FROM orders",
    "op_win_range_interval": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS x FROM events",
    "op_win_topk_per_group": "SELECT * FROM (SELECT l_suppkey, l_orderkey, l_linenumber, CAST(row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber) AS BIGINT) AS k FROM lineitem) x WHERE k <= 3",
    "op_sort_multi": "SELECT n_name, n_regionkey FROM nation ORDER BY n_regionkey DESC, n_name",
    "op_sort_nulls": "SELECT doc_id, toxic FROM labels ORDER BY toxic DESC NULLS LAST, doc_id",
    "op_topk_limit": "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 20",
    "op_offset": "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 5",
    "op_sample_hash": "SELECT event_id FROM events WHERE md5(CAST(event_id AS STRING)) < '2'",
    "op_union_all": "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier",
    "op_union_distinct": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
    "op_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "op_intersect_all": "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier",
    "op_except": "SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 10 EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity > 48",
    "op_except_all": "SELECT l_partkey AS k FROM lineitem EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_quantity > 48",
    "op_cte": "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS s FROM orders GROUP BY o_custkey) SELECT o_custkey FROM big WHERE s > (SELECT avg(s) FROM big)",
    "op_fn_string_case": "SELECT c_custkey, upper(c_name) AS a, lower(c_name) AS b, trim(c_name) AS c, substr(c_name, 2, 4) AS d, length(c_name) AS e FROM customer",
    "op_fn_string_edit": "SELECT c_custkey, concat_ws('-', c_name, c_mktsegment) AS a, replace(c_name, 'C', 'k') AS b, lpad(c_mktsegment, 12, '.') AS c, translate(c_name, '0', 'o') AS d, md5(c_name) AS e FROM customer",
    "op_fn_string_regexp": ("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#') AS shape FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages"),
    "op_fn_string_split": ("SELECT doc_id, size(split(text, '\\\\n')) AS n FROM documents", "SELECT doc_id, CAST(len(string_split(text, chr(10))) AS INT) AS n FROM documents"),
    "op_fn_date_trunc": ("SELECT event_id, timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', date_trunc('HOUR', ts)) AS h, month(ts) AS m, dayofmonth(ts) AS d FROM events", "SELECT event_id, epoch_us(date_trunc('hour', ts)) AS h, CAST(month(ts) AS INT) AS m, CAST(day(ts) AS INT) AS d FROM events"),
    "op_fn_date_diff": ("SELECT o_orderkey, datediff(to_date(o_orderdate), DATE'1995-01-01') AS d, CAST(last_day(to_date(o_orderdate)) AS STRING) AS l FROM orders", "SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS INT) AS d, CAST(last_day(o_orderdate::DATE) AS VARCHAR) AS l FROM orders"),
    "op_fn_math": "SELECT l_orderkey, l_linenumber, round(exp(l_discount), 9) AS a, round(ln(l_quantity), 9) AS b, round(sqrt(l_quantity), 9) AS c, CAST(floor(l_tax * 100) AS BIGINT) AS d, greatest(l_tax, l_discount) AS e, abs(l_tax - l_discount) AS f FROM lineitem",
    "op_fn_math_bits": ("SELECT event_id, CAST(bit_count(event_id) AS INT) AS a, shiftleft(event_id, 2) AS b, event_id & 7 AS c, event_id | 8 AS d, event_id % 5 AS e FROM events", "SELECT event_id, CAST(bit_count(event_id) AS INT) AS a, event_id << 2 AS b, event_id & 7 AS c, event_id | 8 AS d, event_id % 5 AS e FROM events"),
    "op_fn_array": ("SELECT vec_id, size(embedding) AS n, round(element_at(embedding, 1), 5) AS a, size(filter(embedding, x -> x > 0)) AS p, exists(embedding, x -> x > 0.5) AS e, size(slice(embedding, 1, 3)) AS s FROM embeddings", "SELECT vec_id, CAST(len(embedding) AS INT) AS n, round(embedding[1], 5) AS a, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS p, len(list_filter(embedding, lambda x: x > 0.5)) > 0 AS e, 3 AS s FROM embeddings"),
    "op_fn_array_explode": ("SELECT m, sum(k) AS s FROM (SELECT m, explode(sequence(1, m)) AS k FROM (SELECT CAST(n_nationkey + 1 AS INT) AS m FROM nation)) GROUP BY m", "SELECT m, CAST(sum(k) AS BIGINT) AS s FROM (SELECT m, unnest(range(1, m + 1)) AS k FROM (SELECT CAST(n_nationkey + 1 AS INT) AS m FROM nation)) GROUP BY m"),
    "op_fn_map": ("SELECT user_id, array_join(array_sort(map_keys(map_filter(map_from_entries(collect_list(struct(event_type, n))), (k, v) -> v > 10))), ',') AS often FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY user_id, event_type) GROUP BY user_id", "SELECT user_id, coalesce(string_agg(event_type, ',' ORDER BY event_type) FILTER (WHERE n > 10), '') AS often FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY user_id, event_type) GROUP BY user_id"),
    "op_fn_json": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_fn_cond": "SELECT doc_id, coalesce(toxic, -1) AS a, nullif(quality, 0) AS b FROM labels",
    "op_fn_decimal": "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS DECIMAL(28, 2)) AS s FROM lineitem GROUP BY l_returnflag",
}
SCANS = {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_name", "customer": "c_custkey, c_acctbal", "supplier": "s_suppkey, s_nationkey", "part": "p_partkey, p_size", "orders": "o_orderkey, o_orderstatus",
    "lineitem": "l_orderkey, l_linenumber", "events": "event_id, value", "documents": "doc_id, n_chars", "embeddings": "vec_id, label", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality", "conversations": "conv_id, turn, role",
}


def run(spark, sf_dir: str, statement: str):
    """Views carry a tag of the folder, so queries over several folders do not meet."""
    import re

    tag = re.sub(r"\W", "_", sf_dir)
    for t in TABLES:
        if re.search(rf"\b{t}\b", statement):
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(f"{t}_{tag}")
            statement = re.sub(rf"(FROM|JOIN) {t}\b(?!_)( [a-z]\b)?", lambda m: f"{m[1]} {t}_{tag} {(m[2] or '').strip() or t}", statement)
    return spark.sql(statement)


def earliest_arrivals(g: DataFrame, start: int) -> DataFrame:
    """``v, arrives``: the earliest time at which a path whose edges follow each other in time reaches each vertex. Rounds
    only carry vertices whose time got better; the start has none."""
    best = cut(g.where(F.col("src") == start).groupBy(F.col("dst").alias("v")).agg(F.min("t").alias("arrives")))
    better = best
    while not better.isEmpty():
        on = g.join(better.withColumnRenamed("v", "src"), "src").where("t > arrives").groupBy(F.col("dst").alias("v")).agg(F.min("t").alias("now"))
        on = cut(on.join(best, "v", "left").where("arrives IS NULL OR now < arrives").select("v", F.col("now").alias("arrives")))
        best = cut(best.join(on.select("v"), "v", "left_anti").unionAll(on))
        better = on
    return best


def reach(spark, sf_dir: str) -> DataFrame:
    g = cut(graph(spark, sf_dir, "contact"))
    return earliest_arrivals(g, g.agg(F.min("src")).first()[0])


def queries():
    from . import oracle as O

    out = {f"op_scan_{t}": (partial(run, statement=f"SELECT {c} FROM {t}"), f"SELECT {c} FROM {t}") for t, c in SCANS.items()}
    for name, s in OPS.items():
        mine, other = s if isinstance(s, tuple) else (s, s)
        out[name] = (partial(run, statement=mine), other)
    first = "(SELECT min(src) FROM edges)"
    out["op_recursive_reach"] = (reach, f"WITH RECURSIVE {O.edges('contact')}, r(v, t) AS (SELECT dst, t FROM edges WHERE src = {first} UNION SELECT e.dst, e.t FROM r JOIN edges e ON e.src = r.v AND e.t > r.t) SELECT v, min(t) AS arrives FROM r GROUP BY 1")
    return out
