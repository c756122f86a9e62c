"""The relational operators around the methods, each as one statement; a second text where the oracle's dialect differs."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .sources import formats
from .sources.points import TABLES, table

_KEYS = {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_name, n_regionkey", "customer": "c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment", "supplier": "s_suppkey, s_name, s_nationkey, s_acctbal",
    "part": "p_partkey, p_name, p_brand, p_type, p_size, p_retailprice", "orders": "o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderpriority", "lineitem": "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus",
    "events": "event_id, user_id, event_type, value, props", "documents": "doc_id, lang, source, n_chars", "embeddings": "vec_id, label", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality, toxic", "conversations": "conv_id, turn, role",
}
_WHERE = {"lineitem": " WHERE l_quantity BETWEEN 10 AND 30 AND l_discount >= 0.05", "orders": " WHERE o_totalprice > 100000", "events": " WHERE value < 50", "part": " WHERE p_size <= 20", "customer": " WHERE c_acctbal > 0"}

#: name: (statement) or (statement, the oracle's)
STATEMENTS: dict[str, tuple[str, ...]] = {f"scan_{t}": (f"SELECT {c} FROM {t}{_WHERE.get(t, '')}",) for t, c in _KEYS.items()}

_CUST = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
STATEMENTS |= {
    # joins
    "join_inner_hash": ("SELECT o_orderkey, c_name, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING'",),
    "join_merge_hint": ("SELECT /*+ MERGE(customer) */ o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey", "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"),
    "join_shuffle_hash_hint": ("SELECT /*+ SHUFFLE_HASH(part) */ l_orderkey, l_linenumber, l_quantity, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity > 45", "SELECT l_orderkey, l_linenumber, l_quantity, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity > 45"),
    "join_star": (f"SELECT c_custkey, n_name, r_name FROM {_CUST}",),
    "join_left_outer": ("SELECT p_partkey, count(l_orderkey) AS n FROM part LEFT JOIN lineitem ON p_partkey = l_partkey AND l_quantity >= 49 GROUP BY p_partkey",),
    "join_full_outer": ("SELECT coalesce(a.k, b.k) AS k, a.x, b.y FROM (SELECT p_size AS k, count(*) AS x FROM part WHERE p_size < 40 GROUP BY p_size) a FULL JOIN (SELECT CAST(l_quantity AS INT) AS k, count(*) AS y FROM lineitem WHERE l_quantity > 20 GROUP BY CAST(l_quantity AS INT)) b ON a.k = b.k",),
    "join_semi": ("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)",),
    "join_anti": ("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)",),
    "join_range_boxes": ("SELECT b.qid, count(*) AS n, max(p_retailprice) AS top FROM part JOIN (SELECT * FROM VALUES (1, 1, 10, 900.0, 950.0), (2, 10, 30, 920.0, 960.0), (3, 40, 50, 990.0, 1000.0) AS t(qid, lo0, hi0, lo1, hi1)) b ON p_size BETWEEN lo0 AND hi0 AND p_retailprice BETWEEN lo1 AND hi1 GROUP BY b.qid", "SELECT b.qid, count(*) AS n, max(p_retailprice) AS top FROM part JOIN (VALUES (1, 1, 10, 900.0, 950.0), (2, 10, 30, 920.0, 960.0), (3, 40, 50, 990.0, 1000.0)) AS b(qid, lo0, hi0, lo1, hi1) ON p_size BETWEEN lo0 AND hi0 AND p_retailprice BETWEEN lo1 AND hi1 GROUP BY b.qid"),
    "join_interval_events": ("SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",),
    "join_distance_cells": ("WITH s AS (SELECT s_suppkey AS id, s_acctbal / 100 AS x, CAST(floor(s_acctbal / 100 / 0.5) AS BIGINT) AS c FROM supplier), n AS (SELECT id, x, explode(array(c - 1, c, c + 1)) AS c FROM s) SELECT s.id AS i, n.id AS j FROM s JOIN n ON s.c = n.c AND s.id < n.id AND abs(s.x - n.x) < 0.5", "SELECT a.s_suppkey AS i, b.s_suppkey AS j FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal / 100 - b.s_acctbal / 100) < 0.5"),
    "join_as_of": ("SELECT o_orderkey, max(event_id) AS last_event FROM (SELECT o_orderkey, event_id, row_number() OVER (PARTITION BY o_orderkey ORDER BY d DESC, event_id DESC) AS n FROM (SELECT o_orderkey, event_id, datediff(o_orderdate, DATE '1992-01-01') % 29 AS od, day(ts) AS d FROM orders JOIN events ON o_custkey % 100 = user_id % 100 WHERE o_orderkey % 50 = 0) WHERE d <= od) WHERE n = 1 GROUP BY o_orderkey", "SELECT o_orderkey, max(event_id) AS last_event FROM (SELECT o_orderkey, event_id, row_number() OVER (PARTITION BY o_orderkey ORDER BY d DESC, event_id DESC) AS n FROM (SELECT o_orderkey, event_id, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) % 29 AS od, day(ts) AS d FROM orders JOIN events ON o_custkey % 100 = user_id % 100 WHERE o_orderkey % 50 = 0) WHERE d <= od) WHERE n = 1 GROUP BY o_orderkey"),
    "join_cross_broadcast": ("SELECT r_name, k.k FROM region CROSS JOIN (SELECT explode(sequence(1, 3)) AS k) k", "SELECT r_name, k.k FROM region CROSS JOIN (SELECT unnest(range(1, 4))::INT AS k) k"),
    "join_lateral_topk": ("SELECT n_name, t.c_custkey, t.c_acctbal FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t",),
    # aggregates
    "agg_max_by_cell": ("SELECT CAST(floor(p_size / 8) AS BIGINT) AS c0, CAST(floor(p_retailprice / 8) AS BIGINT) AS c1, count(*) AS cnt, max_by(p_partkey, struct(p_retailprice, -p_partkey)) AS head FROM part GROUP BY 1, 2", "SELECT floor(p_size / 8)::BIGINT AS c0, floor(p_retailprice / 8)::BIGINT AS c1, count(*) AS cnt, arg_max(p_partkey, (p_retailprice, -p_partkey)) AS head FROM part GROUP BY 1, 2"),
    "agg_flags": ("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q, min(l_discount) AS lo, max(l_discount) AS hi, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY l_returnflag, l_linestatus",),
    "agg_distinct": ("SELECT p_brand, count(DISTINCT p_size) AS sizes, count(DISTINCT p_type) AS types FROM part GROUP BY p_brand",),
    "agg_rollup": (f"SELECT r_name, n_name, count(*) AS n FROM {_CUST} GROUP BY ROLLUP (r_name, n_name)",),
    "agg_cube": (f"SELECT r_name, c_mktsegment, count(*) AS n FROM {_CUST} GROUP BY CUBE (r_name, c_mktsegment)",),
    "agg_grouping_sets": (f"SELECT r_name, c_mktsegment, CAST(grouping(r_name) AS BIGINT) AS g, count(*) AS n FROM {_CUST} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())",),
    "agg_cell_levels": (" UNION ALL ".join(f"SELECT {s} AS side, CAST(count(DISTINCT floor(p_size / {s}) * 100000 + floor(p_retailprice / {s})) AS BIGINT) AS cells FROM part" for s in (64, 32, 16, 8, 4, 2, 1)),),
    "agg_histogram": ("SELECT CAST(floor(o_totalprice / 50000) AS BIGINT) AS bin, count(*) AS n FROM orders GROUP BY 1",),
    "agg_collect_bounded": ("SELECT n_regionkey, array_join(sort_array(collect_list(n_name)), ',') AS names FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), ',') AS names FROM nation GROUP BY n_regionkey"),
    "agg_filter": ("SELECT event_type, count(*) FILTER (WHERE value > 20) AS big, count(*) AS n FROM events GROUP BY event_type",),
    "agg_having": ("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 15",),
    "agg_quantile": ("SELECT c_mktsegment, round(percentile(c_acctbal, 0.5), 6) AS median FROM customer GROUP BY c_mktsegment", "SELECT c_mktsegment, round(quantile_cont(c_acctbal, 0.5), 6) AS median FROM customer GROUP BY c_mktsegment"),
    # windows
    "window_row_number": ("SELECT c_nationkey, c_custkey, n FROM (SELECT c_nationkey, c_custkey, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS BIGINT) AS n FROM customer) WHERE n <= 3",),
    "window_ranks": ("SELECT p_partkey, CAST(rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS BIGINT) AS r, CAST(dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS BIGINT) AS d FROM part",),
    "window_ntile": ("SELECT s_suppkey, CAST(ntile(4) OVER (ORDER BY s_acctbal, s_suppkey) AS BIGINT) AS quarter FROM supplier",),
    "window_percent_rank": ("SELECT s_suppkey, round(percent_rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal), 9) AS pr, round(cume_dist() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal), 9) AS cd FROM supplier",),
    "window_lag_gap": ("SELECT s_suppkey, round(s_acctbal - lag(s_acctbal) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey), 6) AS gap FROM supplier",),
    "window_lead": ("SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next_id FROM events",),
    "window_first_last": ("SELECT c_custkey, first_value(c_custkey) OVER w AS first_id, last_value(c_custkey) OVER w AS last_id FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",),
    "window_nth_value": ("SELECT c_custkey, nth_value(c_custkey, 2) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_id FROM customer",),
    "window_prefix_min": ("SELECT p_partkey, min(p_size) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS least FROM part",),
    "window_range_frame": ("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part",),
    # sorts and limits
    "sort_topk": ("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",),
    "sort_offset": ("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20",),
    "sort_keyset": ("SELECT p_partkey, p_retailprice FROM part WHERE p_retailprice < 990 OR (p_retailprice = 990 AND p_partkey > 100) ORDER BY p_retailprice DESC, p_partkey LIMIT 20",),
    # sets
    "set_union_all": ("SELECT p_partkey AS id FROM part WHERE p_size < 5 UNION ALL SELECT p_partkey FROM part WHERE p_retailprice > 995",),
    "set_union": ("SELECT p_partkey AS id FROM part WHERE p_size < 5 UNION SELECT p_partkey FROM part WHERE p_retailprice > 995",),
    "set_intersect": ("SELECT p_partkey AS id FROM part WHERE p_size < 10 INTERSECT SELECT l_partkey FROM lineitem WHERE l_quantity = 50",),
    "set_except": ("SELECT p_partkey AS id FROM part WHERE p_size < 10 EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity = 50",),
    "set_except_all": ("SELECT p_size AS s FROM part EXCEPT ALL SELECT p_size FROM part WHERE p_partkey % 2 = 0",),
    "set_intersect_all": ("SELECT p_size AS s FROM part WHERE p_partkey % 2 = 1 INTERSECT ALL SELECT p_size FROM part WHERE p_partkey % 2 = 0",),
    # scalars
    "scalar_string": ("SELECT doc_id, CAST(length(text) AS BIGINT) AS n, upper(lang) AS l, substring(source, 4, 2) AS s, lpad(source, 6, '0') AS p FROM documents",),
    "scalar_regexp": ("SELECT page_id, regexp_replace(url, '[0-9]+', '#') AS shape, CAST(length(url) - length(replace(url, '/', '')) AS BIGINT) AS slashes FROM pages", "SELECT page_id, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, CAST(length(url) - length(replace(url, '/', '')) AS BIGINT) AS slashes FROM pages"),
    "scalar_date": ("SELECT o_orderkey, datediff(o_orderdate, DATE '1995-01-01') AS days, year(o_orderdate) AS y, month(o_orderdate) AS m FROM orders", "SELECT o_orderkey, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m FROM orders"),
    "scalar_math": ("SELECT s_suppkey, round(sqrt(abs(s_acctbal)), 6) AS root, CAST(floor(s_acctbal / 7.5) AS BIGINT) AS cell, round(ln(abs(s_acctbal) + 1), 6) AS log1 FROM supplier",),
    "scalar_array": ("SELECT vec_id, size(embedding) AS d, round(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * CAST(x AS DOUBLE)), 0.0D, (s, x) -> s + x), 4) AS norm2 FROM embeddings", "SELECT vec_id, len(embedding)::INT AS d, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS norm2 FROM embeddings"),
    "scalar_json": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k FROM events", "SELECT event_id, json_extract_string(props, '$.k')::INT AS k FROM events"),
    "scalar_variant": ("SELECT event_id, variant_get(parse_json(props), '$.k', 'int') AS k FROM events", "SELECT event_id, json_extract_string(props, '$.k')::INT AS k FROM events"),
    "scalar_map": ("SELECT n_regionkey, map_from_entries(sort_array(collect_list(struct(n_nationkey, n_name))))[min(n_nationkey)] AS first_name FROM nation GROUP BY n_regionkey", "SELECT n_regionkey, arg_min(n_name, n_nationkey) AS first_name FROM nation GROUP BY n_regionkey"),
    "scalar_case": ("SELECT o_orderkey, CASE WHEN o_totalprice > 400000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band, nullif(o_orderstatus, 'F') AS s FROM orders",),
    # pivots, subqueries, sampling
    "pivot_segments": ("SELECT * FROM (SELECT c_nationkey, c_mktsegment FROM customer) PIVOT (count(*) FOR c_mktsegment IN ('BUILDING' AS building, 'MACHINERY' AS machinery))", "SELECT c_nationkey, nullif(count(*) FILTER (WHERE c_mktsegment = 'BUILDING'), 0) AS building, nullif(count(*) FILTER (WHERE c_mktsegment = 'MACHINERY'), 0) AS machinery FROM customer GROUP BY c_nationkey"),
    "unpivot_prices": ("SELECT l_orderkey, l_linenumber, what, amount FROM (SELECT l_orderkey, l_linenumber, l_discount, l_tax FROM lineitem WHERE l_quantity = 1) UNPIVOT (amount FOR what IN (l_discount, l_tax))", "SELECT l_orderkey, l_linenumber, 'l_discount' AS what, l_discount AS amount FROM lineitem WHERE l_quantity = 1 UNION ALL SELECT l_orderkey, l_linenumber, 'l_tax', l_tax FROM lineitem WHERE l_quantity = 1"),
    "subquery_scalar": ("SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) * 1.8 FROM customer)",),
    "subquery_correlated": ("SELECT p_partkey FROM part a WHERE p_retailprice = (SELECT max(p_retailprice) FROM part b WHERE b.p_brand = a.p_brand)",),
    "subquery_in": ("SELECT s_suppkey FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_discount = 0.1 AND l_quantity > 45)",),
    "cte_chain": ("WITH big AS (SELECT o_custkey, sum(o_totalprice) AS t FROM orders GROUP BY o_custkey), top AS (SELECT * FROM big ORDER BY t DESC, o_custkey LIMIT 20) SELECT c_nationkey, count(*) AS n FROM top JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey",),
    "cte_recursive": ("WITH RECURSIVE t(n, s) AS (SELECT 1, 1 UNION ALL SELECT n + 1, s + n + 1 FROM t WHERE n < 20) SELECT n, s FROM t",),
    "sample_hash": ("SELECT p_partkey FROM part WHERE (p_partkey * 7919) % 101 < 10",),
}


def _run(statement: str) -> Callable[[SparkSession, str], DataFrame]:
    used = [t for t in TABLES if re.search(rf"\b{t}\b", statement)]

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        for t in used:
            table(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(statement)

    return query


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: _run(s[0]) for name, s in STATEMENTS.items()} | {name: f for name, (f, _) in formats.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: s[-1] for name, s in STATEMENTS.items()} | {name: sql for name, (_, sql) in formats.QUERIES.items()}
