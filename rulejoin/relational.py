"""The relational operators around rules: one SQL text for Spark and the oracle where both
dialects agree, a pair where they differ, and DataFrame forms where SQL has no word for it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.sql import register
from .sources.tables import doc_attrs, load, views

#: One text for both engines.
SAME = {
    "q_filter_compare": "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_discount <= 0.02",
    "q_filter_in": "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus IN ('F', 'P') AND o_orderpriority NOT IN ('1-URGENT')",
    "q_filter_between": "SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 10 AND 20 OR p_size IS NULL",
    "q_filter_like": "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%e%' AND NOT p_type LIKE '%x%'",
    "q_join_inner": "SELECT o_orderkey, c_name, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING'",
    "q_join_left": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > 300000 GROUP BY c_custkey",
    "q_join_right": "SELECT c_custkey, count(o_orderkey) AS n FROM orders RIGHT JOIN customer ON o_custkey = c_custkey AND o_orderstatus = 'F' GROUP BY c_custkey",
    "q_join_full": "SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, d.lang, coalesce(l.quality, -1) AS quality FROM documents d FULL OUTER JOIN labels l ON d.doc_id = l.doc_id",
    "q_join_semi": "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)",
    "q_join_theta": "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey",
    "q_join_band": "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND b.s_acctbal BETWEEN a.s_acctbal - 500 AND a.s_acctbal + 500 AND a.s_suppkey < b.s_suppkey",
    "q_agg_basic": "SELECT lang, count(*) AS n, min(n_chars) AS lo, max(n_chars) AS hi, CAST(sum(n_chars) AS BIGINT) AS total FROM documents GROUP BY lang HAVING count(*) > 10",
    "q_lineitem_pricing": "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, round(avg(l_discount), 6) AS avg_disc, count(*) AS n FROM lineitem GROUP BY l_returnflag, l_linestatus",
    "q_agg_distinct": "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type",
    "q_cube": "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)",
    "q_rollup": "SELECT c_mktsegment, coalesce(c_nationkey, -1) AS c_nationkey, n FROM (SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment, c_nationkey)) t",
    "q_grouping_sets": "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())",
    "q_window_rank": "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)",
    "q_window_frames": "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice, 2) OVER w AS after, first_value(o_orderkey) OVER w AS f, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS s FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "q_topk_group": "SELECT c_custkey, c_nationkey FROM (SELECT c_custkey, c_nationkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) t WHERE r <= 3",
    "q_order_limit": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50 OFFSET 10",
    "q_set_union": "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier",
    "q_set_union_all": "SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier",
    "q_set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "q_set_intersect_all": "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier",
    "q_set_except": "SELECT doc_id AS k FROM documents EXCEPT SELECT doc_id FROM labels",
    "q_set_except_all": "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier",
    "q_fn_string": "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substring(p_name, 2, 3) AS s, trim(concat(' ', p_brand, ' ')) AS t, concat_ws('-', p_brand, p_type) AS c, translate(p_name, 'aeiou', 'AEIOU') AS v, levenshtein(p_brand, 'Brand#11') AS d FROM part",
    "q_fn_math": "SELECT l_orderkey, l_linenumber, CAST(ceil(l_tax * 100) AS BIGINT) AS c, CAST(floor(l_extendedprice / 1000) AS BIGINT) AS f, abs(l_discount - 0.05) AS a, greatest(l_tax, l_discount) AS g, least(l_tax, l_discount) AS l, round(sqrt(l_quantity), 6) AS s, round(ln(l_quantity + 1), 6) AS n FROM lineitem",
    "q_fn_hash": "SELECT doc_id, md5(text) AS h FROM documents",
    "q_case": "SELECT doc_id, CASE WHEN n_chars < 500 THEN 'short' WHEN n_chars < 5000 THEN 'middle' ELSE 'long' END AS size, coalesce(nullif(lang, 'en'), 'xx') AS l FROM documents",
    "q_subquery": "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(i.o_totalprice) * 1.5 FROM orders i WHERE i.o_custkey = o.o_custkey)",
}

#: Spark's text, and the oracle's.
PAIRS = {
    "q_filter_rlike": (r"SELECT page_id FROM pages WHERE url RLIKE '^https?://[a-z.]+/en/'", "SELECT page_id FROM pages WHERE regexp_matches(url, '^https?://[a-z.]+/en/')"),
    "q_doc_attrs": ("SELECT doc_id AS id, substring_index(text, '\n', 1) AS headline FROM documents", "SELECT doc_id AS id, string_split(text, chr(10))[1] AS headline FROM documents"),
    "q_join_asof": (
        "SELECT e.event_id, max_by(p.event_id, struct(p.ts, p.event_id)) AS before FROM events e JOIN events p ON e.user_id = p.user_id AND p.event_type = 'view' AND e.event_type = 'purchase' AND p.ts <= e.ts GROUP BY e.event_id",
        "SELECT e.event_id, arg_max(p.event_id, (p.ts, p.event_id)) AS before FROM events e JOIN events p ON e.user_id = p.user_id AND p.event_type = 'view' AND e.event_type = 'purchase' AND p.ts <= e.ts GROUP BY e.event_id",
    ),
    "q_join_interval": (
        "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR",
        "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR",
    ),
    "q_pivot": (
        "SELECT lang, coalesce(s0, 0) AS s0, coalesce(s1, 0) AS s1 FROM (SELECT lang, source FROM documents WHERE source IN ('src0', 'src1')) PIVOT (count(*) FOR source IN ('src0' AS s0, 'src1' AS s1))",
        "SELECT lang, count(*) FILTER (source = 'src0') AS s0, count(*) FILTER (source = 'src1') AS s1 FROM documents WHERE source IN ('src0', 'src1') GROUP BY lang",
    ),
    "q_collect": (
        "SELECT lang, array_join(array_sort(collect_set(source)), ',') AS sources, size(collect_list(source)) AS n FROM documents GROUP BY lang",
        "SELECT lang, array_to_string(list_sort(list(DISTINCT source)), ',') AS sources, count(source)::INTEGER AS n FROM documents GROUP BY lang",
    ),
    "q_percentile": (
        "SELECT lang, percentile(n_chars, 0.5) AS p50, percentile(n_chars, 0.9) AS p90, max_by(doc_id, struct(n_chars, doc_id)) AS longest FROM documents GROUP BY lang",
        "SELECT lang, quantile_cont(n_chars, 0.5) AS p50, quantile_cont(n_chars, 0.9) AS p90, arg_max(doc_id, (n_chars, doc_id)) AS longest FROM documents GROUP BY lang",
    ),
    "q_fn_array": (
        "SELECT doc_id, size(array_union(a, b)) AS u, size(array_intersect(a, b)) AS i, size(array_except(a, b)) AS x, arrays_overlap(a, b) AS o, element_at(array_sort(a), 1) AS f, array_position(a, 'the') AS p, aggregate(a, 0, (s, y) -> s + length(y)) AS n, exists(a, y -> y = 'of') AS e FROM (SELECT doc_id, split(lower(text), ' ') AS a, array('the', 'of', 'and') AS b FROM documents)",
        "SELECT doc_id, len(list_distinct(list_concat(a, b)))::INTEGER AS u, len(list_intersect(list_distinct(a), b))::INTEGER AS i, len(list_filter(list_distinct(a), lambda y: NOT list_contains(b, y)))::INTEGER AS x, list_has_any(a, b) AS o, list_sort(a)[1] AS f, coalesce(list_position(a, 'the'), 0)::BIGINT AS p, list_sum(list_transform(a, lambda y: length(y)))::INTEGER AS n, list_contains(a, 'of') AS e FROM (SELECT doc_id, string_split(lower(text), ' ') AS a, ['the', 'of', 'and'] AS b FROM documents)",
    ),
    "q_fn_json": ("SELECT event_id, CAST(get_json_object(props, '$.k') AS INT) AS k, from_json(props, 'k INT').k AS j, size(map_keys(from_json(props, 'map<string,int>'))) AS n FROM events", "SELECT event_id, (props->>'$.k')::INTEGER AS k, (props->>'$.k')::INTEGER AS j, len(json_keys(props))::INTEGER AS n FROM events"),
    "q_fn_date": (
        "SELECT o_orderkey, date_trunc('MONTH', o_orderdate) AS m, datediff(date'1998-12-31', o_orderdate) AS d, CAST(year(o_orderdate) AS BIGINT) AS y, unix_timestamp(o_orderdate) AS u, CAST(add_months(o_orderdate, 1) AS TIMESTAMP) AS a FROM orders",
        "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, date_diff('day', o_orderdate::DATE, DATE '1998-12-31')::INTEGER AS d, year(o_orderdate) AS y, epoch(o_orderdate)::BIGINT AS u, (o_orderdate::DATE + INTERVAL 1 MONTH)::TIMESTAMP AS a FROM orders",
    ),
    "q_fn_url": ("SELECT page_id, parse_url(url, 'HOST') AS host, parse_url(url, 'PROTOCOL') AS p FROM pages", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^([a-z]+)://', 1) AS p FROM pages"),
    "q_fn_regexp": (r"SELECT page_id, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS l, length(regexp_replace(html, '<[^>]*>', '')) AS n FROM pages", r"SELECT page_id, regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS l, length(regexp_replace(html, '<[^>]*>', '', 'g'))::INTEGER AS n FROM pages".replace('\\"', '"')),
    "q_set_functions": (
        "SELECT doc_id, round(set_jaccard(a, b), 6) AS j, round(set_dice(a, b), 6) AS d, round(set_cosine(a, b), 6) AS c, size(prefix_of(a, 0.8D)) AS p FROM (SELECT doc_id, word_set(text) AS a, word_set(substring_index(text, '\n', 1)) AS b FROM documents)",
        r"SELECT doc_id, round(len(list_intersect(a, b))::DOUBLE / (len(a) + len(b) - len(list_intersect(a, b))), 6) AS j, round(2.0 * len(list_intersect(a, b))::DOUBLE / (len(a) + len(b)), 6) AS d, round(len(list_intersect(a, b))::DOUBLE / sqrt(len(a)::DOUBLE * len(b)), 6) AS c, (len(a) - ceil(len(a) * 0.8 - 1e-9)::INTEGER + 1)::INTEGER AS p FROM (SELECT doc_id, list_distinct(list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda y: y <> '')) AS a, list_distinct(list_filter(string_split_regex(lower(string_split(text, chr(10))[1]), '[^\p{L}\p{N}]+'), lambda y: y <> '')) AS b FROM documents)",
    ),
}


def sql_query(text: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        views(spark, sf_dir)
        register(spark)
        return spark.sql(text)

    return query


def join_hint(kind: str) -> Callable[[SparkSession, str], DataFrame]:
    """The same equi-join by each of Spark's join methods."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        orders, customer = load(spark, sf_dir, "orders"), load(spark, sf_dir, "customer")
        return orders.join(customer.hint(kind), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))

    return query


def q_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


def q_canonical_record(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document for each cluster of equal headlines: the longest, ties by least id."""
    docs = doc_attrs(load(spark, sf_dir, "documents")).select("id", "headline", F.length("body").alias("n"))
    first = docs.withColumn("cluster", F.min("id").over(Window.partitionBy("headline"))).select("id", "cluster")
    from .operators.clusters import canonical_record

    return canonical_record(first, docs, F.col("n")).select("id", "cluster", "members", "n")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    **{k: sql_query(v) for k, v in SAME.items()},
    **{k: sql_query(v[0]) for k, v in PAIRS.items()},
    **{f"q_join_{k}": join_hint(k) for k in ("broadcast", "merge", "shuffle_hash")},
    "q_approx_distinct": q_approx_distinct,
    "q_canonical_record": q_canonical_record,
}

ORACLES: dict[str, str] = {
    **SAME,
    **{k: v[1] for k, v in PAIRS.items()},
    **{f"q_join_{k}": "SELECT c_mktsegment, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1" for k in ("broadcast", "merge", "shuffle_hash")},
    "q_canonical_record": "SELECT id, cluster, members, n FROM (SELECT id, min(id) OVER (PARTITION BY h) AS cluster, count(*) OVER (PARTITION BY h) AS members, n::INTEGER AS n, row_number() OVER (PARTITION BY h ORDER BY n DESC, id) AS r FROM (SELECT doc_id::BIGINT AS id, string_split(text, chr(10))[1] AS h, length(text) AS n FROM documents)) WHERE r = 1",
}
