"""One query per family of relational operators around the samplers."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import duckdb_hash, duckdb_keeps, key_hash
from ..operators import samplers, slicing, temporal
from ..sources.tables import load

_DEC = "CAST({} AS DECIMAL(18, 4))"


def _sum(x: str, name: str) -> str:
    return f"CAST(SUM({_DEC.format(x)}) AS DOUBLE) AS {name}"


#: The same text runs in both engines.
TEXTS: dict[str, str] = {
    "rel_project_case": "SELECT l_orderkey AS k, l_linenumber, CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS size_class, CAST(l_quantity AS INTEGER) AS qty FROM {lineitem}",
    "rel_filter": "SELECT p_partkey, p_name FROM {part} WHERE (p_name LIKE '%ring' OR p_brand IN ('Brand#1', 'Brand#2')) AND p_size BETWEEN 5 AND 20 AND NOT p_type = 'SMALL' AND p_name IS NOT NULL",
    "rel_join_inner": f"SELECT o_orderpriority, COUNT(*) AS n, {_sum('l_extendedprice', 'total')} FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey GROUP BY o_orderpriority",
    "rel_join_left": "SELECT c_custkey, COUNT(o_orderkey) AS orders FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey GROUP BY c_custkey",
    "rel_join_right": "SELECT n_name, COUNT(s_suppkey) AS suppliers FROM {supplier} RIGHT JOIN {nation} ON s_nationkey = n_nationkey GROUP BY n_name",
    "rel_join_full": "SELECT COALESCE(a, b) AS k, a IS NULL AS no_a, b IS NULL AS no_b FROM (SELECT DISTINCT CAST(o_orderdate AS DATE) AS a FROM {orders}) AS x FULL JOIN (SELECT DISTINCT CAST(l_shipdate AS DATE) AS b FROM {lineitem}) AS y ON a = b",
    "rel_join_semi": "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
    "rel_join_anti": "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 400000)",
    "rel_join_null_safe": "SELECT x.k AS k, x.n * y.n AS n FROM (SELECT NULLIF(c_nationkey, 3) AS k, COUNT(*) AS n FROM {customer} GROUP BY NULLIF(c_nationkey, 3)) AS x JOIN (SELECT NULLIF(s_nationkey, 3) AS k, COUNT(*) AS n FROM {supplier} GROUP BY NULLIF(s_nationkey, 3)) AS y ON x.k IS NOT DISTINCT FROM y.k",
    "rel_join_theta": "SELECT a.n_name AS low, b.n_name AS high FROM {nation} AS a JOIN {nation} AS b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey",
    "rel_cross": "SELECT r_name, n_name FROM {region} CROSS JOIN {nation} WHERE r_regionkey <> n_regionkey",
    "rel_join_self": "SELECT a.l_suppkey AS s, COUNT(*) AS pairs FROM {lineitem} AS a JOIN {lineitem} AS b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber WHERE a.l_suppkey = b.l_suppkey GROUP BY a.l_suppkey",
    "rel_group": f"SELECT l_suppkey, COUNT(*) AS n, {_sum('l_quantity', 'qty')}, MIN(l_shipdate) AS first_ship, MAX(l_shipdate) AS last_ship FROM {{lineitem}} GROUP BY l_suppkey",
    "rel_filtered_having": f"SELECT l_suppkey, COUNT(*) FILTER (WHERE l_returnflag = 'R') AS returned, {_sum('l_quantity', 'qty')} FROM {{lineitem}} GROUP BY l_suppkey HAVING COUNT(*) FILTER (WHERE l_returnflag = 'R') > 10",
    "rel_count_distinct": "SELECT o_orderstatus, COUNT(DISTINCT o_custkey) AS customers, COUNT(DISTINCT o_orderpriority) AS priorities FROM {orders} GROUP BY o_orderstatus",
    "rel_rollup": "SELECT l_returnflag, l_linestatus, COUNT(*) AS n, GROUPING(l_returnflag) + GROUPING(l_linestatus) AS level FROM {lineitem} GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "rel_cube": "SELECT o_orderstatus, o_orderpriority, COUNT(*) AS n FROM {orders} GROUP BY CUBE (o_orderstatus, o_orderpriority)",
    "rel_grouping_sets": "SELECT p_type, p_brand, COUNT(*) AS n FROM {part} GROUP BY GROUPING SETS ((p_type), (p_brand), ())",
    "rel_first_by": "SELECT user_id, MAX_BY(event_type, event_id) AS last_type, MIN_BY(event_type, event_id) AS first_type FROM {events} GROUP BY user_id",
    "rel_pivot": "SELECT user_id, COUNT(*) FILTER (WHERE event_type = 'view') AS views, COUNT(*) FILTER (WHERE event_type = 'click') AS clicks, COUNT(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM {events} GROUP BY user_id",
    "rel_rank": "SELECT o_orderkey, ROW_NUMBER() OVER w AS rn, RANK() OVER v AS rk, DENSE_RANK() OVER v AS dr, NTILE(4) OVER w AS quarter, PERCENT_RANK() OVER v AS pr, CUME_DIST() OVER v AS cd FROM {orders} WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)",
    "rel_lag": "SELECT event_id, LAG(event_type) OVER w AS before, LEAD(event_type) OVER w AS after, FIRST_VALUE(event_type) OVER w AS first_type, NTH_VALUE(event_type, 2) OVER w AS second_type FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY event_id)",
    "rel_frames": "SELECT event_id, COUNT(*) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, CAST(SUM(CAST(value AS DECIMAL(12, 2))) OVER (PARTITION BY user_id ORDER BY event_id) AS DOUBLE) AS running, COUNT(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS near FROM {events}",
    "rel_top_k": "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 25 OFFSET 5",
    "rel_top_per_group": "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, ROW_NUMBER() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM {orders}) AS t WHERE rn <= 3",
    "rel_union": "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey AS k FROM {supplier}",
    "rel_union_all": "SELECT k, COUNT(*) AS n FROM (SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey AS k FROM {supplier}) AS t GROUP BY k",
    "rel_intersect": "SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey AS k FROM {supplier}",
    "rel_intersect_all": "SELECT c_nationkey AS k FROM {customer} INTERSECT ALL SELECT s_nationkey AS k FROM {supplier}",
    "rel_except": "SELECT o_custkey AS k FROM {orders} EXCEPT SELECT c_custkey AS k FROM {customer} WHERE c_nationkey < 12",
    "rel_except_all": "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey AS k FROM {supplier}",
    "rel_dedup": "SELECT DISTINCT lang, source FROM {documents}",
    "rel_scalar_subquery": "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT MAX(o_totalprice) * 0.9 FROM {orders})",
    "rel_correlated": "SELECT p_partkey FROM {part} WHERE p_retailprice > (SELECT AVG(l_extendedprice) / 40 FROM {lineitem} WHERE l_partkey = p_partkey)",
    "rel_cte": "WITH big AS (SELECT o_custkey, COUNT(*) AS n FROM {orders} GROUP BY o_custkey HAVING COUNT(*) > 12), named AS (SELECT c_name, n FROM big JOIN {customer} ON o_custkey = c_custkey) SELECT c_name, n FROM named",
    "rel_strings": "SELECT p_partkey, UPPER(p_name) AS up, TRIM(CONCAT('  ', p_name, ' ')) AS trimmed, SUBSTRING(p_brand, 7) AS brand_no, REPLACE(p_name, ' ', '_') AS snake, LENGTH(p_name) AS len, LPAD(p_brand, 10, '*') AS padded, REVERSE(p_type) AS back FROM {part}",
    "rel_math": "SELECT l_orderkey, l_linenumber, CAST(FLOOR(l_quantity / 7) AS BIGINT) AS sevens, ABS(l_tax - l_discount) AS gap, SQRT(l_quantity) AS root, GREATEST(l_quantity, 10) AS g, LEAST(l_quantity, 10) AS l, CAST(l_quantity AS INTEGER) % 7 AS m, POWER(l_quantity, 2) AS sq FROM {lineitem}",
    "rel_conditional": "SELECT user_id, COUNT(NULLIF(event_type, 'view')) AS others, COUNT(COALESCE(NULLIF(event_type, 'click'), 'c')) AS every, SUM(CASE WHEN value > 20 THEN 1 ELSE 0 END) AS high FROM {events} GROUP BY user_id",
    "rel_dates": "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(day(o_orderdate) AS INTEGER) AS d, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start, CAST(o_orderdate + INTERVAL 10 DAY AS DATE) AS later FROM {orders}",
    "rel_search_latency": "SELECT a.event_type AS first_type, b.event_type AS second_type, COUNT(*) AS n FROM {events} AS a JOIN {events} AS b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY a.event_type, b.event_type",
}

Query = Callable[[SparkSession, str], DataFrame]


def _stats(spark: SparkSession, d: str) -> DataFrame:
    x = load(spark, d, "lineitem").groupBy("l_returnflag")
    return x.agg(*(F.round(f, 6).alias(n) for n, f in {"sd": F.stddev_samp("l_quantity"), "va": F.var_pop("l_quantity"), "co": F.corr("l_quantity", "l_extendedprice"), "cv": F.covar_samp("l_quantity", "l_discount"), "slope": F.regr_slope("l_extendedprice", "l_quantity")}.items()))


def _quantiles(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("p90"))


def _collect(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_set("event_type")), ",").alias("kinds"))


def _json(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events").select("event_id", F.from_json("props", "k int").alias("j"), F.get_json_object("props", "$.k").alias("text"))
    return e.select("event_id", F.col("j.k").alias("k"), F.col("text").cast("int").alias("again"))


def _arrays(spark: SparkSession, d: str) -> DataFrame:
    v = load(spark, d, "embeddings")
    return v.select("vec_id", F.size("embedding").alias("width"), F.element_at("embedding", 1).alias("first"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_max("embedding").alias("top"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 6).alias("square_sum"))


def _maps(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events").groupBy("user_id", "event_type").count()
    m = e.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return m.select("user_id", F.size(F.map_keys("m")).alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("n"))


def _interval(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("buy_id"), F.col("ts").alias("buy_ts"))
    return temporal.interval_join(clicks, buys, ["user_id"], "click_ts", "buy_ts", 0, 43_200).select("user_id", "click_id", "buy_id")


def _asof(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events")
    buys = e.where("event_type = 'purchase'").select("user_id", "event_id", "ts")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id"))
    return temporal.asof_join(buys, clicks, ["user_id"], "ts", "click_ts", ["click_id"]).select("event_id", "click_id")


def _tumbling(spark: SparkSession, d: str) -> DataFrame:
    w = temporal.by_window(load(spark, d, "events"), "ts", ["event_type"], F.count("*").alias("n"), size="1 day")
    return w.select(F.col("window_start").cast("timestamp_ntz").alias("day_start"), "event_type", "n")


def _sliding(spark: SparkSession, d: str) -> DataFrame:
    w = temporal.by_window(load(spark, d, "events"), "ts", [], F.count("*").alias("n"), size="2 days", slide="1 day")
    return w.select(F.col("window_start").cast("timestamp_ntz").alias("from_day"), "n")


def _session(spark: SparkSession, d: str) -> DataFrame:
    w = temporal.by_window(load(spark, d, "events"), "ts", ["user_id"], F.count("*").alias("n"), gap="8 hours")
    return w.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def _rounds(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").select("p_partkey", F.round("p_retailprice", 0).alias("whole"), F.width_bucket("p_retailprice", F.lit(900.0), F.lit(2000.0), F.lit(10)).alias("bucket"), F.round(F.log("p_retailprice"), 6).alias("ln"), F.pmod(F.col("p_partkey") - 100, F.lit(7)).alias("mod7"))


def _urls(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "pages").select("page_id", F.split("url", "://")[0].alias("scheme"), F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"))


def _approx(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").groupBy("o_orderstatus").agg(F.approx_count_distinct("o_custkey", 0.02).alias("customers"), F.percentile_approx("o_totalprice", 0.5, 1000).alias("median"))


LINE = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]


def _uniform_keyed(spark: SparkSession, d: str) -> DataFrame:
    return samplers.uniform(load(spark, d, "lineitem"), 0.05, seed=1, by=LINE, family="md5").select(*LINE, "l_quantity")


def _universe(spark: SparkSession, d: str) -> DataFrame:
    return samplers.universe(load(spark, d, "orders"), ["o_custkey"], 0.1, seed=2, family="md5").select("o_orderkey", "o_custkey")


def _universe_pair(spark: SparkSession, d: str) -> DataFrame:
    a = samplers.universe(load(spark, d, "lineitem"), ["l_orderkey"], 0.1, seed=2, family="md5")
    b = samplers.universe(load(spark, d, "orders"), ["o_orderkey"], 0.1, seed=2, family="md5")
    return a.join(b, a["l_orderkey"] == b["o_orderkey"]).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


def _distinct_exact(spark: SparkSession, d: str) -> DataFrame:
    kept = samplers.distinct(load(spark, d, "events"), ["user_id"], 0.1, 5, seed=3, weight="w", mode="exact", by=["event_id"], family="md5")
    return kept.select("event_id", "user_id", "w")


def _many_columns(spark: SparkSession, d: str) -> DataFrame:
    return samplers.universe(load(spark, d, "part"), ["p_brand", "p_type", "p_size"], 0.2, seed=4, family="md5").select("p_partkey")


def _train(spark: SparkSession, d: str) -> DataFrame:
    return slicing.split_train_test(load(spark, d, "documents"), 0.8, ["doc_id"], 5, "md5")[0].select("doc_id")


def _test(spark: SparkSession, d: str) -> DataFrame:
    return slicing.split_train_test(load(spark, d, "documents"), 0.8, ["doc_id"], 5, "md5")[1].select("doc_id")


def _dialogues(spark: SparkSession, d: str) -> DataFrame:
    return samplers.universe(load(spark, d, "conversations"), ["conv_id"], 0.3, seed=6, family="md5").select("conv_id", "turn")


def _silo(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "documents").join(load(spark, d, "labels"), "doc_id").select("doc_id", "lang", "quality", "toxic")
    return slicing.slice_sample(rows, [("toxic = 1", 1.0), ("quality = 1", 0.3)], ["doc_id"], 7, 0.5, "md5", "w")


def _three_way(spark: SparkSession, d: str) -> DataFrame:
    parts = slicing.split_many(load(spark, d, "orders"), [0.7, 0.2, 0.1], ["o_orderkey"], 8, "md5")
    out = [p.select("o_orderkey", F.lit(i).alias("part")) for i, p in enumerate(parts)]
    return out[0].unionByName(out[1]).unionByName(out[2])


def _output_docs(spark: SparkSession, d: str) -> DataFrame:
    return samplers.distinct(load(spark, d, "documents"), ["lang", "source"], 0.05, 2, seed=9, weight=None, mode="exact", by=["doc_id"], family="md5").select("doc_id", "lang", "source")


def _hash_buckets(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders")
    return o.groupBy(F.pmod(key_hash(o, ["o_custkey"], 1, "md5"), F.lit(16)).alias("bucket")).agg(F.count("*").alias("n"))


def _sketch(mode: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        kept = samplers.distinct(load(spark, d, "lineitem"), ["l_suppkey"], 0.1, 20, seed=3, weight="w", mode=mode)
        return kept.groupBy("l_suppkey").agg(F.count("*").alias("kept"), F.sum("w").alias("estimate"))

    return run


def _generator(spark: SparkSession, d: str) -> DataFrame:
    return samplers.uniform(load(spark, d, "lineitem"), 0.1, seed=3, weight="w").groupBy("l_returnflag").agg(F.count("*").alias("kept"), F.sum("w").alias("estimate"))


QUERIES: dict[str, Query] = {
    "rel_statistics": _stats, "rel_quantiles": _quantiles, "rel_approximate": _approx, "rel_collect": _collect, "rel_json": _json, "rel_arrays": _arrays, "rel_maps": _maps, "rel_interval_join": _interval,
    "rel_asof_join": _asof, "rel_tumbling": _tumbling, "rel_sliding": _sliding, "rel_session": _session, "rel_rounding": _rounds, "rel_urls": _urls,
    "uniform_keyed_lineitem": _uniform_keyed, "uniform_generator": _generator, "universe_orders": _universe, "universe_many_columns": _many_columns, "universe_join_pair": _universe_pair, "distinct_exact_users": _distinct_exact,
    "split_train": _train, "split_test": _test, "split_three_ways": _three_way, "split_dialogues": _dialogues, "silo_training": _silo, "output_sample_docs": _output_docs, "hash_buckets": _hash_buckets,
    "distinct_sketch": _sketch("sketch"), "distinct_partitioned": _sketch("partitioned"), "distinct_salted": _sketch("salted"), "distinct_dictionary": _sketch("dictionary"),
}

ORACLES: dict[str, str] = {
    "rel_statistics": "SELECT l_returnflag, ROUND(stddev_samp(l_quantity), 6) AS sd, ROUND(var_pop(l_quantity), 6) AS va, ROUND(corr(l_quantity, l_extendedprice), 6) AS co, ROUND(covar_samp(l_quantity, l_discount), 6) AS cv, ROUND(regr_slope(l_extendedprice, l_quantity), 6) AS slope FROM lineitem GROUP BY 1",
    "rel_quantiles": "SELECT event_type, ROUND(quantile_cont(value, 0.5), 6) AS median, ROUND(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1",
    "rel_collect": "SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS kinds FROM events GROUP BY 1",
    "rel_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, CAST(json_extract_string(props, '$.k') AS INTEGER) AS again FROM events",
    "rel_arrays": "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS width, embedding[1] AS first, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, list_max(embedding) AS top, ROUND(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS square_sum FROM embeddings",
    "rel_maps": "SELECT user_id, CAST(COUNT(DISTINCT event_type) AS INTEGER) AS kinds, COUNT(*) FILTER (event_type = 'view') AS views, COUNT(*) AS n FROM events GROUP BY 1",
    "rel_interval_join": "SELECT a.user_id, a.event_id AS click_id, b.event_id AS buy_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 12 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    "rel_asof_join": "SELECT b.event_id, c.event_id AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') b ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON b.user_id = c.user_id AND b.ts >= c.ts",
    "rel_tumbling": "SELECT date_trunc('day', ts)::TIMESTAMP AS day_start, event_type, COUNT(*) AS n FROM events GROUP BY ALL",
    "rel_sliding": "SELECT from_day, COUNT(*) AS n FROM (SELECT unnest([date_trunc('day', ts)::TIMESTAMP, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY]) AS from_day FROM events) GROUP BY 1",
    "rel_session": "SELECT user_id, COUNT(*) AS sessions, MAX(n) AS longest FROM (SELECT user_id, s, COUNT(*) AS n FROM (SELECT user_id, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (SELECT user_id, ts, CASE WHEN ts < LAG(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY ALL) GROUP BY 1",
    "rel_rounding": "SELECT p_partkey, ROUND(p_retailprice, 0) AS whole, CASE WHEN p_retailprice >= 2000 THEN 11 WHEN p_retailprice < 900 THEN 0 ELSE CAST(FLOOR((p_retailprice - 900) / (1100.0::DOUBLE) * 10) AS BIGINT) + 1 END AS bucket, ROUND(ln(p_retailprice), 6) AS ln, ((p_partkey - 100) % 7 + 7) % 7 AS mod7 FROM part",
    "rel_urls": "SELECT page_id, split_part(url, '://', 1) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages",
    "uniform_keyed_lineitem": f"SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity FROM lineitem WHERE {duckdb_keeps(LINE, 0.05, 1)}",
    "universe_orders": f"SELECT o_orderkey, o_custkey FROM orders WHERE {duckdb_keeps(['o_custkey'], 0.1, 2)}",
    "universe_many_columns": f"SELECT p_partkey FROM part WHERE {duckdb_keeps(['p_brand', 'p_type', 'p_size'], 0.2, 4)}",
    "universe_join_pair": f"SELECT o_orderpriority, COUNT(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {duckdb_keeps(['o_orderkey'], 0.1, 2)} GROUP BY 1",
    "distinct_exact_users": f"SELECT event_id, user_id, CASE WHEN place <= 5 THEN 1.0::DOUBLE ELSE 10.0::DOUBLE END AS w FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY {duckdb_hash(['event_id'], 3)}, event_id) AS place FROM events) WHERE place <= 5 OR {duckdb_keeps(['event_id'], 0.1, 4)}",
    "split_train": f"SELECT doc_id FROM documents WHERE {duckdb_keeps(['doc_id'], 0.8, 5)}",
    "split_test": f"SELECT doc_id FROM documents WHERE NOT {duckdb_keeps(['doc_id'], 0.8, 5)}",
    "split_three_ways": f"SELECT o_orderkey, CASE WHEN h < {round(0.7 * 2**52)} THEN 0 WHEN h < {round((0.7 + 0.2) * 2**52)} THEN 1 ELSE 2 END AS part FROM (SELECT o_orderkey, {duckdb_hash(['o_orderkey'], 8)} AS h FROM orders)",
    "split_dialogues": f"SELECT conv_id, turn FROM conversations WHERE {duckdb_keeps(['conv_id'], 0.3, 6)}",
    "silo_training": f"SELECT doc_id, lang, quality, toxic, 1.0::DOUBLE / rate AS w FROM (SELECT doc_id, lang, quality, toxic, CASE WHEN toxic = 1 THEN 1.0::DOUBLE WHEN quality = 1 THEN 0.3::DOUBLE ELSE 0.5::DOUBLE END AS rate FROM documents JOIN labels USING (doc_id)) WHERE {duckdb_hash(['doc_id'], 7)} < rate * {2**52}::DOUBLE",
    "output_sample_docs": f"SELECT doc_id, lang, source FROM (SELECT *, row_number() OVER (PARTITION BY lang, source ORDER BY {duckdb_hash(['doc_id'], 9)}, doc_id) AS place FROM documents) WHERE place <= 2 OR {duckdb_keeps(['doc_id'], 0.05, 10)}",
    "hash_buckets": f"SELECT {duckdb_hash(['o_custkey'], 1)} % 16 AS bucket, COUNT(*) AS n FROM orders GROUP BY 1",
}
