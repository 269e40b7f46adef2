"""Named relational operators around the methods, each with the SQL another engine answers it by.

Where both engines speak the same SQL, one text serves both.
"""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from basketlab.baskets import LONG_SQL, view
from basketlab.lattice import Itemset
from basketlab.sampling import bucket, bucket_sql
from basketlab.sources import table

Query = Callable[[SparkSession, str], DataFrame]
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: basket (b, i) of order_brand, as a WITH clause both engines read
V = "v AS (SELECT DISTINCT l_orderkey AS b, p_brand AS i FROM lineitem JOIN part ON l_partkey = p_partkey)"


def shared(text: str) -> tuple[Query, str]:
    """One text for both engines; tables are bound as frames, so no name is left behind in the catalog."""
    used = [t for t in TABLES if re.search(rf"\b{t}\b", text)]

    def run(spark: SparkSession, d: str) -> DataFrame:
        body = text if not used else re.sub(r"\b(" + "|".join(used) + r")\b(?!\.)", r"{\1}", text)
        return spark.sql(body, **{t: table(spark, d, t) for t in used})

    return run, text


def brand(s: SparkSession, d: str) -> DataFrame:
    """Long form of order_brand."""
    return view(s, d, "order_brand").select("basket_id", F.explode("items").alias("item"))


def sampled(s: SparkSession, d: str, seed: int = 7, share: float = 0.2) -> DataFrame:
    return view(s, d, "order_brand").where(bucket(seed, "basket_id") < int(share * (1 << 52)))


SAMPLED = f"v AS (SELECT * FROM ({LONG_SQL['order_brand']})), s AS (SELECT * FROM v WHERE {bucket_sql(7, 'b')} < {int(0.2 * (1 << 52))})"

SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")

BOTH: dict[str, tuple[Query, str]] = {
    "scan_project_filter": shared("SELECT l_orderkey, l_partkey, l_quantity, l_returnflag, l_shipmode_day FROM (SELECT l_orderkey, l_partkey, l_quantity, l_returnflag, CAST(l_shipdate AS DATE) AS l_shipmode_day FROM lineitem WHERE l_shipdate >= DATE '1996-01-01' AND l_quantity BETWEEN 5 AND 15 AND l_returnflag IN ('R', 'A')) x"),
    "scan_string_predicates": shared("SELECT p_partkey, p_name, p_brand FROM part WHERE p_name IS NOT NULL AND (p_brand LIKE 'Brand#1%' OR p_type LIKE '%O%')"),
    "join_inner_hash": shared(f"WITH {V} SELECT b AS order_key, i AS item FROM v"),
    "join_broadcast_dims": (
        lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy(F.concat(F.lit("seg="), "c_mktsegment").alias("seg"), F.concat(F.lit("reg="), "r_name").alias("reg")).agg(F.count("*").alias("n")),
        "SELECT 'seg=' || c_mktsegment AS seg, 'reg=' || r_name AS reg, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2",
    ),
    "join_sort_merge": (
        lambda s, d: table(s, d, "lineitem").select("l_orderkey").hint("merge").join(table(s, d, "orders").select("o_orderkey", "o_orderpriority"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")),
        "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
    ),
    "join_left_outer_empty": shared("SELECT count(*) AS n_orders, sum(CASE WHEN l_orderkey IS NULL THEN 1 ELSE 0 END) AS n_empty FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) l ON l_orderkey = o_orderkey"),
    "join_right_outer": shared("SELECT p_partkey, count(b) AS n FROM (SELECT DISTINCT l_orderkey AS b, l_partkey FROM lineitem) l RIGHT JOIN part ON l_partkey = p_partkey GROUP BY p_partkey"),
    "join_full_outer_compare": (
        lambda s, d: brand(s, d).groupBy("item").agg(F.count("*").alias("n_all")).join(sampled(s, d).select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n_sample")).where("n_sample >= 470"), "item", "full").select("item", "n_all", "n_sample", F.when(F.col("n_sample").isNull(), "only_all").when(F.col("n_all").isNull(), "only_sample").otherwise("both").alias("side")),
        f"WITH {SAMPLED} SELECT coalesce(a.i, s2.i) AS item, n_all, n_sample, CASE WHEN n_sample IS NULL THEN 'only_all' WHEN n_all IS NULL THEN 'only_sample' ELSE 'both' END AS side FROM (SELECT i, count(*) AS n_all FROM v GROUP BY 1) a FULL JOIN (SELECT i, count(*) AS n_sample FROM s GROUP BY 1 HAVING count(*) >= 470) s2 ON a.i = s2.i",
    ),
    "join_semi_contains": shared(f"WITH {V} SELECT DISTINCT b AS order_key FROM v WHERE i = 'Brand#11' AND EXISTS (SELECT 1 FROM v w WHERE w.b = v.b AND w.i = 'Brand#12')"),
    "join_anti_rest": (
        lambda s, d: view(s, d, "order_brand").join(sampled(s, d).select("basket_id"), "basket_id", "left_anti").select(F.col("basket_id").cast("long").alias("order_key")),
        f"WITH {SAMPLED} SELECT DISTINCT b AS order_key FROM v WHERE b NOT IN (SELECT b FROM s)",
    ),
    "join_self_pairs": shared(f"WITH {V} SELECT x.i AS item_a, y.i AS item_b, count(*) AS n FROM v x JOIN v y ON x.b = y.b AND x.i < y.i GROUP BY x.i, y.i"),
    "join_self_triples": shared(f"WITH {V} SELECT x.i AS item_a, y.i AS item_b, z.i AS item_c, count(*) AS n FROM v x JOIN v y ON x.b = y.b AND x.i < y.i JOIN v z ON z.b = y.b AND y.i < z.i GROUP BY x.i, y.i, z.i"),
    "join_cross_candidates": shared(f"WITH {V}, c AS (SELECT x.p_brand AS a, y.p_brand AS z FROM (SELECT DISTINCT p_brand FROM part WHERE p_brand LIKE 'Brand#1%') x CROSS JOIN (SELECT DISTINCT p_brand FROM part WHERE p_brand LIKE 'Brand#2%') y) SELECT a AS item_a, z AS item_b, count(*) AS n FROM c JOIN v p ON p.i = a JOIN v q ON q.i = z AND q.b = p.b GROUP BY a, z"),
    "join_range_bands": shared("WITH bands AS (SELECT 0.0 AS lo, 10.0 AS hi UNION ALL SELECT 10.0, 50.0 UNION ALL SELECT 50.0, 100.0 UNION ALL SELECT 100.0, 1000000.0) SELECT lo, hi, count(*) AS n FROM events JOIN bands ON value >= lo AND value < hi GROUP BY lo, hi"),
    "join_interval_events": (
        lambda s, d: (lambda e: e.alias("a").join(e.alias("b"), (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.event_type") != F.col("b.event_type")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 1 HOUR"))).groupBy(F.col("a.event_type").alias("first_type"), F.col("b.event_type").alias("then_type")).agg(F.count("*").alias("n")))(table(s, d, "events").select("user_id", "event_type", "ts")),
        "SELECT a.event_type AS first_type, b.event_type AS then_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type <> b.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY 1, 2",
    ),
    "join_asof_last_event": (
        lambda s, d: table(s, d, "events").withColumn("prev", F.last(F.when(F.col("event_type") != "purchase", F.col("event_id")), ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1))).where("event_type = 'purchase'").select("event_id", F.col("prev").alias("last_other")),
        "SELECT event_id, last_other FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type <> 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_other FROM events) WHERE event_type = 'purchase'",
    ),
    "agg_support": shared(f"WITH {V}, t AS (SELECT count(DISTINCT b) AS n FROM v) SELECT i AS item, count(*) AS n_support, max(n) AS n_total, round(count(*) / CAST(max(n) AS DOUBLE), 9) AS fr FROM v CROSS JOIN t GROUP BY i HAVING count(*) * 100 >= 5 * max(n)"),
    "agg_distinct": shared("SELECT count(DISTINCT l_partkey) AS n_parts, count(DISTINCT l_suppkey) AS n_suppliers FROM lineitem"),
    "agg_grouping_sets": shared("SELECT c_mktsegment, n_regionkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY GROUPING SETS ((c_mktsegment), (n_regionkey), ())"),
    "agg_cube": shared("SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)"),
    "agg_rollup": shared("SELECT lang, source, count(*) AS n, max(n_chars) AS longest FROM documents GROUP BY ROLLUP (lang, source)"),
    "agg_pivot": (
        lambda s, d: brand(s, d).join(table(s, d, "orders").select(F.col("o_orderkey").cast("string").alias("basket_id"), "o_custkey"), "basket_id").join(table(s, d, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey")).groupBy("item").pivot("c_mktsegment", SEGMENTS).agg(F.count(F.lit(1))).select("item", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in SEGMENTS]),
        f"SELECT i AS item, {', '.join(f"count(*) FILTER (c_mktsegment = '{c}') AS {c.lower()}" for c in SEGMENTS)} FROM ({LONG_SQL['order_brand']}) JOIN orders ON o_orderkey = b JOIN customer ON c_custkey = o_custkey GROUP BY 1",
    ),
    "agg_filtered": shared("SELECT count(*) AS n, count(*) FILTER (WHERE l_returnflag = 'R') AS n_r, count(*) FILTER (WHERE l_returnflag = 'R' AND l_quantity >= 25) AS n_rq, count(*) FILTER (WHERE l_discount >= 0.05) AS n_d FROM lineitem"),
    "agg_collect_basket": (
        lambda s, d: view(s, d, "order_brand").select(F.col("basket_id").cast("long").alias("order_key"), F.array_join("items", "|").alias("basket")),
        f"SELECT b AS order_key, string_agg(i, '|' ORDER BY i) AS basket FROM ({LONG_SQL['order_brand']}) GROUP BY 1",
    ),
    "agg_bitmap_support": (
        lambda s, d: brand(s, d).select("item", F.col("basket_id").cast("long").alias("p")).groupBy("item", F.bitmap_bucket_number("p").alias("bn")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("p"))).alias("c")).groupBy("item").agg(F.sum("c").alias("n_support")),
        f"SELECT i AS item, count(*)::BIGINT AS n_support FROM ({LONG_SQL['order_brand']}) GROUP BY 1",
    ),
    "agg_stats_error": (
        lambda s, d: (lambda a, b: a.crossJoin(b))(brand(s, d).groupBy("item").agg(F.count("*").alias("n")).agg(F.round(F.avg("n"), 6).alias("mean_n"), F.round(F.stddev("n"), 6).alias("sd_n"), F.max("n").alias("max_n"), F.round(F.percentile("n", 0.5), 6).alias("median_n")), brand(s, d).agg(F.count("*").alias("pairs"))),
        f"SELECT round(avg(n), 6) AS mean_n, round(stddev(n), 6) AS sd_n, max(n) AS max_n, round(quantile_cont(n, 0.5), 6) AS median_n, sum(n)::BIGINT AS pairs FROM (SELECT i, count(*) AS n FROM ({LONG_SQL['order_brand']}) GROUP BY 1)",
    ),
    "agg_quality_labels": shared("SELECT quality, toxic, lang, count(*) AS n, sum(n_chars) AS chars FROM labels JOIN documents ON labels.doc_id = documents.doc_id GROUP BY quality, toxic, lang".replace("labels.doc_id = documents.doc_id", "ld = doc_id").replace("FROM labels", "FROM (SELECT doc_id AS ld, quality, toxic FROM labels) l")),
    "win_ntile_support": shared(f"WITH {V}, c AS (SELECT i, count(*) AS n FROM v GROUP BY i) SELECT i AS item, n, ntile(4) OVER (ORDER BY n, i) AS quartile, round(percent_rank() OVER (ORDER BY n), 9) AS pr, round(cume_dist() OVER (ORDER BY n), 9) AS cd FROM c"),
    "win_lag_lead_events": shared("SELECT event_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after_type FROM events"),
    "win_range_frame": (
        lambda s, d: table(s, d, "events").withColumn("e", F.unix_timestamp(F.col("ts").cast("timestamp"))).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("e").rangeBetween(-3600, 0)).alias("n_hour")),
        "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts)) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n_hour FROM events",
    ),
    "win_running_logfact": shared("SELECT o_custkey, k, round(sum(ln(k)) OVER (PARTITION BY o_custkey ORDER BY k ROWS UNBOUNDED PRECEDING), 6) AS logfact FROM (SELECT o_custkey, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS BIGINT) AS k FROM orders) x"),
    "sort_topk_itemsets": shared(f"WITH {V} SELECT x.i AS item_a, y.i AS item_b, count(*) AS n FROM v x JOIN v y ON x.b = y.b AND x.i < y.i GROUP BY x.i, y.i ORDER BY n DESC, item_a, item_b LIMIT 20"),
    "sort_bottom_k_sample": (
        lambda s, d: view(s, d, "order_brand").orderBy(bucket(7, "basket_id"), "basket_id").limit(500).select(F.col("basket_id").cast("long").alias("order_key")),
        f"SELECT DISTINCT b AS order_key, {bucket_sql(7, 'b')} AS h FROM ({LONG_SQL['order_brand']}) ORDER BY h, order_key::VARCHAR LIMIT 500".replace("SELECT DISTINCT b AS order_key", "SELECT order_key FROM (SELECT DISTINCT b AS order_key").replace(f"FROM ({LONG_SQL['order_brand']}) ORDER", f"FROM ({LONG_SQL['order_brand']})) ORDER"),
    ),
    "set_union_local": shared(f"WITH {V}, p AS (SELECT b % 4 AS part, i, count(*) AS n FROM v GROUP BY b % 4, i), t AS (SELECT b % 4 AS part, count(DISTINCT b) AS m FROM v GROUP BY b % 4) SELECT DISTINCT i AS item FROM p JOIN t ON p.part = t.part WHERE n * 100 >= 15 * m"),
    "set_intersect_segments": shared("SELECT p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING' GROUP BY p_brand HAVING count(*) >= 450 INTERSECT SELECT p_brand FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'MACHINERY' GROUP BY p_brand HAVING count(*) >= 450"),
    "set_except_lost": (
        lambda s, d: brand(s, d).groupBy("item").agg(F.count("*").alias("n")).where("n >= 2200").select("item").subtract(sampled(s, d).select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n")).where("n >= 450").select("item")),
        f"WITH {SAMPLED} SELECT i AS item FROM v GROUP BY 1 HAVING count(*) >= 2200 EXCEPT SELECT i FROM s GROUP BY 1 HAVING count(*) >= 450",
    ),
    "sub_scalar_exists": shared(f"WITH {V}, c AS (SELECT i, count(*) AS n FROM v GROUP BY i) SELECT i AS item, n FROM c WHERE n > (SELECT avg(n) FROM c) AND EXISTS (SELECT 1 FROM part WHERE p_brand = i AND p_size > 10)"),
    "reshape_explode_stack": (
        lambda s, d: table(s, d, "customer").select("c_custkey", F.col("c_mktsegment").alias("seg"), F.col("c_nationkey").cast("string").alias("nat")).unpivot("c_custkey", ["seg", "nat"], "attr", "value").select("c_custkey", F.concat("attr", F.lit("="), "value").alias("item")),
        "SELECT c_custkey, 'seg=' || c_mktsegment AS item FROM customer UNION ALL SELECT c_custkey, 'nat=' || c_nationkey FROM customer",
    ),
    "fn_string_tokens": (
        lambda s, d: view(s, d, "doc_token").select(F.col("basket_id").cast("long").alias("doc_id"), F.size("items").cast("long").alias("n_words")),
        "SELECT doc_id, len(list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[a-zà-öø-ÿ]+')))::BIGINT AS n_words FROM documents",
    ),
    "fn_html_words": (
        lambda s, d: view(s, d, "page_token").select(F.col("basket_id").cast("long").alias("page_id"), F.size("items").cast("long").alias("n_words")),
        "SELECT page_id, len(list_distinct(regexp_extract_all(lower(regexp_replace(coalesce(html, ''), '<[^>]*>', ' ', 'g')), '[a-zà-öø-ÿ]+')))::BIGINT AS n_words FROM pages",
    ),
    "fn_url_items": (
        lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]*)", 1).alias("host"), F.regexp_extract("url", "^[a-z]+://[^/?#]*/([^/?#]*)", 1).alias("first_part")),
        "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]*/([^/?#]*)', 1) AS first_part FROM pages",
    ),
    "fn_date_baskets": (
        lambda s, d: table(s, d, "orders").groupBy(F.concat(F.lit("m="), F.month("o_orderdate")).alias("item_m"), F.concat(F.lit("d="), F.dayofweek("o_orderdate") - 1).alias("item_d")).agg(F.count("*").alias("n")),
        "SELECT 'm=' || month(o_orderdate) AS item_m, 'd=' || dayofweek(o_orderdate) AS item_d, count(*) AS n FROM orders GROUP BY 1, 2",
    ),
    "fn_math_bounds": shared("SELECT l_discount AS eps, l_tax AS delta, CAST(ceil(ln(2.0 / l_tax) / (2.0 * l_discount * l_discount)) AS BIGINT) AS one_set, CAST(ceil(ln(2000.0 / l_tax) / (2.0 * l_discount * l_discount)) AS BIGINT) AS thousand_sets, count(*) AS n FROM lineitem WHERE l_discount > 0 AND l_tax > 0 GROUP BY l_discount, l_tax"),
    "fn_array_algebra": (
        lambda s, d: view(s, d, "order_type").select(F.explode(F.transform(F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size("items")) - 1), lambda m: F.array_join(F.filter("items", lambda x, i: F.call_function("getbit", m, i) == 1), "|"))).alias("itemset")).groupBy("itemset").agg(F.count("*").alias("n_support")),
        f"SELECT itemset, count(*) AS n_support FROM (SELECT array_to_string(list_filter(x, lambda e, j: (m >> (j - 1)::INTEGER) & 1 = 1), '|') AS itemset FROM (SELECT x, unnest(range(1, 1 << len(x))) AS m FROM (SELECT list(i ORDER BY i) AS x FROM ({LONG_SQL['order_type']}) GROUP BY b))) GROUP BY 1",
    ),
    "fn_array_embedding": (
        lambda s, d: view(s, d, "emb_top8").select(F.col("basket_id").cast("long").alias("vec_id"), F.array_join("items", "|").alias("basket")),
        f"SELECT b AS vec_id, string_agg(i, '|' ORDER BY i) AS basket FROM ({LONG_SQL['emb_top8']}) GROUP BY 1",
    ),
    "fn_map_support": (
        lambda s, d: brand(s, d).groupBy("item").agg(F.count("*").alias("n")).agg(F.map_from_entries(F.collect_list(F.struct("item", "n"))).alias("m")).select(F.element_at("m", F.lit("Brand#11")).alias("n11"), F.element_at("m", F.lit("Brand#22")).alias("n22"), F.size("m").cast("long").alias("n_items")),
        f"SELECT count(*) FILTER (i = 'Brand#11') AS n11, count(*) FILTER (i = 'Brand#22') AS n22, count(DISTINCT i) AS n_items FROM ({LONG_SQL['order_brand']})",
    ),
    "fn_json_props": (
        lambda s, d: table(s, d, "events").select(F.concat(F.lit("k="), F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")).alias("item")).groupBy("item").agg(F.count("*").alias("n")),
        "SELECT 'k=' || floor((props::JSON->>'$.k')::INTEGER / 10)::BIGINT AS item, count(*) AS n FROM events GROUP BY 1",
    ),
    "fn_decimal_threshold": shared(f"WITH {V}, t AS (SELECT count(DISTINCT b) AS n FROM v), c AS (SELECT i, count(*) AS n_support FROM v GROUP BY i) SELECT i AS item, n_support FROM c CROSS JOIN t WHERE CAST(n_support AS DECIMAL(18, 0)) >= CAST(0.15 AS DECIMAL(4, 2)) * CAST(n AS DECIMAL(18, 0))"),
    "conv_role_items": (
        lambda s, d: table(s, d, "conversations").select("conv_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit("[a-zà-öø-ÿ]+"), F.lit(0)))).alias("w"), "role").select("conv_id", F.concat("role", F.lit(":"), "w").alias("item")).distinct().groupBy("item").agg(F.count("*").alias("n")).where("n >= 20"),
        "SELECT item, count(*) AS n FROM (SELECT DISTINCT conv_id, role || ':' || w AS item FROM (SELECT conv_id, role, unnest(regexp_extract_all(lower(coalesce(text, '')), '[a-zà-öø-ÿ]+')) AS w FROM conversations)) GROUP BY 1 HAVING count(*) >= 20",
    ),
    "bench_contamination_items": (
        lambda s, d: view(s, d, "bench_token").select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n_bench")).join(view(s, d, "doc_token").select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n_docs")), "item"),
        f"SELECT item, n_bench, n_docs FROM (SELECT i AS item, count(*) AS n_bench FROM ({LONG_SQL['bench_token']}) GROUP BY 1) JOIN (SELECT i AS item, count(*) AS n_docs FROM ({LONG_SQL['doc_token']}) GROUP BY 1) USING (item)",
    ),
    "supplier_region_baskets": shared("SELECT r_name AS item, count(DISTINCT l_orderkey) AS n_support FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"),
}


def approx_distinct(s: SparkSession, d: str) -> DataFrame:
    """A sketch beside the exact number: whether it is within three per cent."""
    both = table(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("n_parts"), F.approx_count_distinct("l_partkey", 0.01).alias("guess"))
    return both.select("n_parts", (F.abs(F.col("guess") - F.col("n_parts")) <= 0.03 * F.col("n_parts")).alias("within"))


def support_of(baskets: DataFrame, itemset: Itemset) -> DataFrame:
    from basketlab.counting import frequency

    return frequency(baskets, itemset)
