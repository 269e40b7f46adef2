"""Basket views over the given tables: (basket_id string, items array<string> sorted and distinct), each with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.sources import table

WORD = "[a-zà-öø-ÿ]+"


def gather(long: DataFrame) -> DataFrame:
    """(basket_id, item) rows to baskets; copies of a pair meet in the map-side set."""
    return long.where("item is not null").groupBy(F.col("basket_id").cast("string").alias("basket_id")).agg(F.array_sort(F.collect_set(F.col("item").cast("string"))).alias("items"))


def orders_by(spark: SparkSession, d: str, column: str) -> DataFrame:
    lines = table(spark, d, "lineitem")
    if column.startswith("p_") and column != "p_partkey":
        lines = lines.select("l_orderkey", "l_partkey").join(table(spark, d, "part").select("p_partkey", column), F.col("l_partkey") == F.col("p_partkey"))
    else:
        column = {"p_partkey": "l_partkey"}.get(column, column)
    return gather(lines.select(F.col("l_orderkey").alias("basket_id"), F.col(column).alias("item")))


def attributes_of(spark: SparkSession, d: str) -> DataFrame:
    """Each line item is a basket of ten attributes; its id is its place in its file, since order and line number repeat."""
    lines = table(spark, d, "lineitem").select("*", F.concat_ws(":", F.col("_metadata.file_name"), F.col("_metadata.row_index")).alias("basket_id"))
    part = table(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    customer = table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    nation = table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    all_ = lines.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))

    def tag(name: str, value: str | Column) -> Column:
        return F.concat(F.lit(f"{name}="), (F.col(value) if isinstance(value, str) else value).cast("string"))

    parts = [tag("rf", "l_returnflag"), tag("ls", "l_linestatus"), tag("brand", "p_brand"), tag("type", "p_type"), tag("st", "o_orderstatus"), tag("pr", "o_orderpriority"), tag("seg", "c_mktsegment"), tag("reg", "n_regionkey"), tag("qty", F.floor(F.col("l_quantity") / 10).cast("int")), tag("disc", F.round(F.col("l_discount") * 100).cast("int"))]
    return all_.select("basket_id", F.array_sort(F.array(*parts)).alias("items"))


def customer_brand(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey").join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return gather(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("basket_id"), F.col("p_brand").alias("item")))


def words(df: DataFrame, key: Column, text: Column) -> DataFrame:
    """Distinct words, row by row: no shuffle where a row is a basket. Texts without words are empty baskets."""
    found = F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))
    return df.select(key.cast("string").alias("basket_id"), F.array_sort(F.array_distinct(found)).alias("items"))


def vector_top(spark: SparkSession, d: str, top: int = 8) -> DataFrame:
    pairs = F.transform("embedding", lambda v, i: F.struct((-v).alias("v"), i.alias("i")))
    best = F.slice(F.array_sort(pairs), 1, top)
    return table(spark, d, "embeddings").select(F.col("vec_id").cast("string").alias("basket_id"), F.array_sort(F.transform(best, lambda x: F.concat(F.lit("d"), x["i"].cast("string")))).alias("items"))


def _page_text() -> Column:
    return F.regexp_replace(F.coalesce(F.col("html"), F.lit("")), "<[^>]*>", " ")


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "order_brand": lambda s, d: orders_by(s, d, "p_brand"),
    "order_type": lambda s, d: orders_by(s, d, "p_type"),
    "order_name": lambda s, d: orders_by(s, d, "p_name"),
    "order_part": lambda s, d: orders_by(s, d, "p_partkey"),
    "order_supp": lambda s, d: orders_by(s, d, "l_suppkey"),
    "line_attr": attributes_of,
    "cust_brand": customer_brand,
    "turn_token": lambda s, d: words(table(s, d, "conversations"), F.concat_ws(":", "conv_id", "turn"), F.col("text")),
    "doc_token": lambda s, d: words(table(s, d, "documents"), F.col("doc_id"), F.col("text")),
    "page_token": lambda s, d: words(table(s, d, "pages"), F.col("page_id"), _page_text()),
    "bench_token": lambda s, d: words(table(s, d, "benchmark"), F.col("item_id"), F.col("text")),
    "conv_token": lambda s, d: gather(words(table(s, d, "conversations"), F.col("conv_id"), F.col("text")).select("basket_id", F.explode("items").alias("item"))),
    "user_day_event": lambda s, d: gather(table(s, d, "events").select(F.concat_ws(":", "user_id", F.to_date("ts").cast("string")).alias("basket_id"), F.col("event_type").alias("item"))),
    "hour_user": lambda s, d: gather(table(s, d, "events").select(F.date_trunc("hour", "ts").cast("string").alias("basket_id"), F.concat(F.lit("u"), F.col("user_id").cast("string")).alias("item"))),
    "emb_top8": vector_top,
}


def _orders_sql(col: str) -> str:
    return f"SELECT DISTINCT l_orderkey AS b, {col}::VARCHAR AS i FROM lineitem JOIN part ON l_partkey = p_partkey"


def _words_sql(key: str, text: str, name: str) -> str:
    return f"SELECT DISTINCT b, unnest(ws) AS i FROM (SELECT {key} AS b, regexp_extract_all(lower(coalesce({text}, '')), '{WORD}') AS ws FROM {name})"


#: view -> SQL of its distinct (b, i) rows; LONG_N has the number of baskets where empty ones count
LONG_SQL = {
    "order_brand": _orders_sql("p_brand"),
    "order_type": _orders_sql("p_type"),
    "order_name": _orders_sql("p_name"),
    "order_part": _orders_sql("l_partkey"),
    "order_supp": _orders_sql("l_suppkey"),
    "line_attr": """SELECT b, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus, 'brand=' || p_brand, 'type=' || p_type, 'st=' || o_orderstatus, 'pr=' || o_orderpriority, 'seg=' || c_mktsegment, 'reg=' || n_regionkey,
  'qty=' || floor(l_quantity / 10)::INTEGER, 'disc=' || round(l_discount * 100)::INTEGER]) AS i FROM (SELECT *, row_number() OVER () AS b FROM lineitem) JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey""",
    "cust_brand": "SELECT DISTINCT o_custkey AS b, p_brand AS i FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey",
    "turn_token": _words_sql("conv_id || ':' || turn", "text", "conversations"),
    "doc_token": _words_sql("doc_id", "text", "documents"),
    "page_token": _words_sql("page_id", "regexp_replace(html, '<[^>]*>', ' ', 'g')", "pages"),
    "bench_token": _words_sql("item_id", "text", "benchmark"),
    "conv_token": _words_sql("conv_id", "text", "conversations"),
    "user_day_event": "SELECT DISTINCT user_id || ':' || ts::DATE AS b, event_type AS i FROM events",
    "hour_user": "SELECT DISTINCT date_trunc('hour', ts) AS b, 'u' || user_id AS i FROM events",
    "emb_top8": "SELECT b, 'd' || j AS i FROM (SELECT vec_id AS b, j, row_number() OVER (PARTITION BY vec_id ORDER BY v DESC, j) AS r FROM (SELECT vec_id, unnest(embedding) AS v, unnest(range(0, len(embedding))) AS j FROM embeddings)) WHERE r <= 8",
}
LONG_N = {"doc_token": "SELECT count(*) FROM documents", "page_token": "SELECT count(*) FROM pages", "bench_token": "SELECT count(*) FROM benchmark", "turn_token": "SELECT count(*) FROM conversations"}


def view(spark: SparkSession, d: str, name: str) -> DataFrame:
    return VIEWS[name](spark, d)


def with_empty(baskets: DataFrame, keys: DataFrame) -> DataFrame:
    """Baskets for every key (basket_id), empty where there is none."""
    return keys.select(F.col("basket_id").cast("string")).join(baskets, "basket_id", "left").select("basket_id", F.coalesce("items", F.array().cast("array<string>")).alias("items"))
