"""Readers and writers of baskets and itemsets."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BASKETS = "basket_id string, items array<string>"


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def baskets_from(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = " ") -> DataFrame:
    """Baskets from files: parquet, orc or json with (basket_id, items); csv (basket_id, item) long; text with one basket a line."""
    if fmt == "text":
        lines = spark.read.text(path)
        return tidy(lines.select(F.xxhash64("value", F.monotonically_increasing_id()).cast("string").alias("basket_id"), F.array_remove(F.split(F.trim("value"), sep), "").alias("items")))
    if fmt == "csv":
        rows = spark.read.schema("basket_id string, item string").csv(path, header=True)
        return rows.groupBy("basket_id").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return tidy(spark.read.format(fmt).schema(BASKETS).load(path))


def from_rows(spark: SparkSession, rows: Iterable[Sequence[str | None]]) -> DataFrame:
    return tidy(spark.createDataFrame([(str(i), list(r)) for i, r in enumerate(rows)], BASKETS))


def tidy(baskets: DataFrame) -> DataFrame:
    """Items sorted, distinct and not null."""
    return baskets.withColumn("items", F.array_sort(F.array_distinct(F.array_compact(F.coalesce("items", F.array().cast("array<string>"))))))


def stream(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files_per_trigger).load(path)


def synth_baskets(spark: SparkSession, n: int, n_items: int = 1000, size: int = 10, pattern: int = 4, n_patterns: int = 200, seed: int = 1) -> DataFrame:
    """n baskets of about `size` items: patterns of `pattern` items, favoured by rank, and single items as filler."""

    def u(*parts: object) -> F.Column:
        return F.pmod(F.xxhash64(F.lit(seed), *[p if not isinstance(p, int | str) else F.lit(p) for p in parts]), F.lit(1 << 30)) / float(1 << 30)

    slots = max(1, round(size / pattern / 1.5))
    rows = spark.range(n).withColumn("x", F.explode(F.sequence(F.lit(1), F.lit(slots))))
    which = F.floor(F.pow(u("id", "x", 3), 2) * n_patterns).cast("int")
    body = F.transform(F.sequence(F.lit(1), F.lit(pattern)), lambda j: F.pmod(F.xxhash64(F.lit(seed), which, j), F.lit(n_items)).cast("int"))
    loose = F.transform(F.sequence(F.lit(1), F.lit(max(1, size - slots * pattern))), lambda j: F.pmod(F.xxhash64(F.lit(seed + 1), F.col("id"), F.col("x"), j), F.lit(n_items)).cast("int"))
    long = rows.select(F.col("id").cast("string").alias("basket_id"), F.explode(F.concat(body, loose)).alias("i")).select("basket_id", F.format_string("i%05d", "i").alias("item"))
    return long.groupBy("basket_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def write_itemsets(itemsets: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite") -> None:
    """Itemsets as files, one folder per size."""
    itemsets.write.mode(mode).format(fmt).partitionBy("k").save(path)


def validate_baskets(df: DataFrame) -> DataFrame:
    """Raise unless the table is (basket_id, items array<string>); returns rows whose items are unsorted, repeated or null."""
    kinds = dict(df.dtypes)
    if "basket_id" not in kinds or kinds.get("items") != "array<string>":
        raise TypeError(f"baskets need basket_id and items array<string>, not {kinds}")
    clean = F.array_sort(F.array_distinct(F.array_compact("items")))
    return df.where(F.col("items").isNull() | (F.size(clean) != F.size("items")) | (clean != F.col("items")))
