"""Ways of drawing baskets. Draws follow from md5 of (seed, basket id), so they do not depend on partitions and SQL can replay them.

A draw returns (basket_id, items, mult): mult is how often the basket was drawn.
"""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.params import SampleSpec

FULL = 1 << 52


def bucket(seed: object, *key: str | Column) -> Column:
    """52 bits of md5 as a long."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *key)), 1, 13), 16, 10).cast("long")


def bucket_sql(seed: object, key: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', '{seed}', {key})), 1, 13))::BIGINT"


def drawn(key: str | Column, share: float, seed: int) -> Column:
    """A predicate on the key alone: it moves below joins and aggregates built on that key."""
    return bucket(seed, key) < int(share * FULL)


def _poisson(u: Column, mean: float, most: int = 64) -> Column:
    """Inverse Poisson distribution function of u in [0, 1)."""
    total, term, out = 0.0, math.exp(-mean), F.lit(0)
    for k in range(most):
        total += term
        out = out + F.when(u >= min(total, 1.0), 1).otherwise(0)
        term *= mean / (k + 1)
        if 1 - total < 1e-15:
            break
    return out


def block_of(block_rows: int) -> Column:
    """Consecutive ids share a block: what stands before an id's last number, and that number divided by the rows of a block.

    Ids that follow the stored order (a key that the table is sorted by, or file:row) so give the blocks of the
    storage. An id without a number is a block of its own.
    """
    number = F.regexp_extract("basket_id", "([0-9]{1,18})$", 1)
    head = F.substring("basket_id", F.lit(1), F.length("basket_id") - F.length(number))
    return F.when(number == "", F.col("basket_id")).otherwise(F.concat_ws("#", head, F.floor(number.cast("long") / block_rows).cast("string")))


def block_of_sql(block_rows: int, key: str) -> str:
    """The same for a numeric key."""
    return f"concat('#', {key} // {block_rows})"


def _chosen(spec: SampleSpec, share: float) -> Column | None:
    """The draw as a predicate on the row alone, where it is one."""
    if spec.kind == "bernoulli":
        return drawn("basket_id", share, spec.seed)
    if spec.kind == "block":
        return bucket(spec.seed, block_of(spec.block_rows)) < int(share * FULL)
    if spec.kind == "stratified":
        keep = F.lit(False)
        for k, f in (spec.strata or {}).items():
            keep = keep | (F.col("stratum").eqNullSafe(F.lit(k)) & drawn("basket_id", f, spec.seed))
        return keep
    return None


def _share(baskets: DataFrame, spec: SampleSpec, n: int | None) -> float:
    if spec.size < 1:
        return spec.size
    return min(1.0, spec.size / max(baskets.count() if n is None else n, 1))


def draw(baskets: DataFrame, spec: SampleSpec, n: int | None = None) -> DataFrame:
    kind, size, seed = spec.kind, spec.size, spec.seed
    one = F.lit(1).alias("mult")
    if kind in ("bernoulli", "block", "stratified"):
        return baskets.where(_chosen(spec, _share(baskets, spec, n))).select("basket_id", "items", one)
    if n is None:
        n = baskets.count()
    rows = int(size) if size >= 1 else round(size * n)
    if kind == "poisson":
        times = _poisson(bucket(seed, "basket_id") / float(FULL), size if size < 1 else size / max(n, 1))
        return baskets.select("basket_id", "items", times.cast("int").alias("mult")).where("mult > 0")
    if kind == "bottom_k":
        return baskets.orderBy(bucket(seed, "basket_id"), "basket_id").limit(rows).select("basket_id", "items", one)
    if kind == "replacement":
        # draw j takes the basket whose place in md5 order is hash(j) mod n; places come from a range-partitioned count
        spark = baskets.sparkSession
        draws = spark.range(rows).select(F.pmod(bucket(seed, F.col("id").cast("string")), F.lit(n)).alias("place")).groupBy("place").agg(F.count("*").cast("int").alias("mult"))
        return placed(baskets, seed).join(draws, "place").select("basket_id", "items", "mult")
    raise ValueError(f"no such kind of sample: {kind}")


def rest_of(baskets: DataFrame, spec: SampleSpec) -> DataFrame:
    """What a draw without replacement left: the opposite of its predicate, without a shuffle, where it has one."""
    if spec.kind == "bottom_k":
        return baskets.join(draw(baskets, spec).select("basket_id"), "basket_id", "left_anti")
    return baskets.where(~F.coalesce(_chosen(spec, _share(baskets, spec, None)), F.lit(False)))


def read_blocks(spark: SparkSession, path: str, share: float, seed: int = 7) -> DataFrame:
    """Whole files of a stored table, drawn before anything is read: only the drawn share of them is scanned."""
    whole = spark.read.parquet(path)
    names = whole.inputFiles()
    kept = [f for f in names if int(hashlib.md5(f"{seed}|{f.rsplit('/', 1)[-1]}".encode()).hexdigest()[:13], 16) < int(share * FULL)]
    return spark.read.schema(whole.schema).parquet(*kept) if kept else whole.limit(0)


def placed(baskets: DataFrame, seed: int) -> DataFrame:
    """A dense place 0..n-1 for each basket, in md5 order, without a single-task sort: order inside hash ranges, plus the counts of earlier ranges."""
    from pyspark.sql import Window as W

    parts = 256
    h = bucket(seed, "basket_id")
    r = F.floor(h / (FULL // parts))
    keyed = baskets.withColumn("_r", r.cast("int")).withColumn("_h", h)
    before = keyed.groupBy("_r").count()
    before = before.select("_r", F.coalesce(F.sum("count").over(W.orderBy("_r").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_before"))  # 256 rows
    inside = F.row_number().over(W.partitionBy("_r").orderBy("_h", "basket_id")) - 1
    return keyed.withColumn("_k", inside).join(F.broadcast(before), "_r").select("basket_id", "items", (F.col("_k") + F.col("_before")).alias("place"))


def block_dispersion(baskets: DataFrame, block: Column) -> DataFrame:
    """Per item: variance of its frequency over blocks, divided by what random rows would give. Near 1: blocks are as good as rows."""
    rows = baskets.withColumn("_b", block)
    sizes = rows.groupBy("_b").agg(F.count("*").alias("m"))
    spark_total = sizes.agg(F.count("*").alias("blocks"), F.avg("m").alias("rows")).first()
    per = rows.select("_b", F.explode("items").alias("item")).groupBy("_b", "item").agg(F.count("*").alias("c"))
    s = per.groupBy("item").agg(F.sum("c").alias("t"), F.sum(F.col("c") * F.col("c")).alias("q"))
    b, m = float(spark_total["blocks"]), float(spark_total["rows"])
    p = F.col("t") / (b * m)
    variance = (F.col("q") / b - F.pow(F.col("t") / b, 2)) / (m * m)
    return s.select("item", p.alias("fr"), (variance / F.greatest(p * (1 - p) / m, F.lit(1e-12))).alias("design_effect"))
