"""Connected components of an edge table by alternating star contractions, all in DataFrames.

Each round joins edges with the smallest neighbour of their ends; hubs only take part as (node, minimum)
pairs, never as collected neighbour lists. Rounds grow with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.runtime import Stage


def components(spark: SparkSession, edges: DataFrame, label: str = "cc") -> Stage:
    """edges (a, b) of longs -> staged (node, comp): comp is the smallest node reachable. Loops and repeats are fine; no edges give no rows."""
    e = edges.where("a != b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now = Stage(spark, e, f"{label}-e")
    mark = None
    while True:
        sym = now.df.unionByName(now.df.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = sym.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = sym.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        mid = Stage(spark, large, f"{label}-l")
        low2 = mid.df.groupBy("u").agg(F.min("v").alias("m"))
        small = mid.df.join(low2, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("x")).select("x.*").where("u != v").distinct()
        new = Stage(spark, small, f"{label}-s")
        seen = new.df.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        now.drop(), mid.drop()
        now = new
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    out = Stage(spark, now.df.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(now.df.select(F.col("v").alias("node"), F.col("v").alias("comp"))).distinct(), label)
    now.drop()
    return out
