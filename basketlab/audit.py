"""Cost and accuracy measures of mining runs."""

from __future__ import annotations

from collections.abc import Collection

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketlab.counting import items_of, key_of
from basketlab.lattice import Itemset, negative_border
from basketlab.local_miner import SampleLattice
from basketlab.mining import MiningResult


def misses(frequent: Collection[Itemset], lattice: SampleLattice) -> list[Itemset]:
    """Frequent sets that the sample left on the border."""
    return sorted(s for s in frequent if s not in lattice.inside and (s in lattice.counts or len(s) == 1))


def potential_failure(missed: Collection[Itemset]) -> bool:
    return bool(missed)


def failure_possible(inside: Collection[Itemset], missed: Collection[Itemset], universe: Collection[str]) -> bool:
    """Misses matter only where they open up sets that the border did not hold."""
    before = negative_border(inside, universe)
    return bool(negative_border(set(inside) | set(missed), universe) - before)


def actual_failure(exact: Collection[Itemset], lattice: SampleLattice) -> set[Itemset]:
    return {s for s in exact if s not in lattice.inside and s not in lattice.border and len(s) > 1}


def sets_considered(r: MiningResult) -> int:
    return r.considered


def overhead(r: MiningResult, base: MiningResult) -> tuple[int, float]:
    return r.considered - base.considered, (r.considered - base.considered) / max(base.considered, 1)


def second_pass_size(r: MiningResult) -> float:
    return r.second / max(r.considered, 1)


def block_read_share(n_rows: int, block_rows: int, w: int) -> tuple[float, float]:
    """Most and expected share of blocks that drawing w single rows touches."""
    blocks = n_rows / block_rows
    return min(1.0, w / blocks), 1 - (1 - 1 / blocks) ** w


def errors(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Absolute frequency error of each set that both tables hold."""
    a = approx.select("itemset", F.col("fr").alias("fr_sample"))
    return exact.join(a, "itemset").withColumn("error", F.abs(F.col("fr") - F.col("fr_sample")))


def precision_recall(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Lost and spurious sets of an approximate answer."""
    both = exact.select("itemset", F.lit(1).alias("a")).join(approx.select("itemset", F.lit(1).alias("b")), "itemset", "full")
    hit = F.count(F.when(F.col("a").isNotNull() & F.col("b").isNotNull(), 1))
    return both.agg(hit.alias("hits"), (F.count("a") - hit).alias("lost"), (F.count("b") - hit).alias("spurious"), (hit / F.count("b")).alias("precision"), (hit / F.count("a")).alias("recall"))


def dependent_bundles(itemsets: DataFrame, least: int = 3) -> DataFrame:
    """Large sets whose subsets of one item less all have the same support: they stand and fall together in a sample."""
    x = itemsets.where(F.col("k") >= least).select("itemset", "k", "n_support", items_of("itemset").alias("x"))
    sub = x.select("itemset", "k", "n_support", F.explode(F.transform(F.sequence(F.lit(0), F.size("x") - 1), lambda i: key_of(F.filter("x", lambda _, j: j != i)))).alias("sub"))
    same = sub.join(itemsets.select(F.col("itemset").alias("sub"), F.col("n_support").alias("n_sub")), "sub").where("n_sub = n_support")
    return same.groupBy("itemset", "k", "n_support").agg(F.count("*").alias("m")).where("m = k").drop("m")
