"""Association rules from an itemset table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from basketlab.params import exact
from basketlab.stats import sample_size


def confidence(n_both: Column, n_ante: Column) -> Column:
    return F.round(n_both / n_ante, 9)


def filter_rules(rules: DataFrame, min_conf: float | str) -> DataFrame:
    """Inclusive, in whole numbers."""
    c = exact(min_conf)
    return rules.where(F.col("n_both") * c.denominator >= F.col("n_ante") * c.numerator)


def generate(itemsets: DataFrame, min_conf: float | str = "0.5", eps: float | None = None, delta: float | None = None) -> DataFrame:
    """(antecedent, consequent, n_both, n_ante, fr, confidence) of all rules with enough confidence.

    Each set explodes to its non-trivial parts; the antecedent's support is an equi-join on its key. Items stay as
    written in keys, so a separator inside an item does no harm.
    With eps and delta (a sample's itemsets) the rows carry them and whether the sample is large enough.
    """
    sets = itemsets.where("k > 1").select("n_support", "n_total", "fr", F.split("itemset", r"\|").alias("x"))
    masks = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size("x")) - 2)
    parts = sets.select("n_support", "n_total", "fr", "x", F.explode(masks).alias("m"))

    def side(bit: int) -> Column:
        return F.array_join(F.filter("x", lambda _, i: F.call_function("getbit", F.col("m"), i) == bit), "|")

    rules = parts.select(side(1).alias("antecedent"), side(0).alias("consequent"), F.col("n_support").alias("n_both"), "n_total", "fr")
    ante = itemsets.select(F.col("itemset").alias("antecedent"), F.col("n_support").alias("n_ante"))
    out = filter_rules(rules.join(ante, "antecedent"), min_conf).withColumn("confidence", confidence(F.col("n_both"), F.col("n_ante")))
    cols = ["antecedent", "consequent", "n_both", "n_ante", "fr", "confidence"]
    if eps is not None:
        out = out.withColumns({"eps": F.lit(eps), "delta": F.lit(delta), "sample_suffices": F.col("n_total") >= sample_size(eps, delta)})
        cols += ["eps", "delta", "sample_suffices"]
    return out.select(*cols)


def top_consequents(rules: DataFrame, k: int = 3) -> DataFrame:
    w = W.partitionBy("antecedent").orderBy(F.desc("confidence"), F.desc("n_both"), "consequent")
    return rules.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
