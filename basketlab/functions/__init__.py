"""Functions for SQL users: binomial tail, itemset keys, subset, rule and border table functions, support aggregate."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StringType

from basketlab.counting import key_of as key


def contains_all(items: str | Column, wanted: Column) -> Column:
    """Whether a basket holds all wanted items."""
    col = F.col(items) if isinstance(items, str) else items
    return F.size(F.array_intersect(col, wanted)) == F.size(wanted)


def itemset_key(items: str | Column) -> Column:
    return key(F.array_sort(F.array_distinct(items)))


def size_bound(eps: Column, delta: Column) -> Column:
    """Rows for one set, as a column expression."""
    return F.ceil(F.log(F.lit(2.0) / delta) / (F.lit(2.0) * eps * eps))


def lowered_chernoff(min_fr: Column, w: Column, delta: Column) -> Column:
    return F.greatest(F.lit(0.0), min_fr - F.sqrt(F.log(F.lit(1.0) / delta) / (F.lit(2.0) * w)))


def register(spark: SparkSession) -> None:
    """Register the functions under their SQL names."""
    from basketlab.runtime import ship

    ship(spark)

    @F.pandas_udf(DoubleType())
    def binom_tail(m: pd.Series, w: pd.Series, p: pd.Series) -> pd.Series:
        from basketlab.stats import binom_cdf

        return pd.Series([binom_cdf(int(a), int(b), float(c)) for a, b, c in zip(m, w, p, strict=True)])

    @F.pandas_udf(StringType())
    def key_of(items: pd.Series) -> pd.Series:
        return items.map(lambda x: "|".join(sorted({i for i in x if i is not None})))

    @F.pandas_udf(LongType())
    def support_of_pair(items: pd.Series, a: pd.Series, b: pd.Series) -> int:
        return int(sum(x in r and y in r for r, x, y in zip(items.map(set), a, b, strict=True)))

    @F.udtf(returnType="itemset string, k int")
    class SubsetsOf:
        def eval(self, items: list, max_k: int) -> Iterator[tuple]:
            for k in range(1, min(max_k, len(items or [])) + 1):
                for c in combinations(sorted(items), k):
                    yield "|".join(c), k

    @F.udtf(returnType="antecedent string, consequent string")
    class RulesOf:
        def eval(self, items: list) -> Iterator[tuple]:
            s = sorted(items or [])
            for k in range(1, len(s)):
                for c in combinations(s, k):
                    yield "|".join(c), "|".join(x for x in s if x not in c)

    @F.udtf(returnType="itemset string")
    class NegativeBorderOf:
        def eval(self, maximal: list, universe: list) -> Iterator[tuple]:
            from basketlab.lattice import close_down, negative_border

            for s in sorted(negative_border(close_down([tuple(m.split("|")) for m in maximal]), universe)):
                yield ("|".join(s),)

    for name, f in (("binom_tail", binom_tail), ("itemset_key", key_of), ("support_of_pair", support_of_pair)):
        spark.udf.register(name, f)
    for name, f in (("subsets_of", SubsetsOf), ("rules_of", RulesOf), ("negative_border_of", NegativeBorderOf)):
        spark.udtf.register(name, f)
