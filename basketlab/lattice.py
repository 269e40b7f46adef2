"""Closures, borders and candidates of set collections: driver versions and DataFrame versions."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Collection, Iterable
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

Itemset = tuple[str, ...]


def close_down(sets: Iterable[Itemset]) -> set[Itemset]:
    return {c for s in sets for k in range(1, len(s) + 1) for c in combinations(sorted(s), k)}


def maximal(sets: Collection[Itemset]) -> set[Itemset]:
    below = {c for s in sets for c in combinations(s, len(s) - 1)}
    return {s for s in sets if s not in below}


def next_candidates(level: Collection[Itemset], forbidden: Collection[Itemset] = (), most: int | None = None) -> set[Itemset]:
    """Sets one larger, all of whose immediate subsets are in level; with most, the search ends once there are more."""
    level = set(level)
    by_head: dict[Itemset, list[str]] = defaultdict(list)
    for s in level:
        by_head[s[:-1]].append(s[-1])
    out = set()
    for head, tails in by_head.items():
        tails.sort()
        for i, a in enumerate(tails):
            for b in tails[i + 1 :]:
                c = (*head, a, b)
                if c not in forbidden and all(c[:j] + c[j + 1 :] in level for j in range(len(c) - 2)):
                    out.add(c)
                    if most is not None and len(out) > most:
                        return out
    return out


def negative_border(closed: Collection[Itemset], universe: Iterable[str]) -> set[Itemset]:
    """Minimal sets over the universe outside a downward closed collection."""
    closed = set(closed)
    levels: dict[int, set[Itemset]] = defaultdict(set)
    for s in closed:
        levels[len(s)].add(s)
    out = {(i,) for i in universe} - levels[1]
    for k in sorted(levels):
        out |= next_candidates(levels[k]) - closed
    return out


def grow_possible(frequent: Collection[Itemset], infrequent: Collection[Itemset], cap: int | None = None) -> tuple[set[Itemset], bool]:
    """All sets that may still be frequent, beyond those counted: only known-frequent or possible sets generate.

    Stops level by level at the cap; the flag tells whether growth is complete.
    """
    counted_out = set(infrequent)
    levels: dict[int, set[Itemset]] = defaultdict(set)
    for s in frequent:
        levels[len(s)].add(s)
    new: set[Itemset] = set()
    k = 1
    while any(n >= k and x for n, x in levels.items()):
        fresh = next_candidates(levels[k], counted_out) - levels[k + 1]
        if cap is not None and new and len(new) + len(fresh) > cap:
            return new, False
        levels[k + 1] |= fresh
        new |= fresh
        k += 1
    return new, True


# DataFrame versions: a collection is a table with items ARRAY<STRING>, sorted


def close_down_df(sets: DataFrame) -> DataFrame:
    masks = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size("items")) - 1)
    pick = F.transform(masks, lambda m: F.filter("items", lambda x, i: F.expr("1") == F.call_function("getbit", m, i)))
    return sets.select(F.explode(pick).alias("items")).distinct()


def _without_one(items: str = "items") -> object:
    return F.transform(F.sequence(F.lit(0), F.size(items) - 1), lambda i: F.filter(items, lambda x, j: j != i))


def maximal_df(sets: DataFrame) -> DataFrame:
    below = sets.where(F.size("items") > 1).select(F.explode(_without_one()).alias("items")).distinct()
    return sets.join(below, "items", "left_anti")


def next_candidates_df(level: DataFrame) -> DataFrame:
    """Self-join of a level on all but the last item, then an anti join on missing subsets."""
    split = level.select(F.slice("items", 1, F.size("items") - 1).alias("head"), F.element_at("items", -1).alias("tail"))
    pairs = split.alias("a").join(split.alias("b"), (F.col("a.head") == F.col("b.head")) & (F.col("a.tail") < F.col("b.tail"))).select(F.concat("a.head", F.array("a.tail", "b.tail")).alias("c"))
    lacking = pairs.select("c", F.explode(_without_one("c")).alias("items")).join(level, "items", "left_anti").select("c").distinct()
    return pairs.join(lacking, "c", "left_anti").select(F.col("c").alias("items"))


def negative_border_df(closed: DataFrame, universe: DataFrame, max_k: int) -> DataFrame:
    """closed(items), universe(item) -> items of the border; max_k is the size of the largest set."""
    out = universe.select(F.array("item").alias("items")).join(closed, "items", "left_anti")
    for k in range(1, max_k + 1):
        out = out.unionByName(next_candidates_df(closed.where(F.size("items") == k)).join(closed, "items", "left_anti"))
    return out
