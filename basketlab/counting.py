"""Exact counting of candidates in one scan of the baskets, by four strategies.

A counts table has (itemset, k, n_support): k = 1 are all single items, k > 1 the candidates, and k = 0 is the
number of rows, so no item name is taken for it. `key` names a set so that any items, also empty ones and
ones that hold the separator, are told apart.
"""

from __future__ import annotations

from collections.abc import Collection, Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from basketlab.bitmaps import Vertical, intersections
from basketlab.lattice import Itemset
from basketlab.runtime import measured, ship

MOST_BROADCAST = 2_000_000
SEP = "|"
RAW = "itemset string, k int, n long"
RAW_ARROW = pa.schema([("itemset", pa.string()), ("k", pa.int32()), ("n", pa.int64())])


@dataclass
class ScanCost:
    """Sets counted in one scan, its elapsed seconds, and the bytes its jobs read from storage and shuffled."""

    sets: int
    seconds: float = 0.0
    read: int = 0
    shuffled: int = 0


@dataclass
class PassLedger:
    """Full scans of the baskets and what each cost; sampling reads are kept apart."""

    passes: int = 0
    sample_reads: int = 0
    costs: list[ScanCost] = field(default_factory=list)


def key(s: Itemset) -> str:
    """The items joined by |; a backslash inside an item reads \\0 and a | reads \\1."""
    return SEP.join(i.replace("\\", "\\0").replace(SEP, "\\1") if "\\" in i or SEP in i else i for i in s)


def unkey(t: str) -> Itemset:
    return tuple(i.replace("\\1", SEP).replace("\\0", "\\") if "\\" in i else i for i in t.split(SEP))


def items_of(itemset: str | Column = "itemset") -> Column:
    """The items of a key, as an array."""
    return F.transform(F.split(itemset, r"\|"), lambda i: F.replace(F.replace(i, F.lit("\\1"), F.lit(SEP)), F.lit("\\0"), F.lit("\\")))


def key_of(items: str | Column) -> Column:
    """The key of an array of items."""
    return F.array_join(F.transform(items, lambda i: F.replace(F.replace(i, F.lit("\\"), F.lit("\\0")), F.lit(SEP), F.lit("\\1"))), SEP)


def frequency(baskets: DataFrame, itemset: Itemset) -> DataFrame:
    """(n_support, n_total, fr) of one set in one scan."""
    has = F.forall(F.array(*[F.lit(i) for i in itemset]), lambda x: F.array_contains("items", x))
    return baskets.agg(F.count(F.when(has, 1)).alias("n_support"), F.count("*").alias("n_total")).withColumn("fr", F.round(F.col("n_support") / F.col("n_total"), 9))


def _trie(baskets: DataFrame, candidates: list[Itemset]) -> DataFrame:
    """Arrow batches as vertical bitmaps; prefixes shared; one partial count per task and candidate, singletons per batch."""
    ship(baskets.sparkSession)
    sent = baskets.sparkSession.sparkContext.broadcast(sorted(candidates))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cands = sent.value
        total = [0] * len(cands)
        rows = 0

        def made(names: list[str], k: list[int], n: list[int]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array(k, pa.int32()), pa.array(n, pa.int64())], schema=RAW_ARROW)

        for b in batches:
            v = Vertical(b.column(0))
            rows += b.num_rows
            if v.counts:
                yield made([key((i,)) for i in v.counts], [1] * len(v.counts), list(v.counts.values()))
            if cands:
                bits: dict[str, int] = {}

                def bitmap(i: str) -> int:
                    if i not in bits:
                        bits[i] = v.bitmap(i)
                    return bits[i]

                for n, m in enumerate(intersections(cands, bitmap)):
                    total[n] += m
        seen = [n for n, c in enumerate(total) if c]
        yield made([key(cands[n]) for n in seen] + [""], [len(cands[n]) for n in seen] + [0], [total[n] for n in seen] + [rows])

    return baskets.select("items").mapInArrow(run, RAW)


def _join(baskets: DataFrame, candidates: list[Itemset]) -> DataFrame:
    """Equi-join of exploded items with exploded candidates; a candidate is contained when all its items met."""
    spark = baskets.sparkSession
    c = spark.createDataFrame([(key(s), len(s), i) for s in candidates for i in s], "itemset string, k int, item string")
    long = baskets.select("basket_id", F.explode(F.array_distinct("items")).alias("item"))
    return long.join(c, "item").groupBy("basket_id", "itemset", "k").agg(F.count("*").alias("m")).where("m = k").groupBy("itemset", "k").agg(F.count("*").alias("n"))


def _loop(baskets: DataFrame, candidates: list[Itemset]) -> DataFrame:
    """A few candidates exploded against each basket."""
    c = F.array(*[F.struct(F.lit(key(s)).alias("itemset"), F.lit(len(s)).alias("k"), F.array(*[F.lit(i) for i in s]).alias("want")) for s in candidates])
    rows = baskets.select("items", F.explode(c).alias("c")).where(F.forall("c.want", lambda x: F.array_contains("items", x)))
    return rows.groupBy(F.col("c.itemset").alias("itemset"), F.col("c.k").alias("k")).agg(F.count("*").alias("n"))


def _conditional(baskets: DataFrame, candidates: list[Itemset]) -> DataFrame:
    """One aggregate with a conditional count per candidate."""
    aggs = [F.count(F.when(F.forall(F.array(*[F.lit(i) for i in s]), lambda x: F.array_contains("items", x)), 1)).alias(f"c{n}") for n, s in enumerate(candidates)]
    names = F.array(*[F.struct(F.lit(key(s)).alias("itemset"), F.lit(len(s)).alias("k"), F.col(f"c{n}").alias("n")) for n, s in enumerate(candidates)])
    return baskets.agg(*aggs).select(F.inline(names))


STRATEGIES = {"trie": _trie, "join": _join, "loop": _loop, "conditional": _conditional}


def _singles(baskets: DataFrame) -> DataFrame:
    """Rows and single items, counted together."""
    items = F.transform(F.filter(F.array_distinct("items"), lambda i: i.isNotNull()), lambda i: F.struct(F.lit(1).alias("k"), key_of(F.array(i)).alias("itemset")))
    row = F.array(F.struct(F.lit(0).alias("k"), F.lit("").alias("itemset")))
    return baskets.select(F.inline(F.concat(row, F.coalesce(items, F.array().cast("array<struct<k:int,itemset:string>>"))))).groupBy("itemset", "k").agg(F.count("*").alias("n"))


def count_pass(baskets: DataFrame, candidates: Collection[Itemset], ledger: PassLedger, strategy: str = "trie") -> tuple[int, dict[Itemset, int], DataFrame]:
    """(rows, support of every candidate, counts table of all singletons and candidates) from one scan.

    Candidates beyond MOST_BROADCAST take further scans; the table is that of the first.

    The trie strategy counts singletons, candidates and rows in the same scan; the counts of single items stay distributed.
    """
    many = sorted({c for c in candidates if len(c) > 1})
    if len(many) > MOST_BROADCAST:
        n, got, counts = count_pass(baskets, {*many[:MOST_BROADCAST], *(c for c in candidates if len(c) == 1)}, ledger, strategy)
        for a in range(MOST_BROADCAST, len(many), MOST_BROADCAST):
            _, more, table = count_pass(baskets, many[a : a + MOST_BROADCAST], ledger, strategy)
            table.unpersist()
            got |= more
        return n, got, counts
    ledger.passes += 1
    cost = ScanCost(len(candidates))
    ledger.costs.append(cost)
    with measured(baskets.sparkSession, cost):
        n, got, counts = _one_scan(baskets, candidates, many, strategy)
    return n, {c: got.get(c, 0) for c in candidates}, counts


def _one_scan(baskets: DataFrame, candidates: Collection[Itemset], many: list[Itemset], strategy: str) -> tuple[int, dict[Itemset, int], DataFrame]:
    if strategy == "trie":
        raw = _trie(baskets, many)
    else:
        raw = _singles(baskets).unionByName(STRATEGIES[strategy](baskets, many)) if many else _singles(baskets)
    counts = raw.groupBy("itemset", "k").agg(F.sum("n").alias("n_support")).persist()
    # bounded by the candidates: only their rows come to the driver
    sets = counts.where("k <> 1").toArrow()
    got, n = {}, 0
    for name, k, c in zip(*(sets.column(x).to_pylist() for x in ("itemset", "k", "n_support")), strict=True):
        if k:
            got[unkey(name)] = c
        else:
            n = c
    lone = [c[0] for c in candidates if len(c) == 1]
    if lone:
        want = baskets.sparkSession.createDataFrame(pa.table({"itemset": pa.array([key((i,)) for i in lone], pa.string())}))
        got |= dict(single_counts(counts.join(want, "itemset", "left_semi")))
    return int(n), got, counts


def single_counts(counts: DataFrame, least: int = 1) -> Iterable[tuple[Itemset, int]]:
    """Single items of a counts table with at least so much support."""
    found = counts.where((F.col("k") == 1) & (F.col("n_support") >= least)).select("itemset", "n_support").toArrow()
    return zip(map(unkey, found.column(0).to_pylist()), found.column(1).to_pylist(), strict=True)
