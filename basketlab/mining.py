"""Exact frequent sets from a sample and one pass, with a second pass where the first may have missed something."""

from __future__ import annotations

from collections.abc import Collection
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.counting import PassLedger, count_pass, items_of, key, single_counts
from basketlab.guard import adaptive_levelwise, greedy_cover
from basketlab.lattice import Itemset, grow_possible
from basketlab.local_miner import Sample, SampleLattice, SpreadSample, mine_sample
from basketlab.params import MiningSpec, need
from basketlab.runtime import Stage
from basketlab.sampling import draw, rest_of
from basketlab.stats import any_miss_bound, low_count_binomial, lowered, miss_probability

ITEMSETS = "itemset string, k int, n_support long, n_total long, fr double"
REPORT = "method string, passes int, misses int, potential_failure boolean, low_fr double, sets_considered long, second_pass_sets long, sample_rows long, miss_bound double, seed int"


@dataclass
class MiningResult:
    spark: SparkSession
    n: int
    frequent: dict[Itemset, int]
    method: str
    spec: MiningSpec
    ledger: PassLedger
    misses: list[Itemset] = field(default_factory=list)
    lattice: SampleLattice | None = None
    considered: int = 0
    second: int = 0
    complete: bool = True

    def itemsets(self) -> DataFrame:
        return itemsets_df(self.spark, self.frequent, self.n)

    def report(self) -> DataFrame:
        low = self.lattice.low_count / self.lattice.size if self.lattice and self.lattice.size else None
        row = (self.method, self.ledger.passes, len(self.misses), bool(self.misses), low, self.considered, self.second, self.lattice.size if self.lattice else None, self.lattice.bound if self.lattice else None, self.spec.sample.seed)
        return self.spark.createDataFrame([row], REPORT)


def itemsets_df(spark: SparkSession, counts: dict[Itemset, int], n: int) -> DataFrame:
    """The common table of itemsets."""
    rows = sorted(counts.items())
    found = pa.table({"itemset": pa.array([key(s) for s, _ in rows], pa.string()), "k": pa.array([len(s) for s, _ in rows], pa.int32()), "n_support": pa.array([c for _, c in rows], pa.int64())})
    return spark.createDataFrame(found).withColumn("n_total", F.lit(n).cast("long")).withColumn("fr", F.round(F.col("n_support") / F.col("n_total"), 9))


def take_sample(baskets: DataFrame, spec: MiningSpec, ledger: PassLedger) -> Sample | SpreadSample:
    """The drawn rows: in the driver's memory while they hold at most driver_cells items, spread over the cluster beyond."""
    ledger.sample_reads += 1
    stage = Stage(baskets.sparkSession, draw(baskets, spec.sample).select("items", F.col("mult").cast("long").alias("mult")), "sample")
    cells = stage.df.agg(F.sum(F.size("items") * F.col("mult"))).first()[0] or 0
    if cells > spec.driver_cells:
        return SpreadSample(stage.df, stage)
    sample = Sample.of(stage.df)
    stage.drop()
    return sample


def low_count(sample: Sample | SpreadSample, spec: MiningSpec) -> int:
    if spec.low_fr is not None:
        return need(sample.size, spec.low_fr)
    if spec.low_rule == "binomial":
        return max(1, low_count_binomial(sample.size, float(spec.min_fr), spec.delta))
    return max(1, need(sample.size, f"{lowered(spec.low_rule, sample.size, float(spec.min_fr), spec.delta):.12f}")) if sample.size else 1


def _bound(lattice: SampleLattice, spec: MiningSpec) -> float:
    tally: dict[int, int] = {0: max(0, (spec.universe or 0) - sum(len(s) == 1 for s in lattice.counts))}
    for s in lattice.border:
        tally[lattice.counts[s]] = tally.get(lattice.counts[s], 0) + 1
    return any_miss_bound(tally, lattice.size, float(spec.min_fr), spec.miss_rule)


def _verify(baskets: DataFrame, lattice: SampleLattice, spec: MiningSpec, ledger: PassLedger, method: str, strategy: str = "trie") -> MiningResult:
    """Count everything inside and on the border; frequent border sets are misses, and items the sample never saw are on the border too."""
    candidates = set(lattice.counts)
    if spec.scope == "rest":
        # every row is read once: the sample's counts stand for its rows
        n, got, table = count_pass(rest_of(baskets, spec.sample), candidates, ledger, strategy)
        n += lattice.size
        got = {s: c + lattice.counts[s] for s, c in got.items()}
    else:
        # single items are counted anyway: only frequent ones come to the driver
        n, got, table = count_pass(baskets, {s for s in candidates if len(s) > 1}, ledger, strategy)
    enough = need(n, spec.min_fr) if n else 1
    frequent = {s: c for s, c in got.items() if c >= enough}
    lone = sum(len(s) == 1 for s in candidates)
    # items that the sample never saw stand on the border too: they are counted in the same pass
    frequent |= {s: c for s, c in single_counts(table, enough) if s not in got}
    counted = table.where("k = 1")
    if spec.scope == "rest":
        counted = counted.unionByName(itemsets_df(baskets.sparkSession, {s: 1 for s in candidates if len(s) == 1}, 1).select("itemset", "k", "n_support")).select("itemset").distinct()
    unseen = max(0, counted.count() - lone)
    table.unpersist()
    if unseen and spec.universe is None:
        lattice.bound = 1 - (1 - lattice.bound) * (1 - miss_probability(0, lattice.size, float(spec.min_fr), spec.miss_rule)) ** unseen
    out = MiningResult(baskets.sparkSession, n, frequent, method, spec, ledger, sorted(s for s in frequent if s not in lattice.inside), lattice, len(candidates) + unseen)
    if lattice.cut or (out.misses and spec.second_pass):
        complete_after_miss(baskets, out, {s for s, c in got.items() if c < enough}, strategy)
    if lattice.cut and spec.max_k is not None:
        out.frequent = {s: c for s, c in out.frequent.items() if len(s) <= spec.max_k}
    return out


def complete_after_miss(baskets: DataFrame, partial: MiningResult, infrequent: Collection[Itemset], strategy: str = "trie") -> None:
    """Count all sets that may still be frequent; where they exceed the growth cap, size by size."""
    known, bad = dict(partial.frequent), set(infrequent)
    while True:
        new, done = grow_possible(known, bad, partial.spec.growth_cap)
        if not new:
            break
        n, got, table = count_pass(baskets, new, partial.ledger, strategy)
        table.unpersist()
        partial.second += len(new)
        enough = need(n, partial.spec.min_fr)
        known |= {s: c for s, c in got.items() if c >= enough}
        bad |= {s for s, c in got.items() if c < enough}
        if done:
            break
    partial.frequent = known


def sample_verify(baskets: DataFrame, spec: MiningSpec, strategy: str = "trie") -> MiningResult:
    """Mine a sample at a lowered threshold, then verify what it found and its border."""
    ledger = PassLedger()
    sample = take_sample(baskets, spec, ledger)
    watch = (float(spec.min_fr), spec.max_miss, spec.miss_rule) if spec.monitor else None
    lattice = mine_sample(sample, low_count(sample, spec), spec.candidate_cap, spec.max_k, stop=True, watch=watch)
    sample.free()
    del sample
    lattice.bound = _bound(lattice, spec)
    return _verify(baskets, lattice, spec, ledger, "sample_verify", strategy)


def greedy_verify(baskets: DataFrame, spec: MiningSpec) -> MiningResult:
    ledger = PassLedger()
    sample = take_sample(baskets, spec, ledger)
    lattice = greedy_cover(sample, spec, stop=True)
    sample.free()
    del sample
    return _verify(baskets, lattice, spec, ledger, "greedy_verify")


def adaptive_verify(baskets: DataFrame, spec: MiningSpec) -> MiningResult:
    ledger = PassLedger()
    sample = take_sample(baskets, spec, ledger)
    lattice = adaptive_levelwise(sample, spec, stop=True)
    sample.free()
    del sample
    return _verify(baskets, lattice, spec, ledger, "adaptive_verify")


def sample_only(baskets: DataFrame, spec: MiningSpec) -> MiningResult:
    """Approximate: the sets that reach the threshold in the sample alone."""
    ledger = PassLedger()
    sample = take_sample(baskets, spec, ledger)
    low = need(sample.size, spec.min_fr) if spec.low_fr is None else low_count(sample, spec)
    lattice = mine_sample(sample, low, spec.candidate_cap, spec.max_k)
    sample.free()
    return MiningResult(baskets.sparkSession, sample.size, {s: lattice.counts[s] for s in lattice.inside}, "sample_only", spec, ledger, [], lattice, len(lattice.counts), complete=False)


def preview(baskets: DataFrame, thresholds: list[float | str], spec: MiningSpec) -> DataFrame:
    """How many sets of each size the sample has at each threshold."""
    sample = take_sample(baskets, spec, PassLedger())
    rows = []
    for t in thresholds:
        found = mine_sample(sample, need(sample.size, t), spec.candidate_cap).inside
        rows += [(float(t), k, sum(len(s) == k for s in found)) for k in range(1, max(map(len, found), default=0) + 1)]
    sample.free()
    return baskets.sparkSession.createDataFrame(rows, "min_fr double, k int, n_sets int")


def mine_sample_distributed(drawn: DataFrame, low: int, cap: int = 1_000_000) -> SampleLattice:
    """The lattice of drawn rows (items, mult) that stay distributed: one counting job per size."""
    sample = SpreadSample(drawn)
    found = mine_sample(sample, low, cap)
    sample.free()
    return found


def frequent(baskets: DataFrame, spec: MiningSpec, method: str = "sample_verify", require: Collection[str] = (), forbid: Collection[str] = ()) -> DataFrame:
    """The frequent sets by any method; require and forbid items."""
    from basketlab.baselines import levelwise, two_scan

    run = {"sample_verify": sample_verify, "greedy_verify": greedy_verify, "adaptive_verify": adaptive_verify, "sample_only": sample_only, "levelwise": levelwise, "two_scan": two_scan}[method]
    if forbid:
        baskets = baskets.withColumn("items", F.array_except("items", F.array(*[F.lit(i) for i in forbid])))
    out = run(baskets, spec).itemsets()
    for i in require:
        out = out.where(F.array_contains(items_of("itemset"), i))
    return out
