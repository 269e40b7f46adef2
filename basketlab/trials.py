"""The experiments: repeated samples as few jobs, and the tables and series they give.

A trial draws w rows with replacement: draw j of trial t takes the basket whose place in md5 order is
md5(seed, w, t, j) modulo the number of baskets, so other engines can replay every trial.
"""

from __future__ import annotations

from collections.abc import Collection, Iterator, Mapping, Sequence
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab import baselines, mining
from basketlab.audit import block_read_share
from basketlab.bitmaps import Vertical
from basketlab.counting import key
from basketlab.functions import size_bound
from basketlab.guard import adaptive_levelwise
from basketlab.lattice import Itemset, grow_possible
from basketlab.local_miner import Sample, mine_sample
from basketlab.params import MiningSpec, SampleSpec, SampleTooSmall
from basketlab.runtime import ship
from basketlab.sampling import bucket, drawn, placed
from basketlab.stats import low_count_binomial, low_fr_binomial, low_fr_chernoff, low_fr_normal

MINED = "w long, min_fr double, trial int, low_count long, considered long, misses long, lost long, second_pass long, bound double, refused boolean"
LOW_NAMES = ["item", "w", "delta", "min_fr_percent", "binomial", "normal", "chernoff"]
SEED = 1
CELLS = 20_000_000


def sizes_for(n: int) -> list[int]:
    """The published sizes where the data are about as large as the published ones, else the same shares of them."""
    return [20_000, 40_000, 60_000, 80_000] if n >= 100_000 else [max(50, int(n * x)) for x in (0.2, 0.4, 0.6, 0.8)]


def _draws(spark: SparkSession, n: int, sizes: Sequence[int], trials: int, seed: int) -> DataFrame:
    """(w, trial, place), one row per draw. Spark takes them for as few rows as the grid has, so joins with them must be told not to broadcast."""
    grid = spark.createDataFrame([(int(w), t) for w in sizes for t in range(trials)], "w long, trial int").repartition(min(len(sizes) * trials, 2 * spark.sparkContext.defaultParallelism), "w", "trial")
    j = grid.select("w", "trial", F.explode(F.sequence(F.lit(0), F.col("w") - 1)).alias("j"))
    return j.select("w", "trial", F.pmod(bucket(seed, *[F.col(c).cast("string") for c in ("w", "trial", "j")]), F.lit(n)).alias("place"))


def trial_counts(baskets: DataFrame, n: int, sets: Collection[Itemset], sizes: Sequence[int], trials: int = 100, seed: int = SEED) -> DataFrame:
    """(w, trial, itemset, k, c): how often each set is in each trial's sample, with zeros.

    Only draws are shuffled, to the place they take; a basket with the trials that drew it is a row of two
    0/1 matrices, by sets and by trials, and the counts are their product, summed over batches and tasks.
    """
    spark = baskets.sparkSession
    ship(spark)
    by_trial = [(int(w), t) for w in sizes for t in range(trials)]
    at = F.array_position(F.array(*[F.lit(int(w)) for w in sizes]), F.col("w")).cast("int") - 1
    draws = _draws(spark, n, sizes, trials, seed).select("place", (at * trials + F.col("trial")).alias("x")).groupBy("place").agg(F.collect_list("x").alias("xs"))
    rows = placed(baskets, SEED).select("place", "items").join(draws.hint("merge"), "place").select("items", "xs")
    ascending = sorted(sets, key=lambda s: (len(s), s))
    sent = spark.sparkContext.broadcast(ascending)
    schema = pa.schema([("s", pa.int32()), ("x", pa.int32()), ("c", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = sent.value
        items = sorted({i for s in wanted for i in s})
        item_at, set_at = {i: k for k, i in enumerate(items)}, {s: k for k, s in enumerate(wanted)}
        total = np.zeros((len(wanted), len(by_trial)), np.int64) if len(wanted) * len(by_trial) <= CELLS else None

        def out(c: np.ndarray, first: int = 0) -> pa.RecordBatch:
            s, x = np.nonzero(c)
            return pa.RecordBatch.from_arrays([pa.array(s + first, pa.int32()), pa.array(x, pa.int32()), pa.array(c[s, x].astype(np.int64))], schema=schema)

        for b in batches:
            v = Vertical(b.column(0))
            has = np.zeros((len(items), b.num_rows), bool)
            for i, k in item_at.items():
                has[k, v.draws(i)] = True
            times = np.zeros((b.num_rows, len(by_trial)), np.float32)
            xs = b.column(1)
            np.add.at(times, (pc.list_parent_indices(xs).to_numpy(), pc.list_flatten(xs).to_numpy()), 1)
            held: dict[int, np.ndarray] = {}
            for a in range(0, len(wanted), 2000):
                part = np.zeros((min(2000, len(wanted) - a), b.num_rows), np.float32)
                for k, s in enumerate(wanted[a : a + 2000]):
                    mine = has[item_at[s[-1]]]
                    head = set_at.get(s[:-1])
                    if head is not None and head in held:
                        mine = mine & held[head]
                    else:
                        for i in s[:-1]:
                            mine = mine & has[item_at[i]]
                    if len(wanted) <= 4000:
                        held[a + k] = mine
                    part[k] = mine
                c = np.rint(part @ times).astype(np.int64)
                if total is None:
                    yield out(c, a)
                else:
                    total[a : a + len(c)] += c
        if total is not None:
            yield out(total)

    found = rows.mapInArrow(run, "s int, x int, c long").groupBy("s", "x").agg(F.sum("c").alias("c"))
    names = spark.createDataFrame(pa.table({"s": pa.array(range(len(ascending)), pa.int32()), "itemset": pa.array([key(s) for s in ascending], pa.string()), "k": pa.array([len(s) for s in ascending], pa.int32())}))
    grid = spark.createDataFrame([(x, w, t) for x, (w, t) in enumerate(by_trial)], "x int, w long, trial int")
    # sets x trials: both bounded by parameters of the experiment
    return names.join(F.broadcast(grid)).join(found, ["s", "x"], "left").select("w", "trial", "itemset", "k", F.coalesce("c", F.lit(0)).alias("c"))


def low_counts(spark: SparkSession, min_fr: str, sizes: Sequence[int], deltas: Sequence[float]) -> DataFrame:
    rows = [(int(w), float(min_fr), d, max(1, low_count_binomial(int(w), float(min_fr), d))) for w in sizes for d in deltas]
    return spark.createDataFrame(rows, "w long, min_fr double, delta double, low_count long")


def missed_sets(counts: DataFrame, low: DataFrame, sets: Collection[Itemset]) -> DataFrame:
    """(w, min_fr, delta, trial, misses, lost) of each trial: frequent sets left on the border, and those beyond it.

    A subset is at least as common as its set, so a set is inside exactly when its own count reaches the threshold.
    """
    spark = counts.sparkSession
    below = spark.createDataFrame(pa.table({c: pa.array([p[j] for p in pairs], pa.string()) for pairs in [[(key(s), key(s[:j] + s[j + 1 :])) for s in sets if len(s) > 1 for j in range(len(s))]] for j, c in enumerate(("itemset", "part"))}))
    short = counts.join(F.broadcast(low), "w").where("c < low_count").select("w", "min_fr", "delta", "trial", "itemset")
    cols = ["w", "min_fr", "delta", "trial"]
    beyond = short.join(below, "itemset").join(short.withColumnRenamed("itemset", "part"), [*cols, "part"]).groupBy(*cols, "itemset").agg(F.lit(True).alias("beyond"))
    per = short.join(beyond, [*cols, "itemset"], "left").groupBy(*cols).agg(F.count(F.when(F.col("beyond").isNull(), 1)).alias("misses"), F.count("beyond").alias("lost"))
    every = counts.select("w", "trial").distinct().join(F.broadcast(low), "w").select(*cols)
    return every.join(per, cols, "left").select(*cols, F.coalesce("misses", F.lit(0)).alias("misses"), F.coalesce("lost", F.lit(0)).alias("lost"))


def _share(c: Column) -> Column:
    return F.round(F.avg(c.cast("double")), 6)


def miss_trials(results: DataFrame) -> DataFrame:
    """Per size, threshold and delta: trials with misses, their share, most misses in one, and trials that lost sets."""
    had = F.col("misses") > 0
    return results.groupBy("w", "min_fr", "delta").agg(F.count("*").alias("trials"), F.count(F.when(had, 1)).alias("with_misses"), _share(had).alias("share"), F.max("misses").alias("most_misses"), F.count(F.when(F.col("lost") > 0, 1)).alias("with_lost"))


def overall_share(results: DataFrame) -> DataFrame:
    """Per delta: share of all trials that had misses, and its ratio to delta."""
    had = F.avg((F.col("misses") > 0).cast("double"))
    return results.groupBy("delta").agg(F.count("*").alias("trials"), F.round(had, 6).alias("share"), F.round(had / F.col("delta"), 6).alias("ratio"))


def missed_counts(results: DataFrame) -> DataFrame:
    """How many frequent sets a trial missed when it missed any, per delta."""
    some = results.where("misses > 0")
    return some.groupBy("delta", "misses").agg(F.count("*").alias("trials"))


def critical_low_fr(counts: DataFrame, min_fr: str) -> DataFrame:
    """The lowered threshold that one trial in a hundred would have missed at: the second smallest over a hundred trials of the rarest frequent set's count."""
    worst = counts.groupBy("w", "trial").agg(F.min("c").alias("least")).groupBy("w").agg(F.array_sort(F.collect_list("least")).alias("xs"), F.count("*").alias("trials"))
    place = F.greatest(F.lit(1), F.ceil(F.col("trials") * 0.01).cast("int"))
    return worst.select("w", F.lit(float(min_fr)).alias("min_fr"), "trials", F.get("xs", place).alias("critical_count"), F.round(F.get("xs", place) / F.col("w"), 9).alias("critical_low_fr"))


def error_table(counts: DataFrame, exact: Mapping[Itemset, int], n: int, eps: float = 0.01) -> DataFrame:
    """Per size: largest, mean and median error of the sample frequency over all sets and trials, and the share beyond eps."""
    truth = counts.sparkSession.createDataFrame(pa.table({"itemset": pa.array([key(s) for s in exact], pa.string()), "n_support": pa.array(list(exact.values()), pa.int64())}))
    err = F.round(F.abs(F.col("n_support") / F.lit(n) - F.col("c") / F.col("w")), 9)
    e = counts.join(F.broadcast(truth), "itemset").select("w", err.alias("e"))
    return e.groupBy("w").agg(F.count("*").alias("cells"), F.max("e").alias("max_error"), F.round(F.avg("e"), 9).alias("mean_error"), F.round(F.percentile("e", F.lit(0.5)), 9).alias("median_error"), _share(F.col("e") > eps).alias("share_beyond"))


def mined_trials(baskets: DataFrame, exact: Mapping[str, Mapping[Itemset, int]], n: int, sizes: Sequence[int], trials: int = 100, delta: float = 0.001, guard: MiningSpec | None = None, universe: int = 0, seed: int = SEED) -> DataFrame:
    """One row per trial and threshold: mine the sample (at the lowered threshold, or guarded) and compare with the exact answers.

    A guard may refuse a sample that is too small for it; such a trial has no figures.
    A group holds one trial's sample, whose size is a parameter; it mines once for each threshold. universe is the
    number of items there are: those that a sample never saw are considered too.
    """
    spark = baskets.sparkSession
    ship(spark)
    sent = spark.sparkContext.broadcast({t: dict(x) for t, x in exact.items()})
    draws = _draws(spark, n, sizes, trials, seed).groupBy("w", "trial", "place").agg(F.count("*").alias("mult"))
    rows = draws.hint("merge").join(placed(baskets, SEED).select("place", "items"), "place").select("w", "trial", "items", "mult")

    def one(group: tuple, table: pa.Table) -> pa.Table:
        w, t = group[0].as_py(), group[1].as_py()
        sample = Sample(table=table.select(["items", "mult"]))
        out = []
        for min_fr, truth in sent.value.items():
            if guard is None:
                x = mine_sample(sample, max(1, low_count_binomial(w, float(min_fr), delta)))
            else:
                try:
                    x = adaptive_levelwise(sample, replace(guard, min_fr=min_fr), stop=True)
                except SampleTooSmall:
                    x = None
            if x is None or x.cut:
                out.append((w, float(min_fr), t, None, None, None, None, None, None, True))
                continue
            missed = {s for s in truth if s in x.border or (len(s) == 1 and s not in x.counts)}
            lost = sum(s not in x.inside and s not in missed for s in truth)
            new = 0
            if missed:
                known = {s for s in truth if s in x.counts or len(s) == 1}
                new = len(grow_possible(known, x.counts.keys() - known)[0])
            unseen = max(0, universe - len(sample.singles))
            out.append((w, float(min_fr), t, x.low_count, len(x.counts) + unseen, len(missed), lost, new, round(x.bound, 9), False))
        names = [c.split()[0] for c in MINED.split(", ")]
        kinds = [{"long": pa.int64(), "double": pa.float64(), "int": pa.int32(), "boolean": pa.bool_()}[c.split()[1]] for c in MINED.split(", ")]
        return pa.table({n: pa.array(c, k) for n, c, k in zip(names, zip(*out, strict=True), kinds, strict=True)})

    return rows.groupBy("w", "trial").applyInArrow(one, MINED)


def guard_coverage(results: DataFrame, max_miss: float) -> DataFrame:
    """Share of guarded trials with misses against the allowed chance of any; trials that the guard refused are counted apart."""
    had = F.col("misses") > 0
    return results.groupBy("w", "min_fr").agg(F.count("*").alias("trials"), F.count(F.when(F.col("refused"), 1)).alias("refused"), _share(had).alias("share"), F.max("bound").alias("largest_bound"), F.round(F.avg("considered"), 3).alias("considered")).withColumn("within", F.col("share") <= max_miss)


def considered_table(results: DataFrame, levelwise: Mapping[str, int]) -> DataFrame:
    """Mean sets considered per threshold and size beside the candidates of the level-wise method, and the second pass relative to the first."""
    base = results.sparkSession.createDataFrame([(float(t), n) for t, n in levelwise.items()], "min_fr double, levelwise long")
    g = results.groupBy("min_fr", "w").agg(F.round(F.avg("considered"), 3).alias("considered"), F.max("second_pass").alias("most_second_pass"))
    return g.join(F.broadcast(base), "min_fr").withColumn("overhead", F.round(F.col("considered") - F.col("levelwise"), 3))


def fig_passes(name: str, levelwise: Mapping[str, tuple[int, int]], results: DataFrame) -> DataFrame:
    """Passes of the three kinds of methods per threshold; sampling's is the mean over its trials, which take a second pass when they miss."""
    rows = [(name, float(t), m, float(p)) for t, (k, found) in levelwise.items() for m, p in (("levelwise", k), ("two_scan", 2 if found else 1))]
    fixed = results.sparkSession.createDataFrame(rows, "view string, min_fr double, method string, passes double")
    mean = F.round(1 + F.avg((F.col("misses") > 0).cast("double")), 6)
    return fixed.unionByName(results.groupBy("min_fr").agg(mean.alias("passes")).select(F.lit(name).alias("view"), "min_fr", F.lit("sample_verify").alias("method"), "passes"))


def size_table(frequencies: DataFrame, deltas: Sequence[float] = (0.01, 0.001, 0.0001)) -> DataFrame:
    """Rows that tell each item's frequency to a tenth of itself."""
    eps = F.col("p") / 10
    each = frequencies.select("item", "p", F.explode(F.array(*[F.lit(d) for d in deltas])).alias("delta"))
    return each.select("item", F.round(eps, 9).alias("eps"), "delta", size_bound(eps, F.col("delta")).cast("long").alias("sample_rows"))


def low_table(frequencies: DataFrame, deltas: Sequence[float] = (0.001, 0.01)) -> DataFrame:
    """The lowered thresholds of three rules, with each item's frequency (item, p) as the threshold."""
    ship(frequencies.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.string(), pa.int64(), *[pa.float64()] * 5]
        for b in batches:
            rows = [(i, w, d, round(100 * p, 6), round(100 * low_fr_binomial(w, p, d), 6), round(100 * low_fr_normal(w, p, d), 6), round(100 * low_fr_chernoff(w, p, d)[0], 6)) for i, p in zip(*(c.to_pylist() for c in b.columns), strict=True) for d in deltas for w in (20000, 40000, 60000, 80000)]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=LOW_NAMES)

    return frequencies.select("item", "p").mapInArrow(run, "item string, w long, delta double, min_fr_percent double, binomial double, normal double, chernoff double")


def profile(baskets: DataFrame) -> DataFrame:
    """Rows, items and mean row size of a view."""
    per = baskets.select(F.size("items").alias("t"), F.explode_outer("items").alias("i")).select("t", "i")
    return baskets.agg(F.count("*").alias("n_rows"), F.round(F.avg(F.size("items")), 6).alias("mean_size")).crossJoin(per.agg(F.countDistinct("i").alias("n_items")))


def passes_by_method(baskets: DataFrame, thresholds: Sequence[str], sample: SampleSpec, view: str) -> DataFrame:
    """Passes and sets considered of the three kinds of methods at each threshold."""
    rows = []
    for t in thresholds:
        spec = MiningSpec(t, sample=sample)
        for f in (baselines.levelwise, baselines.two_scan, mining.sample_verify):
            r = f(baskets, spec)
            rows.append((view, float(t), f.__name__, r.ledger.passes, max(map(len, r.frequent), default=0), len(r.frequent)))
    return baskets.sparkSession.createDataFrame(rows, "view string, min_fr double, method string, passes int, largest int, frequent long")


def compare_guards(baskets: DataFrame, spec: MiningSpec) -> DataFrame:
    rows = []
    for f in (mining.sample_verify, mining.greedy_verify, mining.adaptive_verify):
        r = f(baskets, spec)
        rows.append((f.__name__, r.considered, r.lattice.low_count, r.lattice.bound, len(r.misses), len(r.frequent), r.ledger.passes))
    return baskets.sparkSession.createDataFrame(rows, "method string, considered long, low_count long, bound double, misses long, frequent long, passes int")


def block_layout(rows: DataFrame, block_rows: int = 100, share: float = 0.002, seed: int = 7) -> DataFrame:
    """Single rows drawn from blocks of consecutive ids: the most and the expected share of blocks that they touch, and the share that they do."""
    hit, block = drawn(F.col("id").cast("string"), share, seed), F.floor(F.col("id") / block_rows)
    r = rows.agg(F.count("*").alias("n"), F.count(F.when(hit, 1)).alias("w"), F.countDistinct(F.when(hit, block)).alias("touched")).first()
    most, expected = block_read_share(r["n"], block_rows, r["w"])
    out = (r["n"], block_rows, r["w"], round(most, 6), round(expected, 6), round(r["touched"] * block_rows / r["n"], 6))
    return rows.sparkSession.createDataFrame([out], "n_rows long, block_rows long, w long, most_share double, expected_share double, read_share double")
