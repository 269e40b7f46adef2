"""Methods on small baskets against brute force, edge baskets, sampling and plans."""

import hashlib
import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from basketlab import audit, baselines, counting, mining, trials
from basketlab.baskets import with_empty
from basketlab.counting import STRATEGIES, PassLedger, count_pass
from basketlab.functions import contains_all
from basketlab.guard import greedy_cover
from basketlab.lattice import negative_border
from basketlab.local_miner import Sample, SpreadSample, mine_sample
from basketlab.oracles import brute_force
from basketlab.params import MiningSpec, SampleSpec, need
from basketlab.rules import generate
from basketlab.sampling import draw, placed, read_blocks, rest_of
from basketlab.sources import baskets_from, from_rows, stream, synth_baskets, validate_baskets, write_itemsets
from basketlab.streaming import CandidateMonitor, late_support

RNG = random.Random(4)
ROWS = [[c for c in "abcdef" if RNG.random() < 0.5] for _ in range(400)] + [[], ["a", "a", None], ["é"]]


@pytest.fixture(scope="module")
def baskets(spark):
    return from_rows(spark, ROWS).persist()


@pytest.mark.parametrize("f", [baselines.levelwise, baselines.two_scan, mining.sample_verify, mining.greedy_verify, mining.adaptive_verify])
def test_methods_are_exact(baskets, f):
    r = f(baskets, MiningSpec("0.1", sample=SampleSpec(size=0.6)))
    assert r.n == len(ROWS)
    assert r.frequent == brute_force(ROWS, need(len(ROWS), "0.1"))
    assert r.ledger.passes in {baselines.two_scan: (2,), baselines.levelwise: range(1, 8)}.get(f, (1, 2))


def test_forced_misses_are_repaired(baskets):
    r = mining.sample_verify(baskets, MiningSpec("0.24", low_fr="0.3", sample=SampleSpec(size=0.2)))
    assert r.misses and r.ledger.passes == 2 and r.frequent == brute_force(ROWS, need(len(ROWS), "0.24"))


@pytest.mark.parametrize("f", [baselines.levelwise, baselines.two_scan, mining.sample_verify, mining.greedy_verify, mining.adaptive_verify])
def test_the_cap_costs_passes_not_sets(baskets, f, monkeypatch):
    monkeypatch.setattr(counting, "MOST_BROADCAST", 25)
    r = f(baskets, MiningSpec("0.1", candidate_cap=10, sample=SampleSpec(size=0.6)))
    assert r.frequent == brute_force(ROWS, need(len(ROWS), "0.1")) and r.ledger.passes > 2


def test_vocabulary_is_not_capped():
    sample = Sample(([str(i), "a", "b"], 1) for i in range(300))
    assert ("a", "b") in mine_sample(sample, 150, cap=10).inside


def test_rest_equals_all(baskets):
    rest = mining.sample_verify(baskets, MiningSpec("0.1", scope="rest", sample=SampleSpec(size=0.4)))
    assert rest.frequent == brute_force(ROWS, need(len(ROWS), "0.1"))


@pytest.mark.parametrize("name", sorted(STRATEGIES))
def test_counting_strategies_agree(baskets, name):
    c = {("a", "b"), ("a", "c", "f"), ("b", "zz")}
    n, got, table = count_pass(baskets, c, PassLedger(), name)
    assert n == len(ROWS) and got == {s: sum(set(s) <= set(r) for r in ROWS) for s in c}
    table.unpersist()


@pytest.mark.parametrize("kind", ["bernoulli", "replacement", "poisson", "bottom_k", "block"])
def test_samples_repeat_and_have_their_size(baskets, kind):
    spec = SampleSpec(kind, 0.3, block_rows=10)
    a, b = (sorted((r[0], r[1]) for r in draw(x, spec).select("basket_id", "mult").collect()) for x in (baskets, baskets.repartition(3)))
    assert kind == "block" or a == b
    assert 60 <= sum(m for _, m in a) <= 190


def test_empty_and_nothing_frequent(spark):
    empty = from_rows(spark, [["a"]]).limit(0)
    assert mining.sample_verify(empty, MiningSpec("0.5")).frequent == {}
    lone = from_rows(spark, [[str(i)] for i in range(20)])
    r = baselines.levelwise(lone, MiningSpec("0.5"))
    assert r.frequent == {} and r.ledger.passes == 1


def test_rules_and_sources(baskets, spark):
    sets = baselines.levelwise(baskets, MiningSpec("0.2")).itemsets()
    for r in generate(sets, "0.5").collect():
        a, c = set(r.antecedent.split("|")), set(r.consequent.split("|"))
        both, ante = (sum(x <= set(row) for row in ROWS) for x in (a | c, a))
        assert (r.n_both, r.n_ante) == (both, ante) and 2 * both >= ante
    s = synth_baskets(spark, 200)
    assert s.count() == 200 and validate_baskets(s).count() == 0


def test_trials_draw_from_all_baskets(spark):
    n, most = 1_200_000, 1_000_000
    b = spark.range(n).select(F.col("id").cast("string").alias("basket_id"), F.array(F.lit("x")).alias("items"))
    low = draw(b, SampleSpec("bottom_k", most), n).select("basket_id", F.lit(True).alias("low"))
    b = b.join(low, "basket_id", "left").select("basket_id", F.array(F.when(F.col("low"), "low").otherwise("rest")).alias("items")).persist()
    sets = {("rest",): n - most}
    counts = trials.trial_counts(b, n, sets, [3000], trials=3).collect()
    missed = trials.missed_sets(trials.trial_counts(b, n, sets, [3000], trials=3), trials.low_counts(spark, "0.1", [3000], [0.001]), sets).collect()
    b.unpersist()
    assert len(counts) == len(missed) == 3 and all(400 < r.c < 600 for r in counts) and all(r.misses == 0 for r in missed)


ODD = [["", "a"]] * 10 + [["a|b", "c"]] * 10 + [["a", "b"]] * 10 + [["\\0", "a", None], ["\\", "|", "|"], ["é", "日本"], [], ["a\\1b", ""]] * 4
ODD = ODD * 12


@pytest.mark.parametrize("f", [baselines.levelwise, baselines.two_scan, mining.sample_verify, mining.greedy_verify, mining.adaptive_verify])
def test_any_item_is_told_apart(spark, f):
    want = brute_force(ODD, need(len(ODD), "0.08"))
    r = f(from_rows(spark, ODD), MiningSpec("0.08", sample=SampleSpec(size=0.7)))
    assert r.frequent == want and r.n == len(ODD)
    back = {tuple(x[0]): x[1] for x in r.itemsets().select(counting.items_of("itemset"), "n_support").collect()}
    assert back == want
    assert all(counting.unkey(counting.key(s)) == s for s in want)


@pytest.mark.parametrize("name", sorted(STRATEGIES))
def test_strategies_count_any_item(spark, name):
    c = {("", "a"), ("a|b", "c"), ("\\", "|"), ("a\\1b",), ("",), ("é", "日本"), ("a", "b")}
    n, got, table = count_pass(from_rows(spark, ODD), c, PassLedger(), name)
    assert n == len(ODD) and got == {s: sum(set(s) <= set(r) for r in ODD) for s in c}
    table.unpersist()


def test_sets_considered_have_one_meaning(spark):
    rows = [[c for c in "abcdefgh" if RNG.random() < 0.4] + [f"rare{i}"] for i in range(100)]
    b = from_rows(spark, rows).persist()
    universe = {i for r in rows for i in r}
    low = mining.sample_verify(b, MiningSpec("0.1", low_fr="0.1", sample=SampleSpec(size=0.999999)))
    level = baselines.levelwise(b, MiningSpec("0.1"))
    found = set(brute_force([[i for i in r if len(i) == 1] for r in rows], 10))
    want = len(found | negative_border(found, universe))
    assert level.considered == low.considered == want
    assert baselines.two_scan(b, MiningSpec("0.1"), 1).considered - len(universe) == len([s for s in found if len(s) > 1])
    b.unpersist()


def test_passes_when_nothing_is_frequent(spark):
    lone = from_rows(spark, [[str(i)] for i in range(40)])
    r = baselines.two_scan(lone, MiningSpec("0.5"))
    assert r.ledger.passes == 1 and r.frequent == {} and r.n == 40 and r.considered == 0


def test_one_part_is_the_sample(baskets):
    rows = draw(baskets, SampleSpec(size=0.6))
    sample = Sample(table=rows.select("items", F.col("mult").cast("long").alias("mult")).toArrow())
    want = mine_sample(sample, 30)
    got = {counting.unkey(r.itemset): r.n_support for r in baselines.one_part(rows, 30).collect()}
    assert got == {s: want.counts[s] for s in want.inside}


def test_samples_come_as_numbers(spark):
    rows = from_rows(spark, ODD + [["", None]]).repartition(5).select("items", (F.length("basket_id") % 3).cast("long").alias("mult")).persist()
    near, plain = Sample.of(rows), Sample(table=rows.toArrow())
    assert near.size == plain.size and near.singles == plain.singles and near.count(("a", "b")) == plain.count(("a", "b")) > 0 and near.count(("no",)) == 0
    none = Sample.of(rows.limit(0))
    assert (none.size, none.singles) == (0, {})
    rows.unpersist()


def test_spread_samples_answer_the_same(baskets):
    rows = draw(baskets, SampleSpec("replacement", 300, seed=3)).select("items", F.col("mult").cast("long").alias("mult"))
    near, far = Sample(table=rows.toArrow()), SpreadSample(rows)
    a, b = mine_sample(near, 40), mine_sample(far, 40)
    assert (a.counts, a.inside, a.border, a.size) == (b.counts, b.inside, b.border, b.size)
    spec = MiningSpec("0.15", max_miss=0.2)
    x, y = greedy_cover(near, spec), greedy_cover(far, spec)
    assert x.inside == y.inside and x.bound == pytest.approx(y.bound)
    far.free()


def test_blocks_are_drawn_whole(spark):
    b = spark.range(10_000).select(F.col("id").cast("string").alias("basket_id"), F.array(F.when(F.col("id") < 5000, "a").otherwise("b")).alias("items"))
    got = draw(b, SampleSpec("block", 0.05)).groupBy(F.floor(F.col("basket_id").cast("long") / 100)).count().collect()
    assert got and all(r[1] == 100 for r in got)
    spec = SampleSpec("block", 0.05)
    assert rest_of(b, spec).count() + draw(b, spec).count() == 10_000


def test_whole_files_are_read(spark, tmp_path):
    path = str(tmp_path / "t")
    spark.range(1000).repartition(20).write.parquet(path)
    part = read_blocks(spark, path, 0.3)
    assert 0 < len(part.inputFiles()) < 20 and part.count() < 1000
    assert read_blocks(spark, path, 0.0).count() == 0


def test_draws_are_not_broadcast(baskets):
    """A grid of few rows explodes into millions of draws, which Spark's estimate does not see."""
    n, truth = len(ROWS), {("a",): 1}
    for df in (trials.trial_counts(baskets, n, truth, [60], trials=4), trials.mined_trials(baskets, {"0.2": truth}, n, [60], 4)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin [place" in plan and "HashJoin [place" not in plan


class Seen(Exception):
    """Ends a query once its plan is known."""


@pytest.mark.parametrize(
    "name",
    [
        "guard_trials_order_brand",
        "guard_trials_order_name",
        "guard_trials_user_day_event",
        "miss_trials_line_attr",
        "miss_trials_order_brand",
        "miss_trials_order_name",
        "sets_considered_order_brand",
        "critical_thresholds_order_type",
        "guard_trials_order_type",
    ],
)
def test_trial_queries_merge_their_draws(spark, monkeypatch, name):
    """The driver never holds the draws of a registered query: they are sorted on both sides of their join."""
    from basketlab import plans

    plan = []

    def planned(f):
        def run(*args, **kwargs):
            plan.append(f(*args, **kwargs)._jdf.queryExecution().executedPlan().toString())
            raise Seen

        return run

    for f in ("trial_counts", "mined_trials"):
        monkeypatch.setattr(trials, f, planned(getattr(trials, f)))
    with pytest.raises(Seen):
        plans.registry()[name][0](spark, "/root/testdata/sf0.001")
    assert "SortMergeJoin [place" in plan[0] and "HashJoin [place" not in plan[0]


def test_vertical_counts_chunks_draws_and_nulls():
    import numpy as np
    import pyarrow as pa

    from basketlab.bitmaps import Vertical

    kind = pa.list_(pa.string())
    items = pa.chunked_array([pa.array([["a", "b", "a"], None, []], kind), pa.array([["b", None, "c"]], kind)])
    v = Vertical(items, np.array([2, 1, 1, 3]))
    assert v.size == 7 and v.counts == {"a": 2, "b": 5, "c": 3} and v.draws("b").tolist() == [0, 1, 4, 5, 6] and bin(v.bitmap("c")) == "0b1110000"
    assert Vertical(items.slice(3)).counts == {"b": 1, "c": 1} and Vertical(pa.array([], kind)).counts == {}


def test_methods_cache_no_baskets(spark):
    """Baskets and samples are read from stages, which are deleted with the query."""
    from basketlab import plans, runtime

    spark.catalog.clearCache()
    before = set(runtime._standing)
    for name in ("sample_verify_order_type", "greedy_verify_spread", "miss_trials_cust_brand"):
        assert plans.registry()[name][0](spark, "/root/testdata/sf0.001").count()
    assert set(runtime._standing) == before and spark.sparkContext._jsc.sc().getPersistentRDDs().isEmpty()


def test_trials_against_brute_force(baskets):
    n = len(ROWS)
    truth = brute_force(ROWS, need(n, "0.2"))
    counts = trials.trial_counts(baskets, n, truth, [60], trials=4).persist()
    places = {r.place: r["items"] for r in placed(baskets, trials.SEED).collect()}
    for t in range(4):
        drawn = [places[int(hashlib.md5(f"{trials.SEED}|60|{t}|{j}".encode()).hexdigest()[:13], 16) % n] for j in range(60)]
        want = {counting.key(s): sum(set(s) <= set(r) for r in drawn) for s in truth}
        assert {r.itemset: r.c for r in counts.where(F.col("trial") == t).collect()} == want
    # the quick way by counts and the way by mining agree
    low = trials.low_counts(baskets.sparkSession, "0.2", [60], [0.2])
    quick = {r.trial: (r.misses, r.lost) for r in trials.missed_sets(counts, low, truth).collect()}
    mined = {r.trial: (r.misses, r.lost) for r in trials.mined_trials(baskets, {"0.2": truth}, n, [60], 4, 0.2, None, 8).collect()}
    assert quick == mined and any(m for m, _ in quick.values())
    counts.unpersist()


def test_scans_are_recorded(spark, tmp_path):
    from_rows(spark, ROWS).write.parquet(str(tmp_path / "b"))
    r = baselines.levelwise(spark.read.parquet(str(tmp_path / "b")), MiningSpec("0.2"))
    assert len(r.ledger.costs) == r.ledger.passes and all(c.seconds > 0 and c.read > 0 and c.shuffled > 0 for c in r.ledger.costs)


def test_monitor_goes_on_after_a_restart(spark, tmp_path):
    rows = from_rows(spark, ROWS + [["new", "a"]] * 200)
    sample = Sample((r, 1) for r in ROWS[:200])
    spec = MiningSpec("0.1")
    lattice = mine_sample(sample, 30)
    for k in range(2):
        rows.where(F.col("basket_id").cast("long") % 2 == k).write.mode("append").parquet(str(tmp_path / "in"))
        m = CandidateMonitor(lattice, spec, str(tmp_path / "counts"))
        m.run(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")), str(tmp_path / "state"))
    n, found = m.frequent(spark)
    want = brute_force(ROWS + [["new", "a"]] * 200, need(n, "0.1"))
    assert n == len(ROWS) + 200 and all(found[s] == c for s, c in want.items() if s in lattice.counts)
    assert ("new",) in m.alerts(spark)


def test_second_pass_counts_what_may_be_frequent(spark):
    """All sets whose immediate parts are frequent or themselves still possible, beyond those counted."""
    r = random.Random(9)
    rows = [[c for c in "abcdef" if r.random() < 0.6] for _ in range(300)]
    got = mining.sample_verify(from_rows(spark, rows), MiningSpec("0.2", low_fr="0.45", sample=SampleSpec(size=0.3)))
    exact = brute_force(rows, need(300, "0.2"))
    first = set(got.lattice.counts) | {(c,) for c in "abcdef"}
    possible = {s for s in exact if s in first}
    new = set()
    for k in range(2, 7):
        new |= {s for s in combinations("abcdef", k) if s not in first and all(p in possible or p in new for p in combinations(s, k - 1))}
    assert got.frequent == exact and got.second == len(new) > 0
    assert audit.second_pass_size(got) == len(new) / got.considered
    base = baselines.levelwise(from_rows(spark, rows), MiningSpec("0.2"))
    assert audit.overhead(got, base) == (got.considered - base.considered, (got.considered - base.considered) / base.considered)


def test_sources_read_what_was_written(spark, tmp_path):
    b = from_rows(spark, ODD[:40])
    for fmt in ("parquet", "orc", "json"):
        b.write.format(fmt).save(str(tmp_path / fmt))
        assert sorted(map(tuple, baskets_from(spark, str(tmp_path / fmt), fmt).collect())) == sorted(map(tuple, b.collect()))
    (tmp_path / "t.txt").write_text("b a a\n\n c \n")
    assert sorted(r["items"] for r in baskets_from(spark, str(tmp_path / "t.txt"), "text").collect()) == [[], ["a", "b"], ["c"]]
    (tmp_path / "t.csv").write_text("basket_id,item\n1,x\n1,y\n2,x\n1,x\n")
    assert sorted(map(tuple, baskets_from(spark, str(tmp_path / "t.csv"), "csv").collect())) == [("1", ["x", "y"]), ("2", ["x"])]
    sets = baselines.levelwise(b, MiningSpec("0.1")).itemsets()
    write_itemsets(sets, str(tmp_path / "sets"))
    assert spark.read.parquet(str(tmp_path / "sets")).where("k = 1").count() == sets.where("k = 1").count()
    live = stream(spark, str(tmp_path / "parquet"), "basket_id string, items array<string>").writeStream.format("memory").queryName("seen").trigger(availableNow=True).start()
    live.awaitTermination()
    assert spark.table("seen").count() == 40
    keys = spark.range(50).select(F.col("id").alias("basket_id"))
    assert with_empty(b, keys).where(F.size("items") == 0).count() >= 10
    assert b.where(contains_all("items", F.array(F.lit("a"), F.lit("")))).count() == sum({"a", ""} <= set(r) for r in ODD[:40])


def test_late_rows_are_dropped(spark):
    _, dropped = late_support(spark, "/root/testdata/sf0.001")
    assert dropped > 0


def test_entry_imports():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 100


FROM_TABLES = ["binom_cdf", "block_layout", "border_example1", "border_example2", "fn_math_bounds", "low_table", "sample_size_table", "udtf_rules", "win_running_logfact"]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_formulas_are_asked_of_tables(spark, name):
    from pyspark.errors import AnalysisException

    import __spark_entry__ as e

    with pytest.raises(AnalysisException):
        e.queries()[name](spark, "/nowhere").collect()
    assert e.queries()[name](spark, "/root/testdata/sf0.001").count() > 0


def test_borders_of_examples_as_tables(spark):
    from basketlab import lattice

    universe = spark.createDataFrame([(c,) for c in "ABCDEF"], "item string")
    for tops, want in ((["ACF", "AB"], {"BC", "BF", "D", "E"}), (["ABC", "ACF", "AD", "BD"], {"ABD", "BF", "CD", "DF", "E"})):
        closed = spark.createDataFrame([(list(x),) for x in sorted(lattice.close_down([tuple(t) for t in tops]))], "items array<string>")
        assert {"".join(r["items"]) for r in lattice.negative_border_df(closed, universe, 3).collect()} == want
