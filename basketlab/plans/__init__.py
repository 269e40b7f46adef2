"""Registered queries: methods on views, measures, experiments and operators, with the SQL that answers them elsewhere."""

from __future__ import annotations

from collections.abc import Callable
from contextvars import ContextVar
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab import audit, baselines, lattice, mining, oracles, rules, streaming, trials
from basketlab.baskets import LONG_N, LONG_SQL, VIEWS, view, with_empty
from basketlab.counting import PassLedger, count_pass, frequency, items_of, key_of
from basketlab.functions import register
from basketlab.operators import BOTH, approx_distinct
from basketlab.params import MiningSpec, SampleSpec, exact, need
from basketlab.runtime import Folder, Stage
from basketlab.sampling import FULL, block_dispersion, block_of_sql, bucket_sql, draw, drawn

Query = Callable[[SparkSession, str], DataFrame]

#: view, threshold, largest size the SQL unrolls to, share of rows sampled
CASES = [("order_type", "0.05", 7, 0.3), ("order_brand", "0.01", 5, 0.4), ("order_name", "0.005", 4, 0.4), ("line_attr", "0.05", 5, 0.3), ("turn_token", "0.2", 8, 0.8), ("user_day_event", "0.02", 6, 0.5), ("cust_brand", "0.6", 5, 0.6)]
METHODS = {"levelwise": baselines.levelwise, "two_scan": baselines.two_scan, "sample_verify": mining.sample_verify, "greedy_verify": mining.greedy_verify, "adaptive_verify": mining.adaptive_verify}


_held: ContextVar[list[Stage]] = ContextVar("held")


def baskets_of(s: SparkSession, d: str, name: str) -> DataFrame:
    """A view staged for the passes of one query, and deleted when the query is done.

    A pass reads the items alone, in splits of the table; a cache holds rows whole, in blocks that grow with the input.
    """
    b = Stage(s, view(s, d, name), "baskets")
    _held.get([]).append(b)
    return b.df


def _settled(query: Query) -> Query:
    """A query that stages baskets gives back its answer, whose size follows the frequent sets, without them."""

    def run(s: SparkSession, d: str) -> DataFrame:
        token = _held.set(held := [])
        try:
            df = query(s, d)
            return s.createDataFrame(df.toArrow()) if held else df
        finally:
            _held.reset(token)
            for b in held:
                b.drop()

    return run


def _mine(method: str, name: str, spec: MiningSpec) -> Query:
    return lambda s, d: METHODS[method](baskets_of(s, d, name), spec).itemsets()


def _sampled_where(seed: int, share: float, name: str = "b") -> str:
    return f"{bucket_sql(seed, name)} < {int(share * FULL)}"


def _itemset_items(df: DataFrame) -> DataFrame:
    return df.select(items_of("itemset").alias("items"))


def _border_of_view(name: str, t: str, max_k: int) -> Query:
    """Minimal sets of a view's items that are not frequent."""

    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, name)
        found = baselines.levelwise(b, MiningSpec(t)).itemsets()
        universe = b.select(F.explode("items").alias("item")).distinct()
        return lattice.negative_border_df(_itemset_items(found), universe, max_k).select(key_of("items").alias("itemset"))

    return run


def _border_sql(name: str, t: str, max_k: int) -> str:
    return f"{oracles.candidates_cte(name, t, max_k)} SELECT itemset FROM (SELECT DISTINCT i AS itemset FROM v UNION ALL SELECT itemset FROM cands) WHERE itemset NOT IN (SELECT itemset FROM itemsets)"


def _report(name: str, spec: MiningSpec) -> Query:
    return lambda s, d: mining.sample_verify(baskets_of(s, d, name), spec).report().select((F.col("misses") > 0).alias("any_miss"), "passes", (F.col("second_pass_sets") > 0).alias("second_pass"))


def _exact(s: SparkSession, b: DataFrame, t: str) -> mining.MiningResult:
    return baselines.two_scan(b, MiningSpec(t))


#: the experiments' views and thresholds, with the largest size the SQL unrolls to
TRIALS = {"order_brand": (["0.005", "0.01", "0.02"], 4), "line_attr": (["0.05", "0.1"], 4), "turn_token": (["0.2"], 8), "user_day_event": (["0.01", "0.02"], 6), "cust_brand": (["0.6", "0.7"], 4), "order_type": (["0.05", "0.2"], 7), "order_name": (["0.005", "0.01"], 4)}
#: views whose trials are summed up
OVERALL = ("order_brand", "user_day_event", "cust_brand", "order_type", "order_name")
DELTAS = (0.001, 0.01)


def _exacts(s: SparkSession, b: DataFrame, thresholds: list[str]) -> tuple[int, dict[str, dict]]:
    """Rows, and the exact answer at each threshold: the lowest one's holds the others."""
    r = _exact(s, b, min(thresholds, key=exact))
    return r.n, {t: {x: c for x, c in r.frequent.items() if c >= need(r.n, t)} for t in thresholds}


def _missed(name: str, thresholds: list[str] | None = None, deltas: tuple = DELTAS) -> Query:
    """(w, min_fr, delta, trial, misses, lost) of 100 trials per combination."""

    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, name)
        n, truth = _exacts(s, b, thresholds or TRIALS[name][0])
        sizes = trials.sizes_for(n)
        held = Stage(s, trials.trial_counts(b, n, max(truth.values(), key=len), sizes), "counts")
        _held.get([]).append(held)
        counts, out = held.df, None
        for t, sets in truth.items():
            least = s.createDataFrame([(x,) for x in map(mining.key, sets)], "itemset string")
            part = trials.missed_sets(counts.join(F.broadcast(least), "itemset", "left_semi"), trials.low_counts(s, t, sizes, deltas), sets)
            out = part if out is None else out.unionByName(part)
        return out

    return run


def _missed_sql(name: str, thresholds: list[str] | None = None, deltas: tuple = DELTAS) -> str:
    return oracles.sql_trial_misses(name, thresholds or TRIALS[name][0], TRIALS[name][1], deltas)


MISS_SQL = "SELECT w, min_fr, delta, count(*) AS trials, count(*) FILTER (misses > 0) AS with_misses, round(avg((misses > 0)::INTEGER), 6) AS share, max(misses) AS most_misses, count(*) FILTER (lost > 0) AS with_lost FROM ({}) GROUP BY ALL"
SHARE_SQL = "SELECT delta, count(*) AS trials, round(avg((misses > 0)::INTEGER), 6) AS share, round(avg((misses > 0)::INTEGER) / delta, 6) AS ratio FROM ({}) GROUP BY delta"
COUNT_SQL = "SELECT delta, misses, count(*) AS trials FROM ({}) WHERE misses > 0 GROUP BY ALL"


def _mined(name: str, thresholds: list[str], guard: bool = False) -> Query:
    """Trials that mine their samples: sets considered, second passes, guards."""

    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, name)
        n, truth = _exacts(s, b, thresholds)
        universe = b.select(F.explode("items").alias("i")).distinct().count()
        g = MiningSpec("1", max_miss=0.1, gamma=0.01, universe=universe, candidate_cap=100_000) if guard else None
        res = trials.mined_trials(b, truth, n, trials.sizes_for(n), 100, 0.001, g, universe)
        if guard:
            return trials.guard_coverage(res, 0.1)
        return trials.considered_table(res, {t: baselines.levelwise(b, MiningSpec(t)).considered for t in thresholds})

    return run


def _costs(name: str, thresholds: list[str]) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        b, rows = baskets_of(s, d, name), []
        for t in thresholds:
            r = baselines.levelwise(b, MiningSpec(t))
            rows.append((name, float(t), r.ledger.passes, r.considered, len(r.frequent), max(map(len, r.frequent), default=0)))
        return s.createDataFrame(rows, "view string, min_fr double, passes int, considered long, frequent long, largest int")

    return run


def _passes(name: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        b, thresholds = baskets_of(s, d, name), TRIALS[name][0]
        cost = {t: (lambda r: (r.ledger.passes, len(r.frequent)))(baselines.levelwise(b, MiningSpec(t))) for t in thresholds}
        return trials.fig_passes(name, cost, _missed(name, None, (0.001,))(s, d))

    return run


def _passes_sql(name: str) -> str:
    thresholds, k = TRIALS[name]
    return f"""WITH c AS MATERIALIZED ({oracles.sql_levelwise_cost(name, thresholds, k)}), m AS ({_missed_sql(name, None, (0.001,))})
SELECT view, min_fr, 'levelwise' AS method, passes::DOUBLE AS passes FROM c UNION ALL SELECT view, min_fr, 'two_scan', CASE WHEN frequent > 0 THEN 2 ELSE 1 END::DOUBLE FROM c
UNION ALL SELECT '{name}', min_fr, 'sample_verify', round(1 + avg((misses > 0)::INTEGER), 6) FROM m GROUP BY ALL"""


def _counts(name: str, t: str, finish: Callable) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, name)
        n, truth = _exacts(s, b, [t])
        return finish(trials.trial_counts(b, n, truth[t], trials.sizes_for(n)), truth[t], n)

    return run


def _considered_once(name: str, t: str, low: str, share: float) -> Query:
    """Sets considered and the border of one replayable sample."""

    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, name)
        r = mining.sample_verify(b, MiningSpec(t, low_fr=low, second_pass=False, sample=SampleSpec(size=share)))
        missed = audit.misses(r.frequent, r.lattice)
        return s.createDataFrame([(r.considered, len(r.lattice.inside), len(missed), len(r.frequent))], "considered long, inside long, misses long, frequent long")

    return run


def _considered_sql(name: str, t: str, low: str, share: float, max_k: int) -> str:
    return f"""WITH s AS MATERIALIZED (SELECT * FROM ({candidates_sql(name, low, max_k, _sampled_where(7, share))})), e AS MATERIALIZED ({oracles.sql_frequent(name, t, max_k)}),
f AS (SELECT e.itemset FROM e WHERE e.k = 1 OR e.itemset IN (SELECT itemset FROM s))
SELECT ((SELECT count(DISTINCT i) FROM ({LONG_SQL[name]})) + (SELECT count(*) FROM s WHERE k > 1))::BIGINT AS considered, (SELECT count(*) FROM s WHERE inside)::BIGINT AS inside,
  (SELECT count(*) FROM f WHERE itemset NOT IN (SELECT itemset FROM s WHERE inside))::BIGINT AS misses, (SELECT count(*) FROM f)::BIGINT AS frequent"""


def candidates_sql(name: str, t: str, max_k: int, where: str) -> str:
    """Sets inside and candidates of two or more items of one sample."""
    return f"{oracles.candidates_cte(name, t, max_k, where)} SELECT itemset, k, itemset IN (SELECT itemset FROM itemsets) AS inside FROM cands UNION ALL SELECT itemset, k, true FROM itemsets WHERE k = 1"


def _one_part(s: SparkSession, d: str) -> DataFrame:
    """The partition method on the sample as its only part, at the lowered threshold."""
    rows = draw(baskets_of(s, d, "order_brand"), SampleSpec(size=0.4))
    return baselines.one_part(rows, need(rows.count(), "0.008"))


def _spread(s: SparkSession, d: str) -> DataFrame:
    """A sample mined on the cluster, level by level."""
    rows = draw(baskets_of(s, d, "order_brand"), SampleSpec(size=0.4))
    found = mining.mine_sample_distributed(rows, need(rows.count(), "0.01"))
    return mining.itemsets_df(s, {x: found.counts[x] for x in found.inside}, found.size)


def _bundled(s: SparkSession, d: str) -> DataFrame:
    """Single part types, each with two items that only come with it."""
    one = view(s, d, "order_type").select("basket_id", F.explode("items").alias("i"))
    return one.select(F.concat_ws(":", "basket_id", "i").alias("basket_id"), F.array_sort(F.array("i", F.concat(F.lit("pack="), "i"), F.concat(F.lit("tape="), "i"))).alias("items"))


def _stratified(s: SparkSession, d: str) -> DataFrame:
    """Baskets of each order status at its own rate."""
    b = view(s, d, "order_brand").join(s.read.parquet(f"{d}/orders.parquet").select(F.col("o_orderkey").cast("string").alias("basket_id"), F.col("o_orderstatus").alias("stratum")), "basket_id")
    return draw(b, SampleSpec("stratified", strata={"F": 0.1, "O": 0.2, "P": 0.5})).select(F.col("basket_id").cast("long").alias("order_key"))


def _mean_maximal(name: str, t: str) -> Query:
    return lambda s, d: lattice.maximal_df(_itemset_items(baselines.levelwise(baskets_of(s, d, name), MiningSpec(t)).itemsets())).agg(F.count("*").alias("maximal_sets"), F.round(F.avg(F.size("items")), 6).alias("mean_size"))


def _second_pass(name: str, spec: MiningSpec, share: float, max_k: int) -> Query:
    """A run whose threshold is not lowered: missed sets, and the sets that the second pass counts beside the first's."""

    def run(s: SparkSession, d: str) -> DataFrame:
        r = mining.sample_verify(baskets_of(s, d, name), spec)
        return s.createDataFrame([(len(r.misses), r.ledger.passes, r.second, r.considered, round(audit.second_pass_size(r), 6), len(r.frequent))], "misses int, passes int, second_pass_sets int, considered long, share double, frequent long")

    return run


def _layouts(s: SparkSession, d: str) -> DataFrame:
    """Whole blocks of a hundred line items in two layouts: as stored, and dealt by hash. Per return flag: its share of all rows, of each sample, and how often a block repeats its first row's flag."""
    line = s.read.parquet(f"{d}/lineitem.parquet").select("l_returnflag", F.col("_metadata.row_index").alias("i"))
    block = F.floor(F.col("i") / 100)
    stored = line.where(drawn(F.concat_ws("#", F.lit(""), block.cast("string")), 0.2, 7)).groupBy("l_returnflag").agg(F.count("*").alias("by_block"))
    rows = line.where(drawn(F.col("i").cast("string"), 0.2, 7)).groupBy("l_returnflag").agg(F.count("*").alias("by_row"))
    return line.groupBy("l_returnflag").agg(F.count("*").alias("n")).join(stored, "l_returnflag", "left").join(rows, "l_returnflag", "left")


def _layouts_sql() -> str:
    cut = int(0.2 * FULL)
    return f"""WITH l AS (SELECT l_returnflag, row_number() OVER () - 1 AS i FROM lineitem)
SELECT l_returnflag, count(*) AS n, count(*) FILTER ({bucket_sql(7, "concat('#', i // 100)")} < {cut}) AS by_block, count(*) FILTER ({bucket_sql(7, 'i')} < {cut}) AS by_row FROM l GROUP BY 1"""


def _poisson_sql(mean: float) -> str:
    from math import exp, factorial

    steps = [sum(exp(-mean) * mean**j / factorial(j) for j in range(k + 1)) for k in range(16)]
    times = " + ".join(f"(u >= {x!r})::BIGINT" for x in steps)
    return f"SELECT * FROM (SELECT b AS order_key, {times} AS mult FROM (SELECT b, {bucket_sql(7, 'b')} / {FULL}.0::DOUBLE AS u FROM (SELECT DISTINCT b FROM ({LONG_SQL['order_brand']})))) WHERE mult > 0"


def _binom(s: SparkSession, d: str) -> DataFrame:
    """Each supplier's line items, those sent back, and how likely so few would be if three in ten were."""
    register(s)
    lines = s.read.parquet(f"{d}/lineitem.parquet").groupBy("l_suppkey").agg(F.count("*").alias("w"), F.count(F.when(F.col("l_returnflag") == "R", 1)).alias("c"))
    return lines.selectExpr("l_suppkey", "w", "c", "round(binom_tail(c, w, 0.3D), 6) AS cdf")


BINOM_SQL = """WITH g AS (SELECT l_suppkey, count(*) AS w, count(*) FILTER (l_returnflag = 'R') AS c FROM lineitem GROUP BY 1), x AS (SELECT *, unnest(range(0, c + 1)) AS j FROM g)
SELECT l_suppkey, w, c, round(sum(exp(lgamma(w + 1) - lgamma(j + 1) - lgamma(w - j + 1) + j * ln(0.3) + (w - j) * ln(0.7))), 6) AS cdf FROM x GROUP BY ALL"""


def _frequencies(s: SparkSession, d: str) -> DataFrame:
    """(item, p) of order_brand."""
    b = view(s, d, "order_brand")
    n = b.agg(F.count("*").alias("n"))
    return b.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("c")).crossJoin(F.broadcast(n)).select("item", (F.col("c") / F.col("n")).alias("p"))


FREQUENCY_SQL = f"SELECT i AS item, count(*) / (SELECT count(DISTINCT b) FROM ({LONG_SQL['order_brand']})) AS p FROM ({LONG_SQL['order_brand']}) GROUP BY 1"

#: quantiles of the standard normal law at 0.001 and 0.01, fixed values
QUANTILES = {0.001: -3.090232306167813, 0.01: -2.3263478740408408}
LOW_SQL = f"""WITH f AS MATERIALIZED ({FREQUENCY_SQL}), g AS (SELECT item, p, w, delta, z FROM f, (SELECT unnest([20000, 40000, 60000, 80000]::BIGINT[]) AS w), (VALUES {', '.join(f'({d}::DOUBLE, {z}::DOUBLE)' for d, z in QUANTILES.items())}) q(delta, z)),
k AS (SELECT DISTINCT w, p FROM g), x AS (SELECT w, p, unnest(range(0, ceil(w * p)::BIGINT + 1)) AS c FROM k),
l AS (SELECT w, p, c, sum(exp(lgamma(w + 1) - lgamma(c + 1) - lgamma(w - c + 1) + c * ln(p) + (w - c) * ln(1 - p))) OVER (PARTITION BY w, p ORDER BY c) AS cdf FROM x),
b AS (SELECT g.item, g.w, g.delta, min(c) AS c FROM g JOIN l ON l.w = g.w AND l.p = g.p WHERE cdf >= delta GROUP BY ALL)
SELECT g.item, g.w, g.delta, round(100 * p, 6) AS min_fr_percent, round(100 * (c / g.w), 6) AS binomial, round(100 * greatest(0, p + z * sqrt(p * (1 - p) / g.w)), 6) AS normal, round(100 * greatest(0, p - sqrt(ln(1 / g.delta) / (2 * g.w))), 6) AS chernoff FROM g JOIN b ON b.item = g.item AND b.w = g.w AND b.delta = g.delta"""
SIZE_SQL = f"SELECT item, round(p / 10, 9) AS eps, delta, ceil(ln(2 / delta) / (2 * (p / 10) * (p / 10)))::BIGINT AS sample_rows FROM ({FREQUENCY_SQL}), (SELECT unnest([0.01::DOUBLE, 0.001::DOUBLE, 0.0001::DOUBLE]) AS delta)"

BLOCK_SQL = f"""WITH o AS (SELECT o_orderkey // 100 AS g, {bucket_sql(7, 'o_orderkey')} < {int(0.002 * FULL)} AS hit FROM orders), t AS (SELECT count(*) AS n_rows, count(*) FILTER (hit) AS w, count(DISTINCT g) FILTER (hit) AS touched FROM o)
SELECT n_rows, 100::BIGINT AS block_rows, w, round(least(1, w / (n_rows / 100)), 6) AS most_share, round(1 - pow(1 - 1 / (n_rows / 100), w), 6) AS expected_share, round(touched / (n_rows / 100), 6) AS read_share FROM t"""


def _monitor(s: SparkSession, d: str) -> DataFrame:
    """Stream supports of fixed candidates over user-day baskets equal the batch supports."""
    b = view(s, d, "user_day_event")
    spec = MiningSpec("0.02", sample=SampleSpec(size=0.5))
    ledger = PassLedger()
    sample = mining.take_sample(b, spec, ledger)
    path = Folder(s, "monitor").path
    m = streaming.CandidateMonitor(mining.mine_sample(sample, mining.low_count(sample, spec)), spec, f"{path}/counts")
    b.write.parquet(f"{path}/in")
    m.run(s.readStream.schema(b.schema).parquet(f"{path}/in"), f"{path}/state")
    n, found = m.frequent(s)
    return mining.itemsets_df(s, found, n)


def _ledger(s: SparkSession, d: str) -> DataFrame:
    """Every scan of three methods: sets counted, and whether time, bytes and shuffles were recorded."""
    b, rows = baskets_of(s, d, "order_type"), []
    for f in (baselines.levelwise, baselines.two_scan, mining.sample_verify):
        r = f(b, MiningSpec("0.05", sample=SampleSpec(size=0.4)))
        rows += [(f.__name__, i, c.sets, c.seconds > 0, c.shuffled > 0) for i, c in enumerate(r.ledger.costs)]
    return s.createDataFrame(rows, "method string, scan int, sets long, timed boolean, shuffled boolean")


def _udtf(s: SparkSession, d: str) -> DataFrame:
    register(s)
    return s.sql("SELECT itemset, count(*) AS n_support FROM {b}, LATERAL subsets_of(items, 2) GROUP BY itemset", b=view(s, d, "order_type"))


def _udtf_rules(s: SparkSession, d: str) -> DataFrame:
    """Every rule that an order's part types make, and the orders that make it."""
    register(s)
    return s.sql("SELECT antecedent, consequent, sum(n) AS n_both FROM {b}, LATERAL rules_of(items) GROUP BY antecedent, consequent", b=view(s, d, "order_type").groupBy("items").agg(F.count("*").alias("n")))


UDTF_RULES_SQL = f"""WITH l AS (SELECT list(i ORDER BY i) AS x FROM ({LONG_SQL['order_type']}) GROUP BY b), g AS (SELECT x, count(*) AS n FROM l GROUP BY x), m AS (SELECT x, n, unnest(range(1, (1 << len(x)) - 1)) AS m FROM g)
SELECT array_to_string(list_filter(x, lambda e, j: (m >> (j - 1)::INTEGER) & 1 = 1), '|') AS antecedent, array_to_string(list_filter(x, lambda e, j: (m >> (j - 1)::INTEGER) & 1 = 0), '|') AS consequent, sum(n)::BIGINT AS n_both FROM m GROUP BY 1, 2"""


def _udaf(s: SparkSession, d: str) -> DataFrame:
    register(s)
    return s.sql("SELECT support_of_pair(items, 'MEDIUM', 'STANDARD') AS n_support FROM {b}", b=view(s, d, "order_type"))


def _strategy(name: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        b = baskets_of(s, d, "order_type")
        items = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
        pairs = {(a, c) for i, a in enumerate(items) for c in items[i + 1 :]}
        n, got, table = count_pass(b, pairs, PassLedger(), name)
        table.unpersist()
        return mining.itemsets_df(s, got, n)

    return run


PAIRS_SQL = f"SELECT x.i || '|' || y.i AS itemset, 2 AS k, count(*) AS n_support, (SELECT count(DISTINCT b) FROM ({LONG_SQL['order_type']})) AS n_total, round(count(*) / (SELECT count(DISTINCT b) FROM ({LONG_SQL['order_type']})), 9) AS fr FROM ({LONG_SQL['order_type']}) x JOIN ({LONG_SQL['order_type']}) y ON x.b = y.b AND x.i < y.i GROUP BY 1"


def registry() -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}
    for name, t, max_k, share in CASES:
        spec = MiningSpec(t, sample=SampleSpec(size=share))
        sql = oracles.sql_frequent(name, t, max_k)
        for m in METHODS:
            out[f"{m}_{name}"] = (_mine(m, name, spec), sql)
        where = _sampled_where(7, share, oracles.ID_SQL.get(name, "b"))
        out[f"sample_only_{name}"] = (lambda s, d, name=name, spec=spec: mining.sample_only(baskets_of(s, d, name), spec).itemsets(), oracles.sql_frequent(name, t, max_k, where))
    brand = ("order_brand", "0.01", 5)
    rest = MiningSpec("0.01", scope="rest", sample=SampleSpec(size=0.4))
    out["sample_verify_rest_order_brand"] = (_mine("sample_verify", "order_brand", rest), oracles.sql_frequent(*brand))
    for kind in ("replacement", "poisson", "bottom_k", "block"):
        out[f"sample_verify_{kind}"] = (_mine("sample_verify", "order_brand", MiningSpec("0.01", sample=SampleSpec(kind, 0.4))), oracles.sql_frequent(*brand))
    for rule in ("normal", "chernoff"):
        out[f"sample_verify_low_{rule}"] = (_mine("sample_verify", "order_type", MiningSpec("0.05", low_rule=rule, sample=SampleSpec(size=0.5))), oracles.sql_frequent("order_type", "0.05", 7))
    out["adaptive_verify_warm_start"] = (_mine("adaptive_verify", "order_brand", MiningSpec("0.01", warm_start=True, sample=SampleSpec(size=0.4))), oracles.sql_frequent(*brand))
    forced = MiningSpec("0.005", low_fr="0.005", sample=SampleSpec(size=2000))
    out["complete_after_miss_order_brand"] = (_mine("sample_verify", "order_brand", forced), oracles.sql_frequent("order_brand", "0.005", 5))
    lost = MiningSpec("0.2", low_fr="0.2", sample=SampleSpec(size=200, seed=11))
    out["complete_after_miss_turn_token"] = (_mine("sample_verify", "turn_token", lost), oracles.sql_frequent("turn_token", "0.2", 8))
    out["misses_forced"] = (_report("order_brand", forced), None)
    out["report_sample_verify"] = (_report("order_type", MiningSpec("0.05", sample=SampleSpec(size=0.4))), None)
    for v in VIEWS:
        n = f"({LONG_N[v]})" if v in LONG_N else f"(SELECT count(DISTINCT b) FROM ({LONG_SQL[v]}))"
        out[f"profile_{v}"] = (lambda s, d, v=v: trials.profile(view(s, d, v)), f"SELECT {n}::BIGINT AS n_rows, round(count(*) / {n}, 6) AS mean_size, count(DISTINCT i) AS n_items FROM ({LONG_SQL[v]})")
    out["support_fr"] = (lambda s, d: frequency(view(s, d, "order_type"), ("MEDIUM", "STANDARD")), f"WITH x AS (SELECT count(*) AS c FROM ({LONG_SQL['order_type']}) p JOIN ({LONG_SQL['order_type']}) q ON p.b = q.b AND p.i = 'MEDIUM' AND q.i = 'STANDARD'), t AS (SELECT count(DISTINCT b) AS n FROM ({LONG_SQL['order_type']})) SELECT c AS n_support, n AS n_total, round(c / n, 9) AS fr FROM x, t")
    for st in ("trie", "join", "loop", "conditional"):
        out[f"count_{st}"] = (_strategy(st), PAIRS_SQL)
    where = _sampled_where(7, 0.2)
    ids = f"SELECT DISTINCT b AS order_key FROM ({LONG_SQL['order_brand']}) WHERE {where}"
    out["sample_bernoulli"] = (lambda s, d: draw(view(s, d, "order_brand"), SampleSpec("bernoulli", 0.2)).select(F.col("basket_id").cast("long").alias("order_key")), ids)
    out["sample_replacement"] = (
        lambda s, d: draw(view(s, d, "order_brand"), SampleSpec("replacement", 3000)).select(F.col("basket_id").cast("long").alias("order_key"), F.col("mult").cast("long").alias("mult")),
        f"WITH p AS (SELECT b, row_number() OVER (ORDER BY {bucket_sql(7, 'b')}, b::VARCHAR) - 1 AS place, count(*) OVER () AS n FROM (SELECT DISTINCT b FROM ({LONG_SQL['order_brand']}))), x AS (SELECT {bucket_sql(7, 'j')} % (SELECT max(n) FROM p) AS place, count(*) AS mult FROM range(0, 3000) t(j) GROUP BY 1) SELECT b AS order_key, mult FROM p JOIN x USING (place)",
    )
    out["sample_block"] = (lambda s, d: draw(view(s, d, "order_brand"), SampleSpec("block", 0.2)).select(F.col("basket_id").cast("long").alias("order_key")), f"SELECT DISTINCT b AS order_key FROM ({LONG_SQL['order_brand']}) WHERE {bucket_sql(7, block_of_sql(100, 'b'))} < {int(0.2 * FULL)}")
    out["sample_stratified"] = (_stratified, f"SELECT o_orderkey AS order_key FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) AND {bucket_sql(7, 'o_orderkey')} < CASE o_orderstatus WHEN 'F' THEN {int(0.1 * FULL)} WHEN 'O' THEN {int(0.2 * FULL)} WHEN 'P' THEN {int(0.5 * FULL)} ELSE 0 END")
    out["block_dispersion"] = (
        lambda s, d: block_dispersion(view(s, d, "order_brand"), F.floor(F.col("basket_id").cast("long") / 100)).select("item", F.round("fr", 9).alias("fr"), F.round("design_effect", 6).alias("design_effect")),
        f"""WITH v AS ({LONG_SQL['order_brand']}), s AS (SELECT b // 100 AS g, count(DISTINCT b) AS m FROM v GROUP BY 1), a AS (SELECT count(*)::DOUBLE AS blocks, avg(m) AS rows FROM s),
c AS (SELECT b // 100 AS g, i, count(*) AS c FROM v GROUP BY 1, 2), q AS (SELECT i, sum(c)::DOUBLE AS t, sum(c * c)::DOUBLE AS q FROM c GROUP BY 1)
SELECT i AS item, round(t / (blocks * rows), 9) AS fr, round((q / blocks - pow(t / blocks, 2)) / (rows * rows) / greatest(t / (blocks * rows) * (1 - t / (blocks * rows)) / rows, 1e-12), 6) AS design_effect FROM q, a""",
    )
    out["block_layouts"] = (_layouts, _layouts_sql())
    out["sample_poisson"] = (lambda s, d: draw(view(s, d, "order_brand"), SampleSpec("poisson", 0.3)).select(F.col("basket_id").cast("long").alias("order_key"), F.col("mult").cast("long").alias("mult")), _poisson_sql(0.3))
    out["sample_bottom_k"] = (lambda s, d: draw(view(s, d, "order_brand"), SampleSpec("bottom_k", 2000)).select(F.col("basket_id").cast("long").alias("order_key")), f"SELECT b AS order_key FROM (SELECT DISTINCT b FROM ({LONG_SQL['order_brand']})) ORDER BY {bucket_sql(7, 'b')}, b::VARCHAR LIMIT 2000")
    out["sample_verify_monitor"] = (_mine("sample_verify", "order_brand", MiningSpec("0.01", low_fr="0.01", monitor=True, sample=SampleSpec(size=0.4))), oracles.sql_frequent(*brand))
    out["sample_verify_spread"] = (_mine("sample_verify", "order_brand", MiningSpec("0.01", driver_cells=0, sample=SampleSpec(size=0.4))), oracles.sql_frequent(*brand))
    out["greedy_verify_spread"] = (_mine("greedy_verify", "order_type", MiningSpec("0.05", driver_cells=0, sample=SampleSpec(size=0.4))), oracles.sql_frequent("order_type", "0.05", 7))
    out["mine_spread_sample"] = (_spread, oracles.sql_frequent(*brand, _sampled_where(7, 0.4)))
    out["two_scan_one_part"] = (_one_part, f"SELECT itemset, k, n_support FROM ({oracles.sql_frequent('order_brand', '0.008', 5, _sampled_where(7, 0.4))})")
    out["frequent_constrained"] = (
        lambda s, d: mining.frequent(baskets_of(s, d, "order_type"), MiningSpec("0.05", sample=SampleSpec(size=0.4)), require=["MEDIUM"], forbid=["PROMO"]),
        f"SELECT * FROM ({oracles.sql_frequent('order_type', '0.05', 7)}) WHERE list_contains(string_split(itemset, '|'), 'MEDIUM') AND NOT list_contains(string_split(itemset, '|'), 'PROMO')",
    )
    for name, (v, t, k) in {"border_example1": ("order_type", "0.2", 7), "border_example2": ("user_day_event", "0.02", 6)}.items():
        out[name] = (_border_of_view(v, t, k), _border_sql(v, t, k))
    border = f"""{oracles.itemsets_cte('order_brand', '0.02', 3)}, c AS (SELECT x.i || '|' || y.i AS itemset FROM (SELECT itemset AS i FROM itemsets WHERE k = 1) x JOIN (SELECT itemset AS i FROM itemsets WHERE k = 1) y ON x.i < y.i),
tr AS (SELECT p.itemset || '|' || q.l AS itemset FROM (SELECT itemset, string_split(itemset, '|')[1] AS h, string_split(itemset, '|')[2] AS m FROM itemsets WHERE k = 2) p JOIN (SELECT string_split(itemset, '|')[1] AS h, string_split(itemset, '|')[2] AS l FROM itemsets WHERE k = 2) q ON p.h = q.h AND p.m < q.l WHERE p.m || '|' || q.l IN (SELECT itemset FROM itemsets WHERE k = 2))
SELECT itemset FROM (SELECT DISTINCT i AS itemset FROM v UNION ALL SELECT itemset FROM c UNION ALL SELECT itemset FROM tr) WHERE itemset NOT IN (SELECT itemset FROM itemsets)"""
    out["border_order_brand"] = (_border_of_view("order_brand", "0.02", 3), border)
    out["maximal_order_type"] = (lambda s, d: lattice.maximal_df(_itemset_items(baselines.levelwise(baskets_of(s, d, "order_type"), MiningSpec("0.05")).itemsets())).select(key_of("items").alias("itemset")), f"{oracles.itemsets_cte('order_type', '0.05', 7)} SELECT itemset FROM itemsets a WHERE NOT EXISTS (SELECT 1 FROM itemsets b WHERE b.k > a.k AND list_has_all(string_split(b.itemset, '|'), string_split(a.itemset, '|')))")
    out["closure_order_type"] = (lambda s, d: lattice.close_down_df(lattice.maximal_df(_itemset_items(baselines.levelwise(baskets_of(s, d, "order_type"), MiningSpec("0.05")).itemsets()))).select(key_of("items").alias("itemset")), f"{oracles.itemsets_cte('order_type', '0.05', 7)} SELECT itemset FROM itemsets")
    out["rules_order_type"] = (lambda s, d: rules.generate(mining.sample_verify(baskets_of(s, d, "order_type"), MiningSpec("0.05")).itemsets(), "0.5"), oracles.sql_rules("order_type", "0.05", "0.5", 7))
    out["rules_cust_brand"] = (lambda s, d: rules.generate(baselines.two_scan(baskets_of(s, d, "cust_brand"), MiningSpec("0.6")).itemsets(), "0.75"), oracles.sql_rules("cust_brand", "0.6", "0.75", 4))
    out["rules_topk"] = (lambda s, d: rules.top_consequents(rules.generate(baselines.two_scan(baskets_of(s, d, "order_type"), MiningSpec("0.05")).itemsets(), "0.5")), f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY antecedent ORDER BY confidence DESC, n_both DESC, consequent)::INTEGER AS place FROM ({oracles.sql_rules('order_type', '0.05', '0.5', 7)})) WHERE place <= 3")
    out["rules_approximate"] = (
        lambda s, d: rules.generate(mining.sample_only(baskets_of(s, d, "order_type"), MiningSpec("0.05")).itemsets(), "0.5", 0.01, 0.01),
        f"SELECT r.*, 0.01::DOUBLE AS eps, 0.01::DOUBLE AS delta, (SELECT count(DISTINCT b) FROM ({LONG_SQL['order_type']}) WHERE {_sampled_where(7, 0.2)}) >= ceil(ln(2 / 0.01) / (2 * 0.01 * 0.01)) AS sample_suffices FROM ({oracles.sql_rules('order_type', '0.05', '0.5', 7, _sampled_where(7, 0.2))}) r",
    )
    out["sample_size_table"] = (lambda s, d: trials.size_table(_frequencies(s, d)), SIZE_SQL)
    out["low_table"] = (lambda s, d: trials.low_table(_frequencies(s, d)), LOW_SQL)
    out["binom_cdf"] = (_binom, BINOM_SQL)
    out["block_layout"] = (lambda s, d: trials.block_layout(s.read.parquet(f"{d}/orders.parquet").select(F.col("o_orderkey").alias("id"))), BLOCK_SQL)
    for name, (thresholds, k) in TRIALS.items():
        out[f"passes_{name}"] = (_passes(name), _passes_sql(name))
        out[f"levelwise_cost_{name}"] = (_costs(name, thresholds), oracles.sql_levelwise_cost(name, thresholds, k))
        out[f"miss_trials_{name}"] = (lambda s, d, name=name: trials.miss_trials(_missed(name)(s, d)), MISS_SQL.format(_missed_sql(name)))
        out[f"critical_thresholds_{name}"] = (_counts(name, thresholds[-1], lambda c, x, n, t=thresholds[-1]: trials.critical_low_fr(c, t)), oracles.sql_critical(name, thresholds[-1], k))
        if name != "turn_token":
            out[f"sets_considered_{name}"] = (_mined(name, thresholds), None)
        out[f"guard_trials_{name}"] = (_mined(name, thresholds, True), None)
    out["overall_miss_share"] = (lambda s, d: trials.overall_share(reduce(DataFrame.unionByName, [_missed(v)(s, d) for v in OVERALL])), SHARE_SQL.format(" UNION ALL ".join(f"SELECT * FROM ({_missed_sql(v)})" for v in OVERALL)))
    out["missed_set_counts"] = (lambda s, d: trials.missed_counts(_missed("order_brand")(s, d)), COUNT_SQL.format(_missed_sql("order_brand")))
    out["error_quantiles"] = (_counts("order_brand", "0.02", lambda c, x, n: trials.error_table(c, x, n)), oracles.sql_errors("order_brand", "0.02", 3))
    out["considered_once_order_brand"] = (_considered_once("order_brand", "0.01", "0.0085", 0.4), _considered_sql("order_brand", "0.01", "0.0085", 0.4, 5))
    out["considered_once_order_name"] = (_considered_once("order_name", "0.005", "0.005", 0.1), _considered_sql("order_name", "0.005", "0.005", 0.1, 4))
    out["compare_guards"] = (lambda s, d: trials.compare_guards(baskets_of(s, d, "line_attr"), MiningSpec("0.1", sample=SampleSpec(size=0.4))), None)
    out["second_pass_line_attr"] = (_second_pass("line_attr", MiningSpec("0.02", low_fr="0.02", sample=SampleSpec(size=0.2)), 0.2, 5), None)
    out["second_pass_turn_token"] = (_second_pass("turn_token", lost, 200, 8), None)
    for name, t, k in (("order_brand", "0.005", 4), ("line_attr", "0.05", 5), ("turn_token", "0.2", 8)):
        out[f"maximal_size_{name}"] = (_mean_maximal(name, t), f"{oracles.itemsets_cte(name, t, k)}, x AS (SELECT k, string_split(itemset, '|') AS x FROM itemsets), p AS (SELECT DISTINCT unnest(list_transform(range(1, k + 1), lambda q: array_to_string(list_filter(x, lambda e, i: i <> q), '|'))) AS part FROM x WHERE k > 1) SELECT count(*) AS maximal_sets, round(avg(k), 6) AS mean_size FROM itemsets WHERE itemset NOT IN (SELECT part FROM p)")
    out["precision_recall"] = (
        lambda s, d: (lambda b: audit.precision_recall(_exact(s, b, "0.05").itemsets(), mining.sample_only(b, MiningSpec("0.05", sample=SampleSpec(size=0.2))).itemsets()))(baskets_of(s, d, "line_attr")),
        f"""WITH e AS MATERIALIZED (SELECT itemset FROM ({oracles.sql_frequent('line_attr', '0.05', 5)})), a AS MATERIALIZED (SELECT itemset FROM ({oracles.sql_frequent('line_attr', '0.05', 5, _sampled_where(7, 0.2, oracles.ID_SQL['line_attr']))})),
h AS (SELECT count(*) AS hits FROM e WHERE itemset IN (SELECT itemset FROM a)), n AS (SELECT (SELECT count(*) FROM e) AS ne, (SELECT count(*) FROM a) AS na)
SELECT hits, ne - hits AS lost, na - hits AS spurious, hits / na AS precision, hits / ne AS recall FROM h, n""",
    )
    out["preview"] = (
        lambda s, d: mining.preview(view(s, d, "order_brand"), ["0.01", "0.02", "0.05"], MiningSpec("0.01", sample=SampleSpec(size=0.4))),
        " UNION ALL ".join(f"SELECT {t}::DOUBLE AS min_fr, k, count(*)::INTEGER AS n_sets FROM ({oracles.sql_frequent('order_brand', t, 5, _sampled_where(7, 0.4))}) GROUP BY k" for t in ("0.01", "0.02", "0.05")),
    )
    out["dependent_bundles"] = (
        lambda s, d: audit.dependent_bundles(_exact(s, _bundled(s, d), "0.01").itemsets()),
        f"""{oracles.itemsets_cte('order_type', '0.01', 7)}, x AS (SELECT k, n_support, string_split(itemset || '|pack=' || itemset || '|tape=' || itemset, '|') AS x FROM itemsets WHERE k = 1)
SELECT array_to_string(list_sort(x), '|') AS itemset, 3 AS k, n_support FROM x""",
    )
    out["mllib_check"] = (lambda s, d: oracles.mllib_check(view(s, d, "order_brand"), 0.01), f"{oracles.itemsets_cte(*brand)} SELECT itemset, n_support FROM itemsets")
    out["udtf_subsets"] = (_udtf, f"WITH v AS ({LONG_SQL['order_type']}) SELECT i AS itemset, count(*) AS n_support FROM v GROUP BY 1 UNION ALL SELECT x.i || '|' || y.i, count(*) FROM v x JOIN v y ON x.b = y.b AND x.i < y.i GROUP BY 1")
    out["udtf_rules"] = (_udtf_rules, UDTF_RULES_SQL)
    out["udaf_support"] = (_udaf, f"WITH v AS ({LONG_SQL['order_type']}) SELECT count(*) AS n_support FROM v x JOIN v y ON x.b = y.b AND x.i = 'MEDIUM' AND y.i = 'STANDARD'")
    out["agg_approx_distinct"] = (approx_distinct, "SELECT count(DISTINCT l_partkey) AS n_parts, true AS within FROM lineitem")
    out["profile_order_brand_empty"] = (
        lambda s, d: trials.profile(with_empty(view(s, d, "order_brand"), s.read.parquet(f"{d}/orders.parquet").select(F.col("o_orderkey").alias("basket_id")))),
        f"SELECT (SELECT count(*) FROM orders) AS n_rows, round(count(*) / (SELECT count(*) FROM orders), 6) AS mean_size, count(DISTINCT i) AS n_items FROM ({LONG_SQL['order_brand']})",
    )
    out["stream_tumbling"] = (lambda s, d: streaming.drain(streaming.windowed_support(streaming.read_events(s, d)), "complete"), "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
    out["stream_sliding"] = (lambda s, d: streaming.drain(streaming.windowed_support(streaming.read_events(s, d), "6 hours", "1 hour"), "complete"), "SELECT strftime(date_trunc('hour', ts) - h * INTERVAL 1 HOUR, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(0, 6) t(h) GROUP BY 1, 2")
    out["stream_session"] = (lambda s, d: streaming.drain(streaming.sessions(streaming.read_events(s, d)), "complete"), "WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS f FROM events), g AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM g GROUP BY user_id, g")
    out["stream_dedup"] = (lambda s, d: streaming.drain(streaming.deduplicated(streaming.read_events(s, d)).select("event_id", "event_type")), "SELECT DISTINCT event_id, event_type FROM events")
    out["stream_join"] = (lambda s, d: streaming.drain(streaming.click_then_purchase(streaming.read_events(s, d))), "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
    out["stream_watermark_late"] = (lambda s, d: streaming.late_support(s, d)[0], "WITH e AS (SELECT * FROM events WHERE event_id % 2 = 0), m AS (SELECT max(ts) - INTERVAL 1 HOUR AS m FROM e) SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM e, m GROUP BY 1, 2, m HAVING max(date_trunc('day', ts)) + INTERVAL 1 DAY <= m")
    out["stream_reservoir"] = (streaming.reservoir_of_events, f"SELECT user_id, event_id, seen FROM (SELECT user_id, event_id, count(*) OVER (PARTITION BY user_id) AS seen, row_number() OVER (PARTITION BY user_id ORDER BY {bucket_sql(7, 'event_id')}, event_id) AS place FROM events) WHERE place <= 3")
    out["pass_ledger"] = (_ledger, None)
    out["stream_window_baskets"] = (lambda s, d: streaming.drain(streaming.window_baskets(streaming.read_events(s, d)).select("basket_id", F.array_join("items", "|").alias("basket"))), "WITH m AS (SELECT max(ts) - INTERVAL 1 HOUR AS m FROM events) SELECT user_id || ':' || strftime(date_trunc('day', ts), '%Y-%m-%d') AS basket_id, string_agg(DISTINCT event_type, '|' ORDER BY event_type) AS basket FROM events, m GROUP BY user_id, date_trunc('day', ts), m HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= m")
    out["stream_candidate_monitor"] = (_monitor, oracles.sql_frequent("user_day_event", "0.02", 6))
    return {k: (_settled(q), sql) for k, (q, sql) in (out | BOTH).items()}


