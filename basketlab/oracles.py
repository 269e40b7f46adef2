"""Independent answers: SQL text for an engine outside Spark, brute force, and the library's own miner."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketlab.baskets import LONG_N, LONG_SQL
from basketlab.lattice import Itemset
from basketlab.params import exact
from basketlab.sampling import bucket_sql

#: views whose empty baskets count: all their keys
KEYS_SQL = {"turn_token": "SELECT conv_id || ':' || turn AS b FROM conversations"}
#: the basket id as Spark has it, where SQL's b is another
ID_SQL = {"line_attr": "'lineitem.parquet:' || (b - 1)"}


def itemsets_cte(view: str, min_fr: str, max_k: int = 8, where: str = "TRUE") -> str:
    """WITH clauses that end in table `itemsets`: one self-join per size, on occurrences of frequent sets only."""
    f = exact(min_fr)
    total = "(SELECT count(DISTINCT b) FROM v)"
    if view in LONG_N and where == "TRUE":
        total = f"({LONG_N[view]})"
    elif view in KEYS_SQL:
        total = f"(SELECT count(*) FROM ({KEYS_SQL[view]}) WHERE {where})"
    enough = f"count(*) * {f.denominator} >= {f.numerator} * (SELECT n FROM t)"
    out = [f"v AS MATERIALIZED (SELECT b, i FROM ({LONG_SQL[view]}) WHERE {where})", f"t AS (SELECT {total}::BIGINT AS n)", f"f1 AS MATERIALIZED (SELECT i AS s, count(*) AS c FROM v GROUP BY 1 HAVING {enough})", "o1 AS MATERIALIZED (SELECT b, i AS s, i AS l FROM v WHERE i IN (SELECT s FROM f1))"]
    for k in range(2, max_k + 1):
        out.append(f"p{k} AS MATERIALIZED (SELECT o.b, o.s || '|' || x.i AS s, x.i AS l FROM o{k - 1} o JOIN (SELECT b, s AS i FROM o1) x ON x.b = o.b AND x.i > o.l)")
        out.append(f"f{k} AS MATERIALIZED (SELECT s, count(*) AS c FROM p{k} GROUP BY 1 HAVING {enough})")
        out.append(f"o{k} AS MATERIALIZED (SELECT * FROM p{k} WHERE s IN (SELECT s FROM f{k}))")
    union = " UNION ALL ".join(f"SELECT s, {k} AS k, c FROM f{k}" for k in range(1, max_k + 1))
    out.append(f"itemsets AS (SELECT s AS itemset, k::INTEGER AS k, c::BIGINT AS n_support, n AS n_total, round(c / n, 9) AS fr FROM ({union}), t)")
    return "WITH " + ",\n".join(out)


def sql_frequent(view: str, min_fr: str, max_k: int = 8, where: str = "TRUE") -> str:
    return f"{itemsets_cte(view, min_fr, max_k, where)}\nSELECT itemset, k, n_support, n_total, fr FROM itemsets"


def candidates_cte(view: str, min_fr: str, max_k: int = 8, where: str = "TRUE") -> str:
    """itemsets_cte with a table `cands` (itemset, k): sets of two or more items all of whose immediate parts are frequent."""
    return f"""{itemsets_cte(view, min_fr, max_k, where)},
x AS (SELECT k, string_split(itemset, '|') AS x FROM itemsets),
j AS (SELECT a.k + 1 AS k, list_append(a.x, b.x[b.k]) AS x FROM x a JOIN x b ON a.k = b.k AND a.x[1:a.k - 1] = b.x[1:b.k - 1] AND a.x[a.k] < b.x[b.k]),
p AS (SELECT k, array_to_string(x, '|') AS itemset, unnest(list_transform(range(1, k + 1), lambda q: array_to_string(list_filter(x, lambda e, i: i <> q), '|'))) AS part FROM j),
cands AS (SELECT p.itemset, p.k FROM p LEFT JOIN itemsets ON itemsets.itemset = p.part GROUP BY ALL HAVING count(itemsets.itemset) = count(*))"""


def sql_levelwise_cost(view: str, thresholds: Sequence[str], max_k: int) -> str:
    """Passes and sets considered of the level-wise method per threshold."""
    one = "SELECT '{view}' AS view, {t}::DOUBLE AS min_fr, (1 + (SELECT count(DISTINCT k) FROM cands))::INTEGER AS passes, ((SELECT count(DISTINCT i) FROM v) + (SELECT count(*) FROM cands))::BIGINT AS considered, (SELECT count(*) FROM itemsets)::BIGINT AS frequent, coalesce((SELECT max(k) FROM itemsets), 0)::INTEGER AS largest"
    return " UNION ALL ".join(f"SELECT * FROM ({candidates_cte(view, t, max_k)} {one.format(view=view, t=t)})" for t in thresholds)


def trials_cte(view: str, min_fr: str, max_k: int, trials: int = 100, seed: int = 1) -> str:
    """itemsets_cte with `sizes` (w, n) and `counts` (w, trial, itemset, k, c): the draws of every trial replayed."""
    keys, name = KEYS_SQL.get(view, "SELECT DISTINCT b FROM v"), ID_SQL.get(view, "b")
    occ = " UNION ALL ".join(f"SELECT b, s FROM o{k}" for k in range(1, max_k + 1))
    return f"""{itemsets_cte(view, min_fr, max_k)},
base AS MATERIALIZED (SELECT b, row_number() OVER (ORDER BY {bucket_sql(seed, name)}, ({name})::VARCHAR) - 1 AS place FROM ({keys})),
sizes AS MATERIALIZED (SELECT unnest(CASE WHEN n >= 100000 THEN [20000, 40000, 60000, 80000] ELSE [greatest(50, floor(n * 0.2)), greatest(50, floor(n * 0.4)), greatest(50, floor(n * 0.6)), greatest(50, floor(n * 0.8))] END)::BIGINT AS w, n FROM t),
dr AS MATERIALIZED (SELECT w, trial, {bucket_sql(seed, 'w, trial, j')} % n AS place, count(*) AS times FROM (SELECT w, n, trial, unnest(range(0, w)) AS j FROM sizes, (SELECT unnest(range(0, {trials})) AS trial)) GROUP BY ALL),
hits AS MATERIALIZED (SELECT w, trial, s, sum(times)::BIGINT AS c FROM dr JOIN base ON base.place = dr.place JOIN ({occ}) o ON o.b = base.b GROUP BY ALL),
counts AS MATERIALIZED (SELECT g.w, g.trial, i.itemset, i.k, i.n_support, i.n_total, coalesce(h.c, 0)::BIGINT AS c FROM (SELECT w, unnest(range(0, {trials})) AS trial FROM sizes) g CROSS JOIN itemsets i LEFT JOIN hits h ON h.w = g.w AND h.trial = g.trial AND h.s = i.itemset)"""


def sql_trial_misses(view: str, thresholds: Sequence[str], max_k: int, deltas: Sequence[float] = (0.001, 0.01), trials: int = 100) -> str:
    """(w, min_fr, delta, trial, misses, lost): the lowered threshold by the binomial law, misses and sets beyond the border."""

    def one(t: str) -> str:
        p = float(exact(t))
        pmf = f"exp(lgamma(w + 1) - lgamma(c + 1) - lgamma(w - c + 1) + c * ln({p}) + (w - c) * ln(1 - {p}))"
        return f"""SELECT * FROM ({trials_cte(view, t, max_k, trials)},
law AS (SELECT w, c, sum({pmf}) OVER (PARTITION BY w ORDER BY c) AS cdf FROM (SELECT w, unnest(range(0, ceil(w * {p})::BIGINT + 1)) AS c FROM sizes)),
low AS (SELECT w, delta, greatest(1, min(c)) AS low_count FROM law, (SELECT unnest([{', '.join(f'{d}::DOUBLE' for d in deltas)}]) AS delta) WHERE cdf >= delta GROUP BY ALL),
short AS (SELECT counts.w, delta, trial, itemset, string_split(itemset, '|') AS x FROM counts JOIN low ON low.w = counts.w WHERE c < low_count),
part AS (SELECT w, delta, trial, itemset, unnest(list_transform(range(1, len(x) + 1), lambda q: array_to_string(list_filter(x, lambda e, i: i <> q), '|'))) AS part FROM short WHERE len(x) > 1),
beyond AS (SELECT DISTINCT part.w, part.delta, part.trial, part.itemset FROM part JOIN short s ON s.w = part.w AND s.delta = part.delta AND s.trial = part.trial AND s.itemset = part.part),
res AS (SELECT s.w, s.delta, s.trial, count(*) - count(b.itemset) AS misses, count(b.itemset) AS lost FROM short s LEFT JOIN beyond b ON b.w = s.w AND b.delta = s.delta AND b.trial = s.trial AND b.itemset = s.itemset GROUP BY ALL)
SELECT low.w, {p}::DOUBLE AS min_fr, low.delta, g.trial, coalesce(misses, 0)::BIGINT AS misses, coalesce(lost, 0)::BIGINT AS lost FROM low CROSS JOIN (SELECT unnest(range(0, {trials})) AS trial) g LEFT JOIN res ON res.w = low.w AND res.delta = low.delta AND res.trial = g.trial)"""

    return " UNION ALL ".join(map(one, thresholds))


def sql_critical(view: str, min_fr: str, max_k: int, trials: int = 100) -> str:
    place = max(1, -(-trials // 100)) + 1
    return f"""{trials_cte(view, min_fr, max_k, trials)}
SELECT w, {min_fr}::DOUBLE AS min_fr, {trials}::BIGINT AS trials, least AS critical_count, round(least / w, 9) AS critical_low_fr
FROM (SELECT w, trial, min(c) AS least, row_number() OVER (PARTITION BY w ORDER BY min(c)) AS place FROM counts GROUP BY w, trial) WHERE place = {place}"""


def sql_errors(view: str, min_fr: str, max_k: int, eps: float = 0.01, trials: int = 100) -> str:
    return f"""{trials_cte(view, min_fr, max_k, trials)}
SELECT w, count(*) AS cells, max(e) AS max_error, round(avg(e), 9) AS mean_error, round(quantile_cont(e, 0.5), 9) AS median_error, round(avg((e > {eps})::INTEGER), 6) AS share_beyond
FROM (SELECT w, round(abs(n_support / n_total - c / w), 9) AS e FROM counts) GROUP BY w"""


def sql_rules(view: str, min_fr: str, min_conf: str, max_k: int = 6, where: str = "TRUE") -> str:
    c = exact(min_conf)
    return f"""{itemsets_cte(view, min_fr, max_k, where)},
r AS (SELECT string_split(itemset, '|') AS x, n_support, fr, unnest(range(1, (1 << k) - 1)) AS m FROM itemsets WHERE k > 1),
q AS (SELECT array_to_string(list_filter(x, lambda e, j: (m >> (j - 1)::INTEGER) & 1 = 1), '|') AS antecedent, array_to_string(list_filter(x, lambda e, j: (m >> (j - 1)::INTEGER) & 1 = 0), '|') AS consequent, n_support AS n_both, fr FROM r)
SELECT antecedent, consequent, n_both, a.n_support AS n_ante, q.fr, round(n_both / a.n_support, 9) AS confidence FROM q JOIN itemsets a ON a.itemset = q.antecedent WHERE n_both * {c.denominator} >= a.n_support * {c.numerator}"""


def brute_force(rows: Iterable[Sequence[str]], need: int) -> dict[Itemset, int]:
    """Every subset of a small universe, counted row by row."""
    sets = [frozenset(x for x in r if x is not None) for r in rows]
    universe = sorted({i for r in sets for i in r})
    if len(universe) > 14:
        raise ValueError("brute force is for small universes")
    out = {}
    for k in range(1, len(universe) + 1):
        for c in combinations(universe, k):
            n = sum(set(c) <= r for r in sets)
            if n >= need:
                out[c] = n
    return out


def mllib_check(baskets: DataFrame, min_fr: float) -> DataFrame:
    """The same question to the library's pattern-growth miner."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="items", minSupport=min_fr).fit(baskets)
    return model.freqItemsets.select(F.array_join(F.array_sort("items"), "|").alias("itemset"), F.col("freq").alias("n_support"))
