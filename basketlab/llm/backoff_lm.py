"""Stupid-backoff language-model scores from n-gram count tables partitioned by hash.

Counts cover every document. A token's score is the relative frequency of the longest n-gram, up to
`order`, that ends at it and is in the tables; n-grams of two words or more are in the tables when they
occur at least `least` times; each step to a shorter n-gram multiplies by `ALPHA`, and the end of the way
is the token's own share of all tokens. A document's score is the sum of the natural logarithms.

Relationally: explode every document to its n-grams; count tables are the sums by n-gram, partitioned by its hash; the
exploded n-grams join them on the n-gram; what each token finds is summed per document. `count_tables` returns the
tables, and `scores_by_rows` is this plan in DataFrame functions, one row per n-gram.

`backoff_scores` is the same plan with packed rows: one row holds what a block of documents has of a hash range. Blocks
explode their n-grams and add them up before the shuffle (a word that fills the corpus is one entry per block), a range
of the table is the sum of what its blocks sent, the join answers each block in the order it asked, and the answers are
summed per document. At a row for each n-gram the exchange takes several times the disk (see the README). An n-gram
is named by its whole 64-bit hash, so two n-grams share a count only where all 64 bits agree.

Defined cases: null and empty texts have no words and a score of 0; a null id is counted and scored;
repeated rows each count and each give a row; an empty table gives no rows; columns beyond id and text are
not read; words are case-sensitive runs of non-space characters.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import Block, ask, make_blocks, n_ranges, pack64, planes, reduce_ranges, rejoin, rows_of, split_ranges, to_batches, unpack64, unplanes
from basketlab.llm.textkit import U64, Words, mix, window_ok, windows
from basketlab.runtime import Stage, release, ship

ALPHA = 0.4
NO_ID = -(1 << 63)
OUT = "id long, n_words long, log_score double, per_word double"


def grams(w: Words, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For n = 1..order: hashes of the n-grams that stay in a document, and the token each ends at."""
    out = []
    for n in range(1, order + 1):
        at = np.flatnonzero(window_ok(w.at, len(w), n)) if n > 1 else np.arange(len(w))
        h = windows(w.hash, n, 11)[at] if n > 1 else mix(w.hash ^ U64(0xA5A5))
        out.append((h, at + n - 1))
    return out


def block_grams(block: Block, order: int) -> tuple[list, np.ndarray, np.ndarray]:
    """Slices with their n-grams, and the distinct n-grams of the block with their counts."""
    parts = []
    for i, j, buf, offs in block.pieces():
        w = Words(buf, offs)
        parts.append((i, j, w.at, len(w), grams(w, order)))
    every = [h for *_, g in parts for h, _ in g]
    keys, n = np.unique(np.concatenate(every or [np.zeros(0, U64)]), return_counts=True)
    return parts, keys, n


def _asks(order: int, ranges: int, first: int = 0, end: int | None = None) -> Callable[[Block], Iterator[tuple]]:
    """The exploded n-grams of a block, added up, by hash range; of ranges first to end only."""
    low, high = (U64(min(-(-(r << 32) // ranges), 1 << 32)) for r in (first, ranges if end is None else end))

    def asks(block: Block) -> Iterator[tuple]:
        every = [np.zeros(0, U64)]
        for _, _, buf, offs in block.pieces():
            for h, _ in grams(Words(buf, offs), order):
                top = h >> U64(32)
                every.append(h[(top >= low) & (top < high)])
        keys, n = np.unique(np.concatenate(every), return_counts=True)
        for r, a, b in split_ranges(keys, ranges):
            yield r, pack64(keys[a:b]), planes(n[a:b].astype(np.uint32))

    return asks


def _range_table(rows: list[dict]) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """One range of the count tables: its n-grams and counts, the place in them of each entry asked, and entries per block."""
    keys = [unpack64(r["keys"]) for r in rows]
    n = np.concatenate([unplanes(r["extra"], np.uint32) for r in rows])
    grams_, place = np.unique(np.concatenate(keys), return_inverse=True)
    return grams_, np.bincount(place, n).astype(np.uint64), place, [len(k) for k in keys]


def _known(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.col(text_col).alias("text"))


def count_tables(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = 3) -> DataFrame:
    """(gram long, n long): every distinct n-gram of 1 to `order` words by its hash, with its count over all documents, partitioned by hash."""
    ship(spark)
    blocks = make_blocks(spark, _known(docs, id_col, text_col), "id", "text", "lm-blocks")
    asked = ask(blocks.df, _asks(order, max(64, n_ranges(blocks.df, 0.4))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in groupby(rows_of(batches), key=lambda r: r["rng"]):
            gram, n, *_ = _range_table(list(rows))
            yield pa.RecordBatch.from_arrays([pa.array(gram.view(np.int64)), pa.array(n.astype(np.int64))], names=["gram", "n"])

    table = Stage(spark, asked.repartition("rng").sortWithinPartitions("rng", "block").mapInArrow(run, "gram long, n long"), "lm-tables", arrow_rows=16)
    blocks.drop()
    release(spark)
    return table.df


def scores_by_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = 2) -> DataFrame:
    """The plan for three words at a row per n-gram, in DataFrame functions; the same columns as backoff_scores.

    Documents are told apart by row numbers, so docs must give the same rows each time: files or a staged table.
    """
    words = F.regexp_extract_all(F.coalesce(F.col(text_col).cast("string"), F.lit("")), F.lit(r"[^\x20\x09-\x0D]+"), F.lit(0))
    d = docs.select(F.col(id_col).alias("id"), words.alias("ws")).withColumn("row", F.monotonically_increasing_id())
    # n-gram n ends at token i: its own count, and as the beginning of the longer one that ends at i + 1
    token = F.transform("ws", lambda w, i: F.array(F.struct(F.lit(1).alias("n"), i.alias("i"), F.xxhash64(w).alias("g")), F.struct(F.lit(2).alias("n"), i.alias("i"), F.when(i > 0, F.xxhash64(F.get("ws", i - 1), w)).alias("g")), F.struct(F.lit(3).alias("n"), i.alias("i"), F.when(i > 1, F.xxhash64(F.get("ws", i - 2), F.get("ws", i - 1), w)).alias("g"))))
    grams_ = d.select("row", F.inline(F.flatten(token))).where("g is not null")
    table = grams_.groupBy("n", "g").agg(F.count("*").alias("c"))
    met = grams_.join(table, ["n", "g"])
    own = met.select("row", "i", "n", "c", F.lit(False).alias("head"))
    ahead = met.where("n < 3").select("row", (F.col("i") + 1).alias("i"), "n", "c", F.lit(True).alias("head"))

    def at(n: int, head: bool) -> Column:
        return F.max(F.when((F.col("n") == n) & (F.col("head") == head), F.col("c")))

    per = own.unionByName(ahead).groupBy("row", "i").agg(at(1, False).alias("c1"), at(2, False).alias("c2"), at(3, False).alias("c3"), at(1, True).alias("b1"), at(2, True).alias("b2")).where("c1 is not null")
    total = table.where("n = 1").agg(F.sum("c").alias("all"))
    value = F.when(F.col("c3") >= least, F.log(F.col("c3") / F.col("b2"))).when(F.col("c2") >= least, F.log(F.col("c2") / F.col("b1")) + F.when(F.col("i") > 1, math.log(ALPHA)).otherwise(0.0)).otherwise(F.log(F.col("c1") / F.col("all")) + F.least("i", F.lit(2)) * math.log(ALPHA))
    sums = per.crossJoin(F.broadcast(total)).groupBy("row").agg(F.sum(value).alias("s"))  # one row beside all
    out = d.select("row", "id", F.size("ws").cast("long").alias("n_words")).join(sums, "row", "left")
    return out.select(F.col("id").alias(id_col), "n_words", F.round(F.coalesce("s", F.lit(0.0)), 6).alias("log_score"), F.round(F.coalesce(F.col("s") / F.col("n_words"), F.lit(0.0)), 6).alias("per_word"))


def backoff_scores(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = 3, least: int = 2) -> DataFrame:
    """(id_col, n_words, log_score, per_word), one row per row of docs."""
    ship(spark)
    kind = dict(docs.dtypes)[id_col]
    blocks = make_blocks(spark, _known(docs, id_col, text_col), "id", "text", "lm-blocks")
    ranges = max(64, n_ranges(blocks.df, 0.4))

    def tell(rows: list[dict]) -> list[bytes]:
        _, n, place, sizes = _range_table(rows)
        return [planes(x) for x in np.split(n[place], np.cumsum(sizes)[:-1])]

    # one half of the hash space after the other: the second exchange takes the place of the first on disk
    halves = []
    for first, end in ((0, ranges // 2), (ranges // 2, ranges)):
        halves.append(Stage(spark, reduce_ranges(ask(blocks.df, _asks(order, ranges, first, end)), tell), "lm-counts", arrow_rows=16))
        release(spark)
    counts = halves[0].df.unionByName(halves[1].df)
    total = _token_total(blocks.df)

    def score(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        parts, keys, _ = block_grams(block, order)
        count = np.concatenate([unplanes(b, np.uint64) for b in got["counts"]] or [np.zeros(0, np.uint64)]).astype(np.float64)
        for i, j, at, n, gram in parts:
            found = [(count[np.searchsorted(keys, h)], end) for h, end in gram]
            one = found[0][0]
            value = np.log(one / total) if n else np.zeros(0)
            steps = np.zeros(n)
            longest = np.minimum(np.arange(n) - np.repeat(at[:-1], np.diff(at)) + 1, order)
            for m in range(2, order + 1):
                c, end = found[m - 1]
                before = np.zeros(n)
                before[found[m - 2][1]] = found[m - 2][0]  # count of the (m-1)-gram that ends at each token
                ok = c >= least
                e = end[ok]
                value[e] = np.log(c[ok] / before[e - 1])
                steps[e] = m
            level = np.where(steps == 0, 1, steps)
            value += (longest - level) * np.log(ALPHA)
            sums = np.concatenate(([0], np.cumsum(value)))
            # summed document by document, so that a score does not depend on its neighbours
            for d in range(j - i):
                a, b = int(at[d]), int(at[d + 1])
                s = float(np.sum(value[a:b])) if b > a else 0.0
                yield int(block.ids[i + d]), b - a, round(s, 6), round(s / (b - a), 6) if b > a else 0.0

    final = rejoin(blocks.df, {"counts": counts}, score, OUT)
    out = final.select(F.when(F.col("id") != NO_ID, F.col("id")).cast(kind).alias(id_col), "n_words", "log_score", "per_word")
    result = Stage(spark, out, "lm-result", arrow_rows=16)
    del final, out, counts
    for stage in (blocks, *halves):
        stage.drop()
    release(spark)
    return result.df


def _token_total(blocks: DataFrame) -> int:
    schema = pa.schema([("n", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in rows_of(batches):
            yield from to_batches(((len(Words(buf, offs)),) for _, _, buf, offs in Block(row).pieces()), schema)

    return int(blocks.mapInArrow(run, "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])


def op7_backoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return backoff_scores(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
t AS (SELECT doc_id, i, ws[i] AS w, CASE WHEN i > 1 THEN ws[i-1] END AS v, CASE WHEN i > 2 THEN ws[i-2] END AS u FROM (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS i FROM d)),
c1 AS (SELECT w, count(*) AS c FROM t GROUP BY 1), c2 AS (SELECT v, w, count(*) AS c FROM t WHERE i > 1 GROUP BY 1, 2), c3 AS (SELECT u, v, w, count(*) AS c FROM t WHERE i > 2 GROUP BY 1, 2, 3),
n AS (SELECT count(*) AS n FROM t),
s AS (SELECT t.doc_id, CASE WHEN x.c >= 2 THEN ln(x.c / y.c) WHEN z.c >= 2 THEN ln(z.c / p.c) + (CASE WHEN i > 2 THEN ln(0.4) ELSE 0 END)
  ELSE ln(q.c / n.n) + (least(i, 3) - 1) * ln(0.4) END AS v
  FROM t CROSS JOIN n JOIN c1 q ON q.w = t.w LEFT JOIN c1 p ON p.w = t.v LEFT JOIN c2 z ON z.v = t.v AND z.w = t.w LEFT JOIN c2 y ON y.v = t.u AND y.w = t.v LEFT JOIN c3 x ON x.u = t.u AND x.v = t.v AND x.w = t.w),
g AS (SELECT doc_id, count(*) AS n, sum(v) AS v FROM s GROUP BY 1)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_words, round(coalesce(v, 0), 6)::DOUBLE AS log_score, round(coalesce(v / n, 0), 6)::DOUBLE AS per_word FROM d LEFT JOIN g ON g.doc_id = d.doc_id
"""
