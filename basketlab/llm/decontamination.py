"""Benchmark decontamination with an Aho-Corasick automaton.

Texts are normalised (A-Z lower-cased; words are runs of ASCII letters, digits and non-ASCII characters)
and joined by single spaces. Patterns are the windows of `size` consecutive words of every benchmark item,
or the whole item where it is shorter. Each text is scanned once; match ends map back through the word
table to words of the normalised text and to code-point offsets of the original.

One automaton holds all patterns while the benchmark has at most `shard_bytes` bytes of text; only then is it
one broadcast, of that proven size. A larger benchmark is dealt to shards of about that size: each is
broadcast, scanned against all documents in a job of its own and let go, and the hits of a document are
united over the jobs. Items longer than `PIECE_WORDS` words are cut into pieces that overlap by a window less
one word, so no item is larger than a shard. An automaton is built once per worker and shard.

Defined cases: null texts and texts without words have no hits; items without words never occur; null or
repeated item ids count once (null reads "null"); a null document id is kept; repeated rows each give a
row; empty tables give no rows or no hits; columns beyond id and text are not read.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Callable, Iterator
from functools import reduce

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import arrow_schema, expand, keep_rows, squeeze, to_batches
from basketlab.llm.textkit import binary_parts
from basketlab.runtime import Stage, ship

SHARD_BYTES = 1 << 20
PIECE_WORDS = 20_000

OUT = "id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, spans string"
WORD = np.zeros(256, bool)
WORD[48:58] = WORD[97:123] = WORD[128:] = True
_FOLD = np.full(256, 32, np.uint8)
_FOLD[WORD] = np.arange(256, dtype=np.uint8)[WORD]
_FOLD[65:91] = np.arange(97, 123)
FOLD = _FOLD.tobytes()


def normal(raw: bytes) -> list[bytes]:
    return raw.translate(FOLD).split()


def patterns(items: list[tuple[str, bytes]], size: int) -> dict[str, tuple[int, list[str]]]:
    """Window text -> (its words, items that have it)."""
    out: dict[str, tuple[int, list[str]]] = {}
    for item, raw in items:
        words = normal(raw)
        if not words:
            continue
        k = min(size, len(words))
        for i in range(len(words) - k + 1):
            key = " " + b" ".join(words[i : i + k]).decode("latin-1") + " "
            n, who = out.setdefault(key, (k, []))
            if item not in who[-1:]:
                who.append(item)
    return out


def automaton(items: list[tuple[str, bytes]], size: int) -> ahocorasick.Automaton | None:
    a = ahocorasick.Automaton()
    for key, value in patterns(items, size).items():
        a.add_word(key, value)
    if not len(a):
        return None
    a.make_automaton()
    return a


def scan(a: ahocorasick.Automaton, line: str, hit: np.ndarray, items: set[str], cache: list) -> None:
    """Mark words of a normalised line that lie in an occurrence of a pattern."""
    for end, (k, who) in a.iter(line):
        if not cache:
            cache.append(np.flatnonzero(np.frombuffer(line.encode("latin-1"), np.uint8) == 32))
        last = int(np.searchsorted(cache[0], end))
        hit[last - k : last] = True
        items.update(who)


def original_spans(raw: np.ndarray, hit: np.ndarray) -> str:
    """Code-point ranges of the original text that the marked words run over, as from:to pairs."""
    folded = _FOLD[raw] != 32
    start = np.flatnonzero(folded & np.concatenate(([True], ~folded[:-1])))
    end = np.flatnonzero(folded & np.concatenate((~folded[1:], [True]))) + 1
    point = np.concatenate(([0], np.cumsum((raw & 0xC0) != 0x80)))
    edge = np.flatnonzero(np.diff(np.concatenate(([0], hit.astype(np.int8), [0]))))
    return ",".join(f"{point[start[a]]}:{point[end[b - 1]]}" for a, b in edge.reshape(-1, 2))


def _pieces(size: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    schema = pa.schema([("item", pa.string()), ("words", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def rows() -> Iterator[tuple]:
            for b in batches:
                for item, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    words = normal(raw.encode())
                    for i in range(0, max(1, len(words) - size + 1), PIECE_WORDS):
                        if words:
                            yield item, b" ".join(words[i : i + PIECE_WORDS + size - 1])

        yield from to_batches(rows(), schema)

    return run


class Benchmark:
    """The items' words, staged, and the number of shards they take."""

    def __init__(self, spark: SparkSession, benchmark: DataFrame, size: int, shard_bytes: int) -> None:
        rows = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("item"), F.col("text").cast("string").alias("text")).where("text is not null")
        self.spark, self.stage = spark, Stage(spark, rows.mapInArrow(_pieces(size), "item string, words binary"), "dec-bench")
        total = self.stage.df.agg(F.coalesce(F.sum(F.octet_length("words")), F.lit(0))).first()[0]
        self.shards = int(total // shard_bytes) + 1

    def send(self, shard: int) -> Broadcast:
        """One shard as a broadcast list of (item, words): about shard_bytes."""
        part = self.stage.df.where(F.pmod(F.xxhash64("item", "words"), F.lit(self.shards)) == shard).orderBy("item", "words").toArrow()
        return self.spark.sparkContext.broadcast(list(zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True)))


_built: dict[tuple[str, int], ahocorasick.Automaton | None] = {}


def _automaton_of(sent: Broadcast, name: str, size: int) -> ahocorasick.Automaton | None:
    """The shard's automaton; a worker keeps the last one it built."""
    if (name, size) not in _built:
        _built.clear()
        _built[name, size] = automaton(sent.value, size)
    return _built[name, size]


def find_hits(raw: list[bytes], a: ahocorasick.Automaton | None) -> list[tuple[int, np.ndarray | None, set[str]]]:
    """Words, hit words and occurring items of each text.

    A text is held as one line with a space on either side of each word, not as a list of its words.
    """
    out = []
    for x in raw:
        line = b" ".join([b"", *normal(x), b""]).decode("latin-1")
        n = line.count(" ") - 1
        hit, items = np.zeros(n, bool), set()
        if a is not None and n:
            scan(a, line, hit, items, [])
        out.append((n, hit if items else None, items))
    return out


def tainted(n_words: int, n_hit: int) -> bool:
    return n_hit > 0 and 20 * n_hit >= n_words


def _raw(texts: pa.Array) -> list[bytes]:
    buf, offs = binary_parts(texts)
    return [buf[a:b].tobytes() for a, b in zip(offs[:-1], offs[1:], strict=True)]


def _verdict(key: int | None, text: bytes, n: int, hit: np.ndarray | None, items: set[str]) -> tuple:
    k = 0 if hit is None else int(hit.sum())
    return key, n, k, len(items), hashlib.sha256(",".join(sorted(items)).encode()).hexdigest(), tainted(n, k), original_spans(np.frombuffer(text, np.uint8), hit) if k else ""


def _hits_of_shard(docs: DataFrame, bench: Benchmark, shard: int, size: int) -> Stage:
    """(row, hit, items) of the rows that the shard's patterns occur in; docs is (row, text)."""
    sent = bench.send(shard)
    name, schema = uuid.uuid4().hex, pa.schema([("row", pa.int64()), ("hit", pa.binary()), ("items", pa.list_(pa.string()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = _automaton_of(sent, name, size)
        for b in batches:
            found = [(row, squeeze(np.packbits(hit)), sorted(items)) for row, (_, hit, items) in zip(b.column(0).to_pylist(), find_hits(_raw(b.column(1)), a), strict=True) if hit is not None]
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*found, strict=True), schema, strict=True)], schema=schema)

    out = Stage(bench.spark, docs.mapInArrow(run, "row long, hit binary, items array<string>"), "dec-hits")
    sent.destroy()
    return out


def _by_shards(spark: SparkSession, docs: DataFrame, bench: Benchmark, text_col: str, size: int) -> tuple[str, Stage, DataFrame]:
    """Documents staged with a row number, its name, and all shards' hits per row (one entry per shard at most)."""
    row = f"row_{uuid.uuid4().hex}"
    base = Stage(spark, docs.withColumn(row, F.monotonically_increasing_id()), "dec-docs")
    texts = base.df.select(F.col(row).alias("row"), F.col(text_col).cast("string").alias("text"))
    hits = [_hits_of_shard(texts, bench, s, size).df for s in range(bench.shards)]
    every = reduce(DataFrame.unionByName, hits)
    return row, base, every.groupBy("row").agg(F.collect_list("hit").alias("hits"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))


def contamination(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 13, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """(id_col, n_words, n_hit, n_items, items_sha256, contaminated, spans), one row per row of docs."""
    ship(spark)
    bench = Benchmark(spark, benchmark, size, shard_bytes)
    schema, kind = arrow_schema(OUT), dict(docs.dtypes)[id_col]
    src = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    if bench.shards == 1:
        sent = bench.send(0)
        name = uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            a = _automaton_of(sent, name, size)

            def rows() -> Iterator[tuple]:
                for b in batches:
                    raw = _raw(b.column(1))
                    for key, text, found in zip(b.column(0).to_pylist(), raw, find_hits(raw, a), strict=True):
                        yield _verdict(key, text, *found)

            yield from to_batches(rows(), schema)

        found = src.mapInArrow(run, OUT)
    else:
        row, base, hits = _by_shards(spark, src, bench, "text", size)

        def unite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            def rows() -> Iterator[tuple]:
                for b in batches:
                    raw = _raw(b.column(1))
                    for key, text, parts, items in zip(b.column(0).to_pylist(), raw, b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True):
                        n = len(normal(text))
                        hit = reduce(np.logical_or, (np.unpackbits(expand(p), count=n).astype(bool) for p in parts)) if parts else None
                        yield _verdict(key, text, n, hit, set(items or ()))

            yield from to_batches(rows(), schema)

        found = base.df.join(hits, base.df[row] == hits["row"], "left").select("id", "text", "hits", "items").mapInArrow(unite, OUT)
    return found.select(F.col("id").cast(kind).alias(id_col), "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "spans")


def keep_clean(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 13, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """Rows of docs that are not contaminated, all columns untouched."""
    ship(spark)
    bench = Benchmark(spark, benchmark, size, shard_bytes)
    if bench.shards == 1:
        sent = bench.send(0)
        name = uuid.uuid4().hex

        def make() -> Callable[[pa.Array, pa.Array], np.ndarray]:
            a = _automaton_of(sent, name, size)
            return lambda _, texts: np.array([not tainted(n, 0 if hit is None else int(hit.sum())) for n, hit, _ in find_hits(_raw(texts.cast(pa.string())), a)], bool)

        return keep_rows(docs, id_col, text_col, make)
    row, base, hits = _by_shards(spark, docs, bench, text_col, size)

    def bad(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            gone = []
            for r, text, parts in zip(b.column(0).to_pylist(), _raw(b.column(1)), b.column(2).to_pylist(), strict=True):
                n = len(normal(text))
                if tainted(n, int(reduce(np.logical_or, (np.unpackbits(expand(p), count=n).astype(bool) for p in parts)).sum())):
                    gone.append(r)
            yield pa.RecordBatch.from_arrays([pa.array(gone, pa.int64())], names=["bad"])

    texts = base.df.select(F.col(row), F.col(text_col).cast("string").alias("text"))
    gone = texts.join(hits, texts[row] == hits["row"]).select("row", "text", "hits").mapInArrow(bad, "bad long")
    return base.df.join(gone, base.df[row] == gone["bad"], "left_anti").select(*docs.columns)


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = spark.read.parquet
    return contamination(spark, read(f"{sf_dir}/documents.parquet").select("doc_id", "text"), read(f"{sf_dir}/benchmark.parquet")).drop("spans")


SQL = r"""
WITH f AS (SELECT 'ABCDEFGHIJKLMNOPQRSTUVWXYZ' AS u, 'abcdefghijklmnopqrstuvwxyz' AS l),
d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), u, l), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents, f),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), u, l), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark, f),
p AS (SELECT DISTINCT item_id, k, array_to_string(ws[i:i+k-1], ' ') AS w FROM (SELECT item_id, ws, least(13, len(ws)) AS k, unnest(range(1, len(ws) - least(13, len(ws)) + 2)) AS i FROM b WHERE len(ws) > 0)),
w AS (SELECT doc_id, k, i, array_to_string(ws[i:i+k-1], ' ') AS w FROM (SELECT doc_id, ws, k, unnest(range(1, len(ws) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM p))),
m AS (SELECT doc_id, w.k, i, item_id FROM w JOIN p ON p.w = w.w AND p.k = w.k),
h AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS x FROM m) GROUP BY 1),
t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item FROM m) GROUP BY 1)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(items, '')) AS items_sha256,
  (coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws)) AS contaminated
FROM d LEFT JOIN h ON h.doc_id = d.doc_id LEFT JOIN t ON t.doc_id = d.doc_id
"""
