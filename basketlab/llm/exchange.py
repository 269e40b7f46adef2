"""Blocks of documents and a hash exchange between them.

Many corpus operators ask, for each hashed string of a document, something about its occurrences in all
documents. Rows of one string each are slow and large, so documents travel as blocks: a row holds the ids
and the compressed texts of some megabytes. For each range of the hash space a block sends one row with
the distinct hashes it holds there (5 bytes each, the range supplies the leading bits, where a clash only
adds work or candidates; whole hashes where counts are summed); a reducer sees a whole range and answers each block in the order it asked; the answers meet their block again by its number.

Skew: a string that fills a third of the corpus is one entry per block. A range holds about RANGE_KEYS
entries however large the corpus is, since the number of ranges follows the number of bytes.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.textkit import U64, binary_parts, slices
from basketlab.runtime import Stage, ship

BLOCK_BYTES = 4 << 20
BLOCK_DOCS = 20_000
RANGE_KEYS = 1 << 20
BLOCK_SCHEMA = "block long, n_bytes long, ids binary, lens binary, data binary"
_BLOCK_ARROW = pa.schema([("block", pa.int64()), ("n_bytes", pa.int64()), ("ids", pa.binary()), ("lens", pa.binary()), ("data", pa.binary())])


def squeeze(a: np.ndarray | bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(a if isinstance(a, bytes) else a.tobytes())


def expand(b: bytes, dtype: type = np.uint8) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(b), dtype)


def pack40(h: np.ndarray) -> bytes:
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]).tobytes()


def unpack40(b: bytes) -> np.ndarray:
    raw = np.frombuffer(b, np.uint8).reshape(-1, 5)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :5] = raw
    return out.view("<u8").ravel()


def planes(a: np.ndarray) -> bytes:
    """Byte planes: first bytes together, then second ones, so that the zeros of small numbers cost nothing."""
    return squeeze(np.ascontiguousarray(a.view(np.uint8).reshape(len(a), a.itemsize).T))


def unplanes(b: bytes, dtype: type) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    return np.ascontiguousarray(expand(b).reshape(size, -1).T).view(dtype).ravel()


def pack64(ascending: np.ndarray) -> bytes:
    """Whole hashes as steps from one to the next: five bytes of a step as they are, the nearly empty rest as planes."""
    raw = np.diff(ascending, prepend=U64(0)).astype("<u8").view(np.uint8).reshape(-1, 8)
    return len(raw).to_bytes(4, "little") + raw[:, :5].tobytes() + squeeze(np.ascontiguousarray(raw[:, 5:].T))


def unpack64(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:4], "little")
    raw = np.zeros((n, 8), np.uint8)
    raw[:, :5] = np.frombuffer(b, np.uint8, 5 * n, 4).reshape(n, 5)
    raw[:, 5:] = expand(b[4 + 5 * n :]).reshape(3, n).T
    return np.cumsum(raw.view("<u8").ravel(), dtype=U64)


def _make_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part, k = TaskContext.get().partitionId(), 0
    ids: list[np.ndarray] = []
    lens: list[np.ndarray] = []
    data: list[bytes] = []

    def flush() -> pa.RecordBatch:
        nonlocal k
        raw = b"".join(data)
        row = [[(part << 32) + k], [len(raw)], [np.concatenate(ids).tobytes()], [np.concatenate(lens).tobytes()], [squeeze(raw)]]
        ids.clear(), lens.clear(), data.clear()
        k += 1
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(row, _BLOCK_ARROW, strict=True)], schema=_BLOCK_ARROW)

    for batch in batches:
        key = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
        buf, offs = binary_parts(batch.column(1))
        for i, j in slices(buf, offs, BLOCK_BYTES // 4):
            for a in range(i, j, BLOCK_DOCS):
                b = min(j, a + BLOCK_DOCS)
                ids.append(key[a:b])
                lens.append(np.diff(offs[a : b + 1]))
                data.append(buf[offs[a] : offs[b]].tobytes())
                if sum(map(len, data)) >= BLOCK_BYTES or sum(map(len, ids)) >= BLOCK_DOCS:
                    yield flush()
    if ids:
        yield flush()


def make_blocks(spark: SparkSession, docs: DataFrame, id_col: str, text_col: str, label: str) -> Stage:
    """Write documents with an id as blocks; empty and null texts are kept as empty."""
    ship(spark)
    src = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return Stage(spark, src.mapInArrow(_make_blocks, BLOCK_SCHEMA), label, arrow_rows=512)


class Block:
    def __init__(self, row: dict) -> None:
        self.number = row["block"]
        self.ids = np.frombuffer(row["ids"], np.int64)
        lens = np.frombuffer(row["lens"], np.int64)
        self.offs = np.concatenate(([0], np.cumsum(lens))).astype(np.int64)
        self.buf = expand(row["data"])

    def pieces(self, most: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        for i, j in slices(self.buf, self.offs, most):
            yield i, j, self.buf[self.offs[i] : self.offs[j]], self.offs[i : j + 1] - self.offs[i]


def n_ranges(blocks: DataFrame, keys_per_byte: float) -> int:
    total = blocks.agg(F.coalesce(F.sum("n_bytes"), F.lit(0))).first()[0]
    return max(1, int(total * keys_per_byte / RANGE_KEYS) + 1)


def split_ranges(sorted_hashes: np.ndarray, ranges: int) -> Iterator[tuple[int, int, int]]:
    """(range, from, to) of ascending hashes, empty ranges left out."""
    if not len(sorted_hashes):
        return
    r = ((sorted_hashes >> U64(32)) * U64(ranges)) >> U64(32)
    cut = np.flatnonzero(np.diff(r)) + 1
    for a, b in zip(np.concatenate(([0], cut)), np.concatenate((cut, [len(r)])), strict=True):
        yield int(r[a]), int(a), int(b)


ASK_SCHEMA = "rng int, block long, keys binary, extra binary"
TELL_SCHEMA = "block long, rng int, told binary"


def rows_of(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        names = b.schema.names
        cols = [b.column(i) for i in range(b.num_columns)]
        for i in range(b.num_rows):
            yield {n: c[i].as_py() for n, c in zip(names, cols, strict=True)}


def to_batches(rows: Iterator[tuple], schema: pa.Schema, most_rows: int = 2000, most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    held: list[tuple] = []
    size = 0
    for r in rows:
        held.append(r)
        size += sum(len(x) if isinstance(x, bytes | str) else 16 for x in r)
        if len(held) >= most_rows or size >= most_bytes:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*held, strict=True), schema, strict=True)], schema=schema)


_TYPES = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary(), "string": pa.string(), "boolean": pa.bool_(), "double": pa.float64()}


def arrow_schema(ddl: str) -> pa.Schema:
    return pa.schema([(n, _TYPES[t]) for n, t in (x.split() for x in ddl.split(", "))])


def ask(blocks: DataFrame, fn: Callable[[Block], Iterator[tuple]]) -> DataFrame:
    """fn gives (rng, keys, extra) of a block."""
    schema = arrow_schema(ASK_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from to_batches(((r, row["block"], k, e) for row in rows_of(batches) for r, k, e in fn(Block(row))), schema)

    return blocks.mapInArrow(run, ASK_SCHEMA)


def reduce_ranges(asked: DataFrame, fn: Callable[[list[dict]], list[bytes]]) -> DataFrame:
    """fn sees all rows of a range and answers each."""
    schema = arrow_schema(TELL_SCHEMA)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def answers() -> Iterator[tuple]:
            for rng, rows in groupby(rows_of(batches), key=lambda r: r["rng"]):
                held = list(rows)
                for r, told in zip(held, fn(held), strict=True):
                    yield r["block"], rng, told

        yield from to_batches(answers(), schema)

    return asked.repartition("rng").sortWithinPartitions("rng", "block").mapInArrow(run, TELL_SCHEMA)


def rejoin(blocks: DataFrame, told: dict[str, DataFrame], fn: Callable[[Block, dict[str, list[bytes]]], Iterator[tuple]], schema: str) -> DataFrame:
    """fn sees a block with the answers it got under each name, ordered by range."""
    none = F.lit(None).cast("binary")
    names = list(told)
    both = blocks.select("block", F.lit(len(names)).alias("kind"), F.lit(0).alias("rng"), "ids", "lens", "data")
    for k, n in enumerate(names):
        both = both.unionByName(told[n].select("block", F.lit(k).alias("kind"), "rng", none.alias("ids"), none.alias("lens"), F.col("told").alias("data")))
    out_schema = arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out() -> Iterator[tuple]:
            got: dict[str, list[bytes]] = {n: [] for n in names}
            for row in rows_of(batches):
                if row["kind"] < len(names):
                    got[names[row["kind"]]].append(row["data"])
                else:
                    yield from fn(Block(row), got)
                    got = {n: [] for n in names}

        yield from to_batches(out(), out_schema)

    return both.repartition("block").sortWithinPartitions("block", "kind", "rng").mapInArrow(run, schema)


def grouped(df: DataFrame, keys: list[str], order: list[str], fn: Callable[[Iterator[dict]], Iterator[tuple]], schema: str) -> DataFrame:
    """Stream each group of bounded size through fn, rows in the given order."""
    out_schema = arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out() -> Iterator[tuple]:
            for _, rows in groupby(rows_of(batches), key=lambda r: tuple(r[k] for k in keys)):
                yield from fn(rows)

        yield from to_batches(out(), out_schema)

    return df.repartition(*keys).sortWithinPartitions(*keys, *order).mapInArrow(run, schema)


def keep_rows(docs: DataFrame, id_col: str, text_col: str, fn: Callable[[], Callable[[pa.Array, pa.Array], np.ndarray]]) -> DataFrame:
    """Rows of docs, all columns untouched, for which the predicate (made once per task) holds."""
    cols = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        holds = fn()
        for b in batches:
            yield b.filter(pa.array(holds(b.column(cols.index(id_col)), b.column(cols.index(text_col)))))

    return docs.mapInArrow(run, docs.schema)
