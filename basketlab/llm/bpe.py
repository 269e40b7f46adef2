"""Byte-level BPE encoding and decoding.

A text is split by the vocabulary's pattern; each piece starts as its bytes in a doubly linked list of
symbols, and a priority queue of (merge rank, place) joins the best pair again and again. Entries whose
symbols have changed since they were pushed are stale and skipped. Decoding concatenates the vocabulary's
strings. Pieces seen lately are kept in two bounded generations of a cache.

The vocabulary file is read once on the driver and broadcast (its size is checked). Defined cases: null
and empty texts have no tokens; a null id is kept; repeated rows each give a row; an empty table gives no
rows; columns beyond id and text are not read.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import arrow_schema, to_batches
from basketlab.runtime import ship

OUT = "id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
MOST_VOCABULARY_BYTES = 64 << 20
CACHE = 120_000
# fixed values: the pattern that this vocabulary was made with
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"


def byte_letters() -> dict[int, str]:
    """The printable letter that stands for each byte in the vocabulary file."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class Vocabulary:
    def __init__(self, spec: bytes) -> None:
        data = json.loads(spec)
        model = data["model"]
        letter = byte_letters()
        byte = {c: b for b, c in letter.items()}
        ids = model["vocab"]
        self.strings = [b""] * (max([*ids.values(), *(t["id"] for t in data["added_tokens"])]) + 1)
        for token, i in ids.items():
            self.strings[i] = bytes(byte[c] for c in token) if all(c in byte for c in token) else token.encode()
        self.special = {t["content"]: t["id"] for t in data["added_tokens"]}
        for text, i in self.special.items():
            self.strings[i] = text.encode()
        self.first = [ids[letter[b]] for b in range(256)]
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.merge.setdefault((ids[a], ids[b]), (rank, ids[a + b]))
        self.split = regex.compile(SPLIT)
        self.apart = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        self.names = [str(i) for i in range(len(self.strings))]
        self.young: dict[str, tuple[int, ...]] = {}
        self.old: dict[str, tuple[int, ...]] = {}

    def join(self, raw: bytes) -> tuple[int, ...]:
        """Ids of one piece."""
        symbol = [self.first[b] for b in raw]
        n, merge = len(symbol), self.merge
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        queue = []
        for i in range(n - 1):
            m = merge.get((symbol[i], symbol[i + 1]))
            if m:
                queue.append((m[0], i, m[1]))
        heapq.heapify(queue)
        while queue:
            rank, i, new = heapq.heappop(queue)
            j = after[i]
            if symbol[i] < 0 or j >= n:
                continue
            m = merge.get((symbol[i], symbol[j]))
            if m is None or m[0] != rank:
                continue
            symbol[i], symbol[j] = new, -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                m = merge.get((new, symbol[k]))
                if m:
                    heapq.heappush(queue, (m[0], i, m[1]))
            h = before[i]
            if h >= 0:
                m = merge.get((symbol[h], new))
                if m:
                    heapq.heappush(queue, (m[0], h, m[1]))
        return tuple(s for s in symbol if s >= 0)

    def piece(self, text: str) -> tuple[int, ...]:
        got = self.old.get(text) or self.join(text.encode())
        if len(text) < 64:
            if len(self.young) >= CACHE:
                self.old, self.young = self.young, {}
            self.young[text] = got
        return got

    def plain(self, text: str) -> list[int]:
        young, piece = self.young.get, self.piece
        return list(chain.from_iterable([young(p) or piece(p) for p in self.split.findall(text)]))

    def encode(self, text: str) -> list[int]:
        if self.apart is None or not any(t in text for t in self.special):
            return self.plain(text)
        out: list[int] = []
        for part in self.apart.split(text):
            out += [self.special[part]] if part in self.special else self.plain(part)
        return out

    def decode(self, ids: list[int]) -> str:
        s = self.strings
        return b"".join([s[i] for i in ids]).decode("utf-8", "replace")


def read_vocabulary(path: str) -> bytes:
    with open(path, "rb") as f:
        spec = f.read(MOST_VOCABULARY_BYTES + 1)
    if len(spec) > MOST_VOCABULARY_BYTES:
        raise ValueError("the vocabulary file is larger than a broadcast allows")
    return spec


def default_vocabulary() -> str:
    from basketlab import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


_kept: dict[bytes, Vocabulary] = {}


def _vocabulary(spec: bytes) -> Vocabulary:
    key = hashlib.sha256(spec).digest()
    if key not in _kept:
        _kept.clear()
        _kept[key] = Vocabulary(spec)
    return _kept[key]


def encode_ids(spark: SparkSession, docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, ids array<int>) of every text."""
    ship(spark)
    spec = spark.sparkContext.broadcast(read_vocabulary(path))
    kind = dict(docs.dtypes)[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = _vocabulary(spec.value)
        for b in batches:
            ids = [v.encode(t or "") for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["id", "ids"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, ids array<int>").select(F.col("id").cast(kind).alias(id_col), "ids")


def decode_ids(spark: SparkSession, tokens: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id_col, text) of every id list."""
    ship(spark)
    spec = spark.sparkContext.broadcast(read_vocabulary(path))
    kind = dict(tokens.dtypes)[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = _vocabulary(spec.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([v.decode(t or []) for t in b.column(1).to_pylist()], pa.string())], names=["id", "text"])

    return tokens.select(F.col(id_col).cast("long").alias("id"), F.col(ids_col).alias("ids")).mapInArrow(run, "id long, text string").select(F.col("id").cast(kind).alias(id_col), "text")


def token_digests(spark: SparkSession, docs: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_tokens, ids_sha256, decoded_sha256) of every text, encoded and decoded again."""
    ship(spark)
    spec = spark.sparkContext.broadcast(read_vocabulary(path or default_vocabulary()))
    kind = dict(docs.dtypes)[id_col]
    schema = arrow_schema(OUT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = _vocabulary(spec.value)
        names = v.names

        def rows() -> Iterator[tuple]:
            for b in batches:
                keys, texts = b.column(0).to_pylist(), b.column(1)
                for i, key in enumerate(keys):
                    ids = v.encode(texts[i].as_py() or "")
                    yield key, len(ids), hashlib.sha256(",".join([names[x] for x in ids]).encode()).hexdigest(), hashlib.sha256(v.decode(ids).encode()).hexdigest()

        yield from to_batches(rows(), schema)

    out = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, OUT)
    return out.select(F.col("id").cast(kind).alias(id_col), "n_tokens", "ids_sha256", "decoded_sha256")


def op9_bpe_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_digests(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
