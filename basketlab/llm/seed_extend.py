"""Substring dedup by seed and extend over words.

A window is `size` consecutive words of one document. Words covered by a window whose word sequence also
starts in a document with a smaller id are removed; windows are judged on the input.

Seeds are winnowed anchors: of the `seed`-word grams of a window the one with the smallest hash. Equal
windows have equal anchors, so an anchor that occurs once in the corpus settles every window it stands
for. Occurrences of the other anchors are joined over all documents on the anchor, each with its
surroundings: the run of windows that extends it word by word to the left and to the right as far as it is
the anchor. At the join an occurrence is extended both ways as long as the next window equals one of
an earlier document at the same anchor. Extensions that touch or overlap merge to maximal repeats, all of at
least `size` words, whose word ranges the operator returns.

No pair of documents is listed: the windows at one anchor are sorted, and each finds the smallest id among
its equals. Within a block, occurrences with the same surroundings travel once, so an anchor or passage that
fills the corpus is one entry per block of documents. Two windows are equal where 64 bits of theirs and 40 bits
of their anchor's name agree within one range of anchors.

Defined cases: null and empty texts have no words; a null id is never a source and loses nothing; rows
that repeat an id are each judged against smaller ids only; an empty table gives no rows; columns beyond
id and text are not read; a text of fewer than `size` words loses nothing.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import ASK_SCHEMA, Block, arrow_schema, ask, expand, make_blocks, n_ranges, pack40, reduce_ranges, rejoin, split_ranges, squeeze, to_batches, unpack40
from basketlab.llm.textkit import U64, Words, binary_parts, expand_runs, mix, slices, smear, window_ok, windows, winnowed
from basketlab.runtime import Stage, release, ship

OUT = "id long, n_words long, n_removed long, kept_sha256 string, repeats string"


def bits(flags: np.ndarray) -> bytes:
    return squeeze(np.packbits(flags))


def unbits(parts: list[bytes], n: int) -> np.ndarray:
    """Answers of all ranges in order; each is padded to whole bytes, so lengths go with them."""
    out = np.zeros(n, bool)
    at = 0
    for p in parts:
        raw = expand(p)
        m = int(raw[:4].view("<u4")[0])
        out[at : at + m] = np.unpackbits(raw[4:], count=m).astype(bool)
        at += m
    return out


def sized_bits(flags: np.ndarray) -> bytes:
    return squeeze(np.array([len(flags)], "<u4").tobytes() + np.packbits(flags).tobytes())


def answer_repeated(rows: list[dict]) -> list[bytes]:
    """Whether each key occurs more than once over all blocks; extra flags those that repeat in their own block."""
    keys = [unpack40(r["keys"]) for r in rows]
    again = np.concatenate([np.unpackbits(expand(r["extra"]), count=len(k)) for r, k in zip(rows, keys, strict=True)])
    _, inverse = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(inverse, 1 + again)[inverse] > 1
    return [sized_bits(x) for x in np.split(total, np.cumsum([len(k) for k in keys])[:-1])]


class Runs:
    """Occurrences of anchors, each as the run of windows around it: anchors and ids per run, names per window."""

    def __init__(self, anchor: np.ndarray, length: np.ndarray, ids: np.ndarray, names: np.ndarray) -> None:
        self.anchor, self.length, self.ids, self.names = anchor, length, ids, names

    def dump(self) -> bytes:
        base = int(self.ids.min())
        delta = self.ids - base
        small = delta.max() < 1 << 32
        head = np.array([len(self.ids), base, small], np.int64).tobytes()
        packed = squeeze(head + self.length.astype(np.uint32).tobytes() + (delta.astype(np.uint32) if small else delta).tobytes())
        return len(packed).to_bytes(4, "little") + packed + self.names.tobytes()

    @staticmethod
    def load(keys: bytes, extra: bytes) -> Runs:
        anchor = unpack40(keys)
        size = int.from_bytes(extra[:4], "little")
        head = expand(extra[4 : 4 + size])
        n, base, small = head[:24].view(np.int64).tolist()
        length = head[24 : 24 + 4 * n].view(np.uint32).astype(np.int64)
        delta = head[24 + 4 * n :].view(np.uint32 if small else np.int64).astype(np.int64)
        return Runs(anchor, length, base + delta, np.frombuffer(extra[4 + size :], U64))


def earlier_windows(runs: list[Runs]) -> list[np.ndarray]:
    """For the windows of each part, whether an equal one at the same anchor has a smaller id."""
    names = np.concatenate([r.names for r in runs])
    length = np.concatenate([r.length for r in runs])
    anchor = np.repeat(np.concatenate([r.anchor for r in runs]), length)
    ids = np.repeat(np.concatenate([r.ids for r in runs]), length)
    order = np.lexsort((names, anchor))
    a, w = anchor[order], names[order]
    first = np.flatnonzero(np.concatenate(([True], (a[1:] != a[:-1]) | (w[1:] != w[:-1])))) if len(a) else np.zeros(0, np.int64)
    flag = np.zeros(len(names), bool)
    if len(a):
        low = np.repeat(np.minimum.reduceat(ids[order], first), np.diff(np.append(first, len(a))))
        flag[order] = low < ids[order]
    return np.split(flag, np.cumsum([len(r.names) for r in runs])[:-1])


def answer_extended(rows: list[dict]) -> list[bytes]:
    return [sized_bits(x) for x in earlier_windows([Runs.load(r["keys"], r["extra"]) for r in rows])]


class Piece:
    """One slice: words, valid windows and the anchor each stands for."""

    def __init__(self, buf: np.ndarray, offs: np.ndarray, size: int, seed: int) -> None:
        self.words = Words(buf, offs)
        n = len(self.words)
        self.at = np.flatnonzero(window_ok(self.words.at, n, size))
        g = windows(self.words.hash, seed)
        low, self.chosen = winnowed(g, size - seed + 1)
        self.anchor = low[self.at]
        self.size = size

    def names(self) -> np.ndarray:
        return windows(self.words.hash, self.size)[self.at]

    def anchor_places(self) -> np.ndarray:
        return self.chosen


def take_runs(runs: Runs, which: np.ndarray) -> np.ndarray:
    """The windows of some runs, run after run."""
    start = np.cumsum(runs.length) - runs.length
    return runs.names[expand_runs(start[which], start[which] + runs.length[which])]


def distinct_runs(runs: Runs) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The first of each set of equal runs, which of them every run equals, and the smallest id of each.

    Runs are grouped by a hash and then compared with the first of their group window by window.
    """
    start = np.cumsum(runs.length) - runs.length
    owner = np.repeat(np.arange(len(start)), runs.length)
    nth = np.arange(len(runs.names)) - start[owner]
    sign = np.add.reduceat(mix(runs.names + mix(nth.astype(U64))), start) ^ mix(runs.anchor)
    _, first, inverse = np.unique(sign, return_index=True, return_inverse=True)
    rep = first[inverse]
    same = (runs.length[rep] == runs.length) & (runs.anchor[rep] == runs.anchor)
    there = np.minimum(start[rep][owner] + nth, len(runs.names) - 1)
    same &= np.logical_and.reduceat(runs.names[there] == runs.names, start)
    rep = np.where(same, rep, np.arange(len(rep)))
    pick, which = np.unique(rep, return_inverse=True)
    low = np.full(len(pick), np.iinfo(np.int64).max)
    np.minimum.at(low, which, runs.ids)
    return pick, which, low


def by_anchor(runs: Runs, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct runs by ascending anchor, and where the windows of each begin."""
    order = pick[np.argsort(runs.anchor[pick], kind="stable")]
    return order, np.concatenate(([0], np.cumsum(runs.length[order])))


def dedup_spans(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 13, seed: int = 7) -> DataFrame:
    """(id_col, n_words, n_removed, kept_sha256, repeats), one row per row of docs; repeats: word ranges from:to of the maximal repeats removed."""
    ship(spark)
    blocks = make_blocks(spark, docs, id_col, text_col, "seed-blocks")
    ranges = n_ranges(blocks.df, 0.05)

    def pieces(block: Block) -> list[tuple[np.ndarray, Piece]]:
        return [(block.ids[i:j], Piece(buf, offs, size, seed)) for i, j, buf, offs in block.pieces()]

    def anchors(block: Block) -> Iterator[tuple]:
        seen = [p.anchor_places() for _, p in pieces(block)]
        keys, n = np.unique(np.concatenate(seen or [np.zeros(0, U64)]), return_counts=True)
        for r, a, b in split_ranges(keys, ranges):
            yield r, pack40(keys[a:b]), bits(n[a:b] > 1)

    again = Stage(spark, reduce_ranges(ask(blocks.df, anchors), answer_repeated), "seed-anchors", arrow_rows=16)
    release(spark)

    def occurrences(block: Block, got: dict[str, list[bytes]]) -> tuple[list, np.ndarray, np.ndarray, np.ndarray, Runs]:
        """Pieces; piece, place and run of every window with a shared anchor; and the runs."""
        ps = pieces(block)
        keys = np.unique(np.concatenate([p.anchor_places() for _, p in ps] or [np.zeros(0, U64)]))
        shared = unbits(got["again"], len(keys))
        cols: list[list[np.ndarray]] = [[], [], [], [], []]
        for k, (ids, p) in enumerate(ps):
            if not len(p.at):
                continue
            hot = np.flatnonzero(shared[np.searchsorted(keys, p.anchor)])
            doc = np.searchsorted(p.words.at, p.at[hot], "right") - 1
            for c, x in zip(cols, (np.full(len(hot), k), p.at[hot], p.anchor[hot], p.names()[hot], ids[doc]), strict=True):
                c.append(x)
        kinds = (np.int64, np.int64, U64, U64, np.int64)
        piece, place, anchor, names, ids = (np.concatenate(c) if c else np.zeros(0, t) for c, t in zip(cols, kinds, strict=True))
        n = len(piece)
        # the next window extends a run by a word to the right; between documents places are not consecutive
        new = np.ones(n, bool)
        new[1:] = (piece[1:] != piece[:-1]) | (place[1:] != place[:-1] + 1) | (anchor[1:] != anchor[:-1])
        start = np.flatnonzero(new)
        return ps, piece, place, np.cumsum(new) - 1, Runs(anchor[start], np.diff(np.append(start, n)), ids[start], names)

    wide = n_ranges(blocks.df, 0.05)

    def extended(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        *_, runs = occurrences(block, got)
        if not len(runs.ids):
            return
        pick, _, low = distinct_runs(runs)
        order, _ = by_anchor(runs, pick)
        for r, a, b in split_ranges(runs.anchor[order], wide):
            mine = order[a:b]
            part = Runs(runs.anchor[mine], runs.length[mine], low[np.searchsorted(pick, mine)], take_runs(runs, mine))
            yield r, block.number, pack40(part.anchor), part.dump()

    asked = rejoin(blocks.df, {"again": again.df}, extended, ASK_SCHEMA)
    earlier = Stage(spark, reduce_ranges(asked, answer_extended), "seed-windows", arrow_rows=16)
    del asked
    release(spark)

    def removed(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        ps, piece, place, run, runs = occurrences(block, got)
        flag = np.zeros(len(piece), bool)
        if len(piece):
            pick, which, low = distinct_runs(runs)
            order, at = by_anchor(runs, pick)
            told = unbits(got["earlier"], int(runs.length[pick].sum()))
            # where the answer to each distinct run begins
            begin = np.zeros(len(pick), np.int64)
            begin[np.searchsorted(pick, order)] = at[:-1]
            start = np.cumsum(runs.length) - runs.length
            flag = told[begin[which[run]] + np.arange(len(piece)) - start[run]] | (runs.ids > low[which])[run]
        for k, (own, p) in enumerate(ps):
            starts = np.zeros(len(p.words), bool)
            starts[place[(piece == k) & flag]] = True
            yield from cut(own, p.words, smear(starts, size, len(p.words)))

    final = rejoin(blocks.df, {"again": again.df, "earlier": earlier.df}, removed, OUT)
    kind = dict(docs.dtypes)[id_col]
    out = final.select(F.col("id").cast(kind).alias(id_col), "n_words", "n_removed", "kept_sha256", "repeats")
    lone = docs.where(F.col(id_col).isNull()).select(F.col(text_col).cast("string")).mapInArrow(_untouched, OUT)
    out = out.unionByName(lone.select(F.col("id").cast(kind).alias(id_col), "n_words", "n_removed", "kept_sha256", "repeats"))
    result = Stage(spark, out, "seed-result", arrow_rows=16)
    del final, out
    for s in (blocks, again, earlier):
        s.drop()
    release(spark)
    return result.df


def cut(ids: np.ndarray, words: Words, gone: np.ndarray) -> Iterator[tuple]:
    """Digest rows of a slice."""
    for d in range(len(words.at) - 1):
        a, b = int(words.at[d]), int(words.at[d + 1])
        text = words.buf[words.start[a] : words.end[b - 1]].tobytes().split() if b > a else []
        lost = gone[a:b]
        n = int(lost.sum())
        if n:
            text = [w for w, x in zip(text, lost.tolist(), strict=True) if not x]
        edge = np.flatnonzero(np.diff(np.concatenate(([0], lost.astype(np.int8), [0])))).tolist() if n else []
        spans = ",".join(f"{x}:{y}" for x, y in zip(edge[::2], edge[1::2], strict=True))
        yield (int(ids[d]) if ids is not None else None), b - a, n, hashlib.sha256(b" ".join(text)).hexdigest(), spans


def _untouched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = arrow_schema(OUT)
    for b in batches:
        buf, offs = binary_parts(b.column(0))
        for i, j in slices(buf, offs):
            w = Words(buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i])
            yield from to_batches(cut(None, w, np.zeros(len(w), bool)), schema)


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_spans(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).drop("repeats")


SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
w AS (SELECT doc_id, i, hash(array_to_string(ws[i:i+12], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS i FROM d)),
hit AS (SELECT doc_id, i FROM (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY h) AS low FROM w) WHERE low < doc_id),
gone AS (SELECT DISTINCT doc_id, i + unnest(range(0, 13)) AS p FROM hit),
g AS (SELECT doc_id, list(p) AS ps FROM gone GROUP BY 1)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(len(ps), 0)::BIGINT AS n_removed,
  sha256(coalesce(CASE WHEN ps IS NULL THEN array_to_string(ws, ' ')
    ELSE array_to_string(list_transform(list_filter(range(1, len(ws) + 1), lambda k: NOT list_contains(ps, k)), lambda k: ws[k]), ' ') END, '')) AS kept_sha256
FROM d LEFT JOIN g ON g.doc_id = d.doc_id
"""
