"""Repeated-substring removal by a distributed difference-cover suffix sort.

Every byte covered by a `size`-byte string that starts at two or more places of the corpus is removed
(places in one document count; matches stay inside a document; strings are judged on the input).

Distribution: of the `seed`-byte grams of a `size`-byte string the one with the smallest hash is its
anchor, so equal strings have equal anchors. A first exchange tells which anchors occur again; suffixes
with other anchors repeat nowhere. An anchor that occurs HOT times or more (a short line that fills the
corpus, say) says little: its strings are counted themselves in a second exchange, those that occur once
leave, and the others are dealt by the anchor and a second one over longer grams. The remaining suffixes go
to ranges of that hash, as regions: the bytes from the first to the end of the last string that an anchor
occurrence stands for. Suffixes that share `size` bytes always meet in one range, and no range depends on
another, so each is sorted by itself:
the difference-cover algorithm sorts the suffixes at two of three residues by their first three symbols,
recurses on the names, sorts the rest by one symbol and a rank, and merges. Names past `size` bytes cannot
change the verdict, so the recursion ends there. Neighbours in suffix order are then compared over `size`
bytes. Equal regions collapse per block and per range before sorting, so a passage that fills the corpus
is sorted once per range.

Defined cases: null and empty texts have no bytes; a null id is judged like any other document; rows that
repeat an id are separate documents; texts shorter than `size` lose nothing; an empty table gives no rows;
columns beyond id and text are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketlab.llm.exchange import ASK_SCHEMA, Block, ask, expand, make_blocks, pack40, reduce_ranges, rejoin, split_ranges, squeeze, unpack40
from basketlab.llm.seed_extend import answer_repeated, bits, unbits
from basketlab.llm.textkit import U64, byte_windows, chosen_places, expand_runs, mix, sliding, smear, window_ok
from basketlab.runtime import Stage, release, ship

OUT = "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
RANGE_BYTES = 400_000
PIECE = 1 << 18
HOT = 64
RUNS = -1  # stands for a range where a block writes its kept runs


def _dense(keys: np.ndarray) -> tuple[np.ndarray, int]:
    """Ranks of equal keys from 1 on, in 32 bits: a range holds far fewer suffixes."""
    order = np.argsort(keys).astype(np.int32)
    srt = keys[order]
    step = np.ones(len(keys), bool)
    step[1:] = srt[1:] != srt[:-1]
    del srt
    rank = np.cumsum(step, dtype=np.int32)
    new = np.empty(len(keys), np.int32)
    new[order] = rank
    return new, int(rank[-1]) if len(rank) else 0


def _tuple_names(s: np.ndarray, at: np.ndarray, k: int, top: int) -> tuple[np.ndarray, int]:
    """Names of the k symbols from each place of `at`, in symbol order."""
    names, most = s[at].astype(np.uint64), top
    for j in range(1, k):
        if (most + 1) * (top + 1) >= 1 << 63:
            names, most = _dense(names)
            names = names.astype(np.uint64)
        names *= np.uint64(top + 1)
        names += s[at + j].astype(np.uint64)
        most = most * (top + 1) + top
    return _dense(names)


def _places_before(known: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """How many of the known keys, in suffix order, are below each asked key; ties among equal suffixes may be out of order."""
    order = np.argsort(np.concatenate([asked * 2, np.maximum.accumulate(known) * 2 + 1])).astype(np.int32)
    is_known = order >= len(asked)
    count = np.cumsum(is_known)
    out = np.empty(len(asked), np.int64)
    out[order[~is_known]] = count[~is_known]
    return out


def suffix_ranks(s: np.ndarray, top: int, depth: int) -> np.ndarray:
    """Rank of each suffix of s (symbols 1..top) by at least its first `depth` symbols.

    Difference cover {1, 2} modulo 3. Suffixes that agree on `depth` symbols stand together, in any order.
    """
    n = len(s)
    padded = np.zeros(n + 4, np.int32)
    padded[:n] = s
    if n < 4 or depth <= 3:
        return _tuple_names(padded, np.arange(n, dtype=np.int32), min(3, depth), top)[0]
    one, two = np.arange(1, n + (n % 3 == 1), 3, dtype=np.int32), np.arange(2, n, 3, dtype=np.int32)
    sampled = np.concatenate([one, two])
    names, most = _tuple_names(padded, sampled, 3, top)
    if most < len(names):
        names = suffix_ranks(names, most, -(-depth // 3) + 1)
    rank = np.zeros(n + 4, np.int32)
    rank[sampled] = names
    big = np.int64(len(sampled) + 2)

    # the rest: by (symbol, rank of the next suffix); merged with residue 1 on that key and with residue 2 on one symbol more
    zero = np.arange(0, n, 3, dtype=np.int32)
    key = padded[zero] * big + rank[zero + 1]
    own, _ = _dense(key)
    first = one[np.argsort(rank[one])]
    below = _places_before(padded[first] * big + rank[first + 1], key)
    del first, key
    pairs, _ = _tuple_names(padded, np.concatenate([zero, two]), 2, top)
    order = np.argsort(rank[two])
    below += _places_before(pairs[len(zero) :][order] * big + rank[two[order] + 2], pairs[: len(zero)] * big + rank[zero + 2])
    del pairs, order, rank, padded
    width = np.int64(n + 2)
    out = np.zeros(n, np.int64)
    before = np.concatenate(([0], np.cumsum(np.bincount(names))))[names]
    inside = sampled < n
    out[sampled[inside]] = before[inside] * 2 * width
    del before, inside, sampled, names
    out[zero] = below * 2 * width - width + own
    return _dense(out)[0]


def repeated_starts(text: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
    """Which of `starts` have a `size`-byte string that another of them has too: suffix order, then neighbours compared."""
    flag = np.zeros(len(starts), bool)
    if len(starts) < 2:
        return flag
    rank = suffix_ranks(text.astype(np.int32) + 1, 256, size)[starts]
    order = np.argsort(rank)
    at = starts[order]
    rows = np.lib.stride_tricks.sliding_window_view(text, size)
    same = np.empty(len(at) - 1, bool)
    for lo in range(0, len(same), 8192):
        hi = min(len(same), lo + 8192)
        same[lo:hi] = (rows[at[lo:hi]] == rows[at[lo + 1 : hi + 1]]).all(axis=1)
    flag[order[:-1]] |= same
    flag[order[1:]] |= same
    return flag


class Regions:
    """Anchors of a slice, and the runs of strings each anchor occurrence stands for: anchor, first start, end."""

    def __init__(self, buf: np.ndarray, offs: np.ndarray, size: int, seed: int) -> None:
        self.buf, self.size = buf, size
        w = size - seed + 1
        g = byte_windows(buf, seed)
        low = sliding(g, w)
        self.chosen = mix(g[chosen_places(g, low, w)]) if len(low) else low
        at = np.flatnonzero(window_ok(offs, len(buf), size))
        low = low[at]
        new = np.ones(len(at), bool)
        new[1:] = (low[1:] != low[:-1]) | (np.diff(at) > 1)
        head = np.flatnonzero(new)
        self.first, self.end = at[head], at[np.concatenate((head[1:], [len(at)])) - 1] + 1 if len(at) else at
        self.anchor = mix(low[head])

    def settle(self, keys: np.ndarray, grade: np.ndarray) -> None:
        """Keep the runs whose anchor occurs again."""
        level = grade[np.searchsorted(keys, self.anchor)] if len(self.anchor) else np.zeros(0, np.uint8)
        keep = level > 0
        self.anchor, self.first, self.end, self.hot = self.anchor[keep], self.first[keep], self.end[keep], level[keep] > 1

    @classmethod
    def settled(cls, buf: np.ndarray, size: int, anchor: np.ndarray, first: np.ndarray, end: np.ndarray, hot: np.ndarray) -> Regions:
        """Regions whose kept runs are known."""
        out = cls.__new__(cls)
        out.buf, out.size, out.anchor, out.first, out.end, out.hot = buf, size, anchor, first.astype(np.int64), end.astype(np.int64), hot.astype(bool)
        return out

    def hot_starts(self) -> np.ndarray:
        return expand_runs(self.first[self.hot], self.end[self.hot])

    def hot_strings(self) -> np.ndarray:
        """Hashes of the strings at hot starts."""
        return byte_windows(self.buf, self.size, 5, self.hot_starts()) if self.hot.any() else np.zeros(0, U64)

    def runs(self, keys: np.ndarray, again: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Runs of starts that go the same way: where to, first start, end. again: of the hot strings `keys`, those that occur twice."""
        cold = ~self.hot
        parts = [(self.anchor[cold], self.first[cold], self.end[cold])]
        if self.hot.any():
            at = self.hot_starts()
            keep = again[np.searchsorted(keys, self.hot_strings())]
            longer = 3 * self.size // 4
            second = sliding(byte_windows(self.buf, longer), self.size - longer + 1)
            own = np.repeat(self.anchor[self.hot], self.end[self.hot] - self.first[self.hot])[keep]
            at = at[keep]
            second = second[at]
            new = np.ones(len(at), bool)
            new[1:] = (np.diff(at) > 1) | (own[1:] != own[:-1]) | (second[1:] != second[:-1])
            head = np.flatnonzero(new)
            if len(at):
                parts.append((mix(own[head] ^ mix(second[head])), at[head], at[np.concatenate((head[1:], [len(at)])) - 1] + 1))
        return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def pack_runs(regions: list[Regions]) -> bytes:
    """Kept runs of the pieces of a block: their numbers, then anchors, starts, ends and hot marks."""
    n = np.array([len(regions), *(len(r.anchor) for r in regions)], np.uint32)
    columns = [np.concatenate([getattr(r, name) for r in regions] or [np.zeros(0)]).astype(kind).tobytes() for name, kind in (("anchor", U64), ("first", np.uint32), ("end", np.uint32), ("hot", np.uint8))]
    return squeeze(n.tobytes() + b"".join(columns))


def unpack_runs(told: bytes) -> list[tuple[np.ndarray, ...]]:
    """(anchor, first, end, hot) of each piece."""
    raw = expand(told).tobytes()
    n_pieces = int.from_bytes(raw[:4], "little")
    n = np.frombuffer(raw, np.uint32, n_pieces, 4)
    total, at, columns = int(n.sum()), 4 + 4 * n_pieces, []
    for kind in (np.dtype(U64), np.dtype(np.uint32), np.dtype(np.uint32), np.dtype(np.uint8)):
        columns.append(np.split(np.frombuffer(raw, kind, total, at), np.cumsum(n)[:-1]))
        at += total * kind.itemsize
    return list(zip(*columns, strict=True)) if n_pieces else []


def grade_anchors(rows: list[dict]) -> list[bytes]:
    """0: occurs once, 1: again, 2: HOT times or more."""
    keys = [unpack40(r["keys"]) for r in rows]
    n = np.concatenate([expand(r["extra"], np.uint32) for r in rows])
    _, inverse = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(inverse, n)[inverse]
    grade = (total > 1).astype(np.uint8) + (total >= HOT).astype(np.uint8)
    return [squeeze(x) for x in np.split(grade, np.cumsum([len(k) for k in keys])[:-1])]


def remove_repeats(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 200, seed: int = 32) -> DataFrame:
    """(id_col, n_bytes, n_removed, n_spans, kept_sha256), one row per row of docs."""
    ship(spark)
    kind = dict(docs.dtypes)[id_col]
    low_id = -(1 << 63)
    known = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(low_id)).alias("id"), F.col(text_col).alias("text"))
    blocks = make_blocks(spark, known, "id", "text", "sfx-blocks")
    total = blocks.df.agg(F.coalesce(F.sum("n_bytes"), F.lit(0))).first()[0]
    narrow, wide = max(1, total // (40 << 20) + 1), max(1, total // RANGE_BYTES + 1)

    def pieces(block: Block) -> list[tuple[int, int, Regions]]:
        return [(i, j, Regions(buf, offs, size, seed)) for i, j, buf, offs in block.pieces(PIECE)]

    def joined(parts: list[np.ndarray], kind: type = U64) -> np.ndarray:
        return np.concatenate(parts) if parts else np.zeros(0, kind)

    def anchors(block: Block) -> Iterator[tuple]:
        keys, n = np.unique(joined([r.chosen for _, _, r in pieces(block)]), return_counts=True)
        for r, a, b in split_ranges(keys, narrow):
            yield r, pack40(keys[a:b]), squeeze(n[a:b].astype(np.uint32))

    graded = Stage(spark, reduce_ranges(ask(blocks.df, anchors), grade_anchors), "sfx-anchors", arrow_rows=16)
    release(spark)

    def settled(block: Block, got: dict[str, list[bytes]]) -> list[tuple[int, int, Regions]]:
        ps = pieces(block)
        keys = np.unique(joined([r.chosen for _, _, r in ps]))
        grade = joined([expand(b) for b in got["graded"]], np.uint8)
        for _, _, r in ps:
            r.settle(keys, grade)
        return ps

    def strings(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        ps = settled(block, got)
        yield RUNS, block.number, pack_runs([r for _, _, r in ps]), b""
        keys, n = np.unique(joined([r.hot_strings() for _, _, r in ps]), return_counts=True)
        for r, a, b in split_ranges(keys, narrow):
            yield r, block.number, pack40(keys[a:b]), bits(n[a:b] > 1)

    # what a block keeps is written here, so that the next passes need not hash its bytes again
    asked = Stage(spark, rejoin(blocks.df, {"graded": graded.df}, strings, ASK_SCHEMA), "sfx-strings", arrow_rows=16)
    graded.drop()
    release(spark)
    kept = asked.df.where(F.col("rng") == RUNS).select("block", "rng", F.col("keys").alias("told"))
    hot = Stage(spark, reduce_ranges(asked.df.where(F.col("rng") != RUNS), answer_repeated), "sfx-hot", arrow_rows=16)
    release(spark)

    def regions(block: Block, got: dict[str, list[bytes]]) -> tuple[list, list]:
        runs = unpack_runs(got["kept"][0])
        ps = [(i, j, Regions.settled(buf, size, *x)) for (i, j, buf, _), x in zip(block.pieces(PIECE), runs, strict=True)]
        keys = np.unique(joined([r.hot_strings() for _, _, r in ps]))
        again = unbits(got["hot"], len(keys))
        return ps, [r.runs(keys, again) for _, _, r in ps]

    def distinct(ps: list, runs: list) -> dict[tuple[int, bytes], int]:
        """Regions of the block by (where to, bytes), ascending by where to, with how often each occurs."""
        seen: dict[tuple[int, bytes], int] = {}
        for (_, _, r), (to, first, end) in zip(ps, runs, strict=True):
            raw = r.buf.tobytes()
            for x, a, b in zip(to.tolist(), first.tolist(), end.tolist(), strict=True):
                key = (x, raw[a : b + size - 1])
                seen[key] = seen.get(key, 0) + 1
        order = np.argsort(np.array([k for k, _ in seen], U64), kind="stable").tolist()
        items = list(seen.items())
        return dict([items[k] for k in order])

    def dealt(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        seen = distinct(*regions(block, got))
        keys = np.array([k for k, _ in seen], U64)
        texts = [t for _, t in seen]
        many = np.array(list(seen.values())) > 1
        for r, a, b in split_ranges(keys, wide):
            lens = np.array([len(t) for t in texts[a:b]], np.uint32)
            yield r, block.number, squeeze(b"".join(texts[a:b])), squeeze(keys[a:b].tobytes() + lens.tobytes() + np.packbits(many[a:b]).tobytes())

    def judge(rows: list[dict]) -> list[bytes]:
        where: dict[tuple[int, bytes], int] = {}
        count: list[int] = []
        asked: list[list[int]] = []
        for row in rows:
            extra = expand(row["extra"])
            raw = expand(row["keys"]).tobytes()
            # for each region: 8 bytes of where it goes, 4 of its length, and one bit
            n = int(len(extra) * 8 // 97)
            to = extra[: 8 * n].view(np.uint64).tolist()
            lens = extra[8 * n : 12 * n].view(np.uint32).tolist()
            many = np.unpackbits(extra[12 * n :], count=n).tolist()
            own, at = [], 0
            for key, length, m in zip(to, lens, many, strict=True):
                k = where.setdefault((key, raw[at : at + length]), len(count))
                if k == len(count):
                    count.append(0)
                count[k] += 1 + m
                own.append(k)
                at += length
            asked.append(own)
        lens = np.array([len(t) for _, t in where])
        text = np.frombuffer(b"".join([t for _, t in where]), np.uint8)
        begin = np.concatenate(([0], np.cumsum(lens)))
        n_starts = lens - size + 1
        starts = expand_runs(begin[:-1], begin[:-1] + n_starts)
        of = np.repeat(np.arange(len(lens)), n_starts)
        # a region whose way no other region takes can only match itself: it is sorted only if it repeats inside
        _, way, ways = np.unique(np.array([t for t, _ in where], U64), return_inverse=True, return_counts=True)
        to_sort = ways[way] > 1
        names = byte_windows(text, size, 9, starts) ^ mix(of.astype(U64))
        order = np.argsort(names)
        to_sort[of[order[1:][names[order[1:]] == names[order[:-1]]]]] = True
        flag = np.repeat(np.array(count) > 1, n_starts)
        rows_in = np.flatnonzero(to_sort)
        if len(rows_in):
            inside = expand_runs(begin[rows_in], begin[rows_in + 1])
            shift = np.concatenate(([0], np.cumsum(lens[rows_in])))
            sub = expand_runs(shift[:-1], shift[:-1] + n_starts[rows_in])
            flag[to_sort[of]] |= repeated_starts(text[inside], sub, size)
        cut = np.concatenate(([0], np.cumsum(n_starts)))
        return [squeeze(np.concatenate([flag[cut[k] : cut[k + 1]] for k in own]).tobytes()) for own in asked]

    regional = rejoin(blocks.df, {"kept": kept, "hot": hot.df}, dealt, ASK_SCHEMA)
    verdict = Stage(spark, reduce_ranges(regional, judge), "sfx-verdict", arrow_rows=16)
    del regional
    release(spark)

    def removed(block: Block, got: dict[str, list[bytes]]) -> Iterator[tuple]:
        ps, runs = regions(block, got)
        seen = distinct(ps, runs)
        flags = np.concatenate([expand(b) for b in got["verdict"]] or [np.zeros(0, np.uint8)]).astype(bool)
        place, at = {}, 0
        for key in seen:
            place[key] = at
            at += len(key[1]) - size + 1
        for (i, j, r), (anchor, first, end) in zip(ps, runs, strict=True):
            raw = r.buf.tobytes()
            hit = np.zeros(len(raw), bool)
            for x, a, b in zip(anchor.tolist(), first.tolist(), end.tolist(), strict=True):
                p = place[x, raw[a : b + size - 1]]
                hit[a:b] = flags[p : p + b - a]
            gone = smear(hit, size, len(raw))
            offs = block.offs[i : j + 1] - block.offs[i]
            for d in range(j - i):
                a, b = offs[d], offs[d + 1]
                g = gone[a:b]
                n = int(g.sum())
                spans = int(g[:1].sum() + np.count_nonzero(g[1:] & ~g[:-1])) if n else 0
                kept = r.buf[a:b][~g] if n else r.buf[a:b]
                yield int(block.ids[i + d]), int(b - a), n, spans, hashlib.sha256(kept.tobytes()).hexdigest()

    final = rejoin(blocks.df, {"kept": kept, "hot": hot.df, "verdict": verdict.df}, removed, OUT)
    out = final.select(F.when(F.col("id") != low_id, F.col("id")).cast(kind).alias(id_col), "n_bytes", "n_removed", "n_spans", "kept_sha256")
    result = Stage(spark, out, "sfx-result", arrow_rows=16)
    del final, out
    for s in (blocks, asked, hot, verdict):
        s.drop()
    release(spark)
    return result.df


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(spark, spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


SQL = r"""
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x, strlen(coalesce(text, ''))::BIGINT AS n FROM documents),
s AS (SELECT doc_id, i, md5_number(substr(x, 2 * i + 1, 400)) AS h FROM (SELECT doc_id, x, unnest(range(0, n - 199)) AS i FROM d)),
r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY h) AS c FROM s) WHERE c > 1),
st AS (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER w + 200 THEN 0 ELSE 1 END AS fresh FROM r WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
sp AS (SELECT doc_id, g, min(i) AS a, max(i) + 200 AS b FROM (SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i) AS g FROM st) GROUP BY 1, 2),
k AS (SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS p FROM sp),
t AS (SELECT k.doc_id, sum(b - a)::BIGINT AS n_removed, count(*)::BIGINT AS n_spans, max(b) AS last, string_agg(substr(x, 2 * p + 1, 2 * (a - p)), '' ORDER BY a) AS head FROM k JOIN d ON d.doc_id = k.doc_id GROUP BY 1)
SELECT d.doc_id, d.n AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
  sha256(unhex(coalesce(head, '') || substr(x, 2 * coalesce(last, 0) + 1))) AS kept_sha256
FROM d LEFT JOIN t ON t.doc_id = d.doc_id
"""
