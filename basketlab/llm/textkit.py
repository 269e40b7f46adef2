"""Vectorised tokenising and hashing of UTF-8 buffers (NumPy, one pass over the bytes).

A slice of documents is a byte buffer and the offsets of its documents. Words are maximal runs of
non-separator bytes inside a document. Word hashes are 64-bit polynomial hashes over a table of random
odd numbers, finished by a bit mixer; equal words have equal hashes in every process.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

U64 = np.uint64
SPACES = (9, 10, 11, 12, 13, 32)
LONG_WORD = 64
CHUNK = 1 << 18
LONG_RUN = 1024


def _tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240229)
    values = rng.integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
    base, n = 0x9E3779B97F4A7C15 | 1, CHUNK + LONG_RUN + 1
    inverse = pow(base, -1, 1 << 64)
    up, down = np.empty(n, U64), np.empty(n, U64)
    for out, b in ((up, base), (down, inverse)):
        out[0] = 1
        filled = 1
        while filled < n:
            step = U64(pow(b, filled, 1 << 64))
            take = min(filled, n - filled)
            out[filled : filled + take] = out[:take] * step
            filled += take
    return values, up, down


_VALUES, _UP, _DOWN = _tables()
IS_SPACE = np.zeros(256, bool)
IS_SPACE[list(SPACES)] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective bit mixer (the finishing step of a well-known 64-bit generator)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def binary_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    column = column.cast(pa.large_binary())
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    if data is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offs[0] : offs[-1]], offs - offs[0]


def slices(buf: np.ndarray, offs: np.ndarray, most: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of whole documents of about `most` bytes; a longer document stands alone."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + most, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


class Words:
    """Words of a slice: byte bounds, hashes, and for document d the range at[d]:at[d+1]."""

    def __init__(self, buf: np.ndarray, offs: np.ndarray, lower: bool = False) -> None:
        if lower:
            buf = LOWER[buf]
        self.buf = buf
        solid = ~IS_SPACE[buf]
        edge = np.zeros(len(buf) + 1, bool)
        edge[offs] = True
        first = solid.copy()
        last = solid.copy()
        if len(buf):
            first[1:] &= ~solid[:-1] | edge[1:-1]
            last[:-1] &= ~solid[1:] | edge[1:-1]
        self.start = np.flatnonzero(first)
        self.end = np.flatnonzero(last) + 1
        self.at = np.searchsorted(self.start, offs)
        self.hash = self._hashes()

    def __len__(self) -> int:
        return len(self.start)

    def _hashes(self) -> np.ndarray:
        out = np.empty(len(self.start), U64)
        length = self.end - self.start
        n = len(self.buf)
        for lo in range(0, n, CHUNK):
            a, b = np.searchsorted(self.start, (lo, lo + CHUNK))
            if a == b:
                continue
            hi = min(n, lo + CHUNK + LONG_WORD)
            total = np.zeros(hi - lo + 1, U64)
            np.cumsum(_VALUES[self.buf[lo:hi]] * _UP[: hi - lo], out=total[1:])
            s = self.start[a:b] - lo
            e = np.minimum(self.end[a:b] - lo, hi - lo)
            out[a:b] = (total[e] - total[s]) * _DOWN[s]
        out += length.astype(U64) * U64(0xD6E8FEB86659FD93)
        out = mix(out)
        for i in np.flatnonzero(length > LONG_WORD):
            out[i] = xxhash.xxh3_64_intdigest(self.buf[self.start[i] : self.end[i]].tobytes())
        return out

    def owner(self) -> np.ndarray:
        """Document of each word."""
        return np.repeat(np.arange(len(self.at) - 1), np.diff(self.at))


def windows(h: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Hashes of the k consecutive entries from each place (len(h)-k+1 of them), documents not regarded."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    acc = np.full(n, (0x2545F4914F6CDD1D * seed + k) & (1 << 64) - 1, U64)
    c = U64(0xDA942042E4DD58B5)
    for j in range(k):
        acc *= c
        acc += h[j : j + n]
    return mix(acc)


def window_ok(at: np.ndarray, n_words: int, k: int) -> np.ndarray:
    """Which of the windows of k words stay inside one document."""
    n = n_words - k + 1
    if n <= 0:
        return np.zeros(0, bool)
    ok = np.ones(n, bool)
    for e in at[1:-1]:
        ok[max(0, e - k + 1) : min(e, n)] = False
    return ok


def smear(flags: np.ndarray, k: int, n: int) -> np.ndarray:
    """Of n places, those within k from a flagged start on."""
    d = np.zeros(n + 1, np.int32)
    s = np.flatnonzero(flags)
    np.add.at(d, s, 1)
    np.add.at(d, np.minimum(s + k, n), -1)
    return np.cumsum(d[:-1]) > 0


def sliding(h: np.ndarray, w: int, low: bool = True) -> np.ndarray:
    """Minimum (or maximum) of each w consecutive values, in two passes over blocks of w."""
    n = len(h) - w + 1
    if n <= 0:
        return np.zeros(0, U64)
    over = np.minimum if low else np.maximum
    size = -(-len(h) // w) * w
    v = np.full(size, np.iinfo(np.uint64).max if low else 0, U64)
    v[: len(h)] = h
    grid = v.reshape(-1, w)
    pre = over.accumulate(grid, axis=1).ravel()
    suf = over.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return over(suf[:n], pre[w - 1 : w - 1 + n])


def chosen_places(g: np.ndarray, low: np.ndarray, w: int) -> np.ndarray:
    """Which places of g hold the smallest value of some run of w (all of equal ones); low: the smallest of each run."""
    # a place is chosen if its value is as small as the largest minimum of the runs around it
    return sliding(np.concatenate([np.zeros(w - 1, U64), low, np.zeros(w - 1, U64)]), w, low=False) == g


def expand_runs(first: np.ndarray, end: np.ndarray) -> np.ndarray:
    """All places of the runs first:end, one after the other."""
    n = end - first
    return np.repeat(first - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))


def winnowed(g: np.ndarray, w: int) -> tuple[np.ndarray, np.ndarray]:
    """A name for the smallest value of each w consecutive ones, and names of the places that hold the smallest of some run (all of equal ones).

    Names are mixed again: smallest values alone would crowd the low end of the hash space.
    """
    low = sliding(g, w)
    if not len(low):
        return low, low
    return mix(low), mix(g[chosen_places(g, low, w)])


def byte_windows(buf: np.ndarray, k: int, seed: int = 1, at: np.ndarray | None = None) -> np.ndarray:
    """Hashes of the k bytes from each place, or from the places `at` (k at most LONG_RUN)."""
    n = len(buf) - k + 1
    out = np.empty(max(n, 0), U64)
    for lo in range(0, n, CHUNK):
        hi = min(len(buf), lo + CHUNK + k - 1)
        m = hi - lo - k + 1
        total = np.zeros(hi - lo + 1, U64)
        np.cumsum(_VALUES[buf[lo:hi]] * _UP[: hi - lo], out=total[1:])
        out[lo : lo + m] = (total[k:] - total[:m]) * _DOWN[:m]
    if at is not None:
        out = out[at]
    out += U64((0x2545F4914F6CDD1D * seed + k) & (1 << 64) - 1)
    return mix(out)
