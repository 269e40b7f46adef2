"""Baskets turned on their side: one bitmap (a big integer) per item, made from Arrow lists without a loop over rows."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc


def coded(items: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, list[str], np.ndarray]:
    """A code for every item of every basket (-1 for null), the items by code, and the number of items of each basket."""
    lengths = np.asarray(pc.fill_null(pc.list_value_length(items), 0))
    codes = pc.dictionary_encode(pc.list_flatten(items))
    if isinstance(codes, pa.ChunkedArray):
        codes = codes.unify_dictionaries()
        names = codes.chunk(0).dictionary if codes.num_chunks else pa.array([], pa.string())
        found = [c.indices for c in codes.chunks]
    else:
        names, found = codes.dictionary, [codes.indices]
    code = [pc.fill_null(c, -1).to_numpy(zero_copy_only=False) for c in found]
    return code[0] if len(code) == 1 else np.concatenate([np.zeros(0, np.int32), *code]), names.to_pylist(), lengths


class Vertical:
    """Bit r of an item's bitmap tells whether draw r holds it. A basket drawn several times is that many draws; repeats and nulls inside a basket do not count."""

    def __init__(self, items: pa.Array | pa.ChunkedArray, times: np.ndarray | None = None) -> None:
        self._build(*coded(items), times)

    @classmethod
    def of_codes(cls, code: np.ndarray, names: list[str], lengths: np.ndarray, times: np.ndarray | None = None) -> Vertical:
        """From what `coded` gives, of all baskets together."""
        out = cls.__new__(cls)
        out._build(code, names, lengths, times)
        return out

    def _build(self, code: np.ndarray, names: list[str], lengths: np.ndarray, times: np.ndarray | None) -> None:
        self.size = len(lengths) if times is None else int(times.sum())
        size = max(self.size, 1)
        place = np.int32 if self.size < 1 << 31 else np.int64
        rows = np.repeat(np.arange(len(lengths), dtype=place), lengths)
        if times is not None and (times != 1).any():
            many = times[rows]
            at = np.repeat(np.arange(len(rows)), many)
            nth = np.arange(len(at)) - np.repeat(np.cumsum(many) - many, many)
            rows, code = (np.cumsum(times) - times)[rows[at]] + nth, code[at]
        held = code.astype(np.int64)
        held *= size
        held += rows
        del code, rows
        held.sort()
        new = held >= 0
        np.logical_and(new[1:], held[1:] != held[:-1], out=new[1:])
        if not new.all():
            held = held[new]
        at = np.searchsorted(held, np.arange(len(names) + 1) * size)
        held %= size
        self._draw = held.astype(place)
        counts = np.diff(at).tolist()
        self.counts: dict[str, int] = dict(zip(names, counts, strict=True))
        self._at, self._nth = at, dict(zip(names, range(len(names)), strict=True))

    def draws(self, item: str) -> np.ndarray:
        """Ascending draws that hold the item."""
        k = self._nth.get(item)
        return self._draw[:0] if k is None else self._draw[self._at[k] : self._at[k + 1]]

    def bitmap(self, item: str) -> int:
        return as_bits(self.draws(item), self.size)


def as_bits(draws: np.ndarray, size: int) -> int:
    """The integer whose bits are set at the given ascending places."""
    raw = np.zeros(size // 8 + 1, np.uint8)
    if len(draws):
        byte = draws >> 3
        first = np.flatnonzero(np.diff(byte, prepend=-1))
        raw[byte[first]] = np.bitwise_or.reduceat((1 << (draws & 7)).astype(np.uint8), first)
    return int.from_bytes(raw.tobytes(), "little")


def intersections(ascending: Sequence[tuple[str, ...]], bitmap: Callable[[str], int]) -> Iterator[int]:
    """How many draws hold each set; sets that follow each other share the bitmaps of their common beginning."""
    stack: list[tuple[str, int]] = []
    for s in ascending:
        d = 0
        while d < len(stack) and d < len(s) and stack[d][0] == s[d]:
            d += 1
        del stack[d:]
        while d < len(s):
            m = bitmap(s[d]) if d == 0 or stack[-1][1] else 0
            stack.append((s[d], m if d == 0 else m & stack[-1][1]))
            d += 1
        yield stack[-1][1].bit_count()
