"""Level-wise mining of a sample: in the driver's memory on vertical bitmaps, or spread over the cluster where it is too large for that."""

from __future__ import annotations

from collections.abc import Collection, Iterable, Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketlab.bitmaps import Vertical, coded, intersections
from basketlab.counting import PassLedger, count_pass, single_counts
from basketlab.lattice import Itemset, next_candidates
from basketlab.params import CandidateCap
from basketlab.runtime import Stage, ship
from basketlab.stats import MissBound, miss_probability


class Sample:
    """Rows drawn, each as often as drawn, held as bitmaps. `singles` has the counts of the items seen."""

    def __init__(self, rows: Iterable[tuple[Sequence[str], int]] | None = None, table: pa.Table | None = None, items: Vertical | None = None) -> None:
        if items is None and table is None:
            held = list(rows or ())
            table = pa.table({"items": pa.array([list(r[0]) for r in held], pa.list_(pa.string())), "mult": pa.array([r[1] for r in held], pa.int64())})
        self._items = items or Vertical(table.column("items"), table.column("mult").to_numpy().astype(np.int64))
        self.size, self.singles = self._items.size, self._items.counts
        self._bits: dict[str, int] = {}

    @classmethod
    def of(cls, drawn: DataFrame) -> Sample:
        """From rows (items, mult) of a table: a batch comes to the driver as the numbers of its items and one list of them."""
        ship(drawn.sparkSession)

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                code, names, lengths = coded(b.column(0))
                raw = [code.astype(np.int32), lengths.astype(np.int32), b.column(1).to_numpy(zero_copy_only=False).astype(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array([names], pa.list_(pa.string())), *(pa.array([x.tobytes()], pa.binary()) for x in raw)], names=["names", "codes", "lengths", "mult"])

        table = drawn.select("items", "mult").mapInArrow(pack, "names array<string>, codes binary, lengths binary, mult binary").toArrow()
        index: dict[str, int] = {}
        codes, lengths, times = [np.zeros(0, np.int32)], [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
        for k in range(table.num_rows):
            names = table.column(0)[k].as_py()
            to = np.array([*(index.setdefault(n, len(index)) for n in names), -1], np.int32)
            codes.append(to[np.frombuffer(table.column(1)[k].as_buffer(), np.int32)])
            lengths.append(np.frombuffer(table.column(2)[k].as_py(), np.int32))
            times.append(np.frombuffer(table.column(3)[k].as_py(), np.int64))
        del table
        code = np.concatenate(codes)
        codes.clear()
        return cls(items=Vertical.of_codes(code, list(index), np.concatenate(lengths), np.concatenate(times)))

    def bitmap(self, item: str) -> int:
        if item not in self._bits:
            self._bits[item] = self._items.bitmap(item)
        return self._bits[item]

    def count(self, items: Itemset) -> int:
        m = self.bitmap(items[0])
        for i in items[1:]:
            if not m:
                break
            m &= self.bitmap(i)
        return m.bit_count()

    def count_many(self, sets: Collection[Itemset]) -> dict[Itemset, int]:
        ascending = sorted(sets)
        return dict(zip(ascending, intersections(ascending, self.bitmap), strict=True))

    def free(self) -> None:
        """Nothing is staged."""


class SpreadSample:
    """The same answers from drawn rows that stay distributed: one counting job per level. Items and candidates are held by the driver, rows are not.

    Rows are read from a stage: a cache would hold them uncompressed, in blocks that grow with the input.
    """

    AHEAD = 0.8

    def __init__(self, drawn: DataFrame, stage: Stage | None = None) -> None:
        self._stage = stage or Stage(drawn.sparkSession, drawn, "sample")
        self._rows = self._stage.df.select(F.explode(F.array_repeat(F.col("items"), F.col("mult").cast("int"))).alias("items"))
        self.size, _, table = count_pass(self._rows, (), PassLedger())
        self.singles = {s[0]: n for s, n in single_counts(table)}
        table.unpersist()
        self._known: dict[Itemset, int] = {(i,): n for i, n in self.singles.items()}

    def count_many(self, sets: Collection[Itemset]) -> dict[Itemset, int]:
        lacking = [s for s in sets if s not in self._known]
        if lacking:
            _, got, table = count_pass(self._rows, lacking, PassLedger())
            table.unpersist()
            self._known |= got
        return {s: self._known[s] for s in sets}

    def count(self, items: Itemset) -> int:
        """One set; its whole level down to somewhat below its rarest part is counted in the same job, since others will be asked."""
        if items not in self._known:
            parts = [self._known.get(items[:j] + items[j + 1 :], 0) for j in range(len(items))]
            level = {s for s, n in self._known.items() if len(s) == len(items) - 1 and n >= self.AHEAD * min(parts)}
            self.count_many({items, *next_candidates(level)})
        return self._known[items]

    def free(self) -> None:
        self._stage.drop()


@dataclass
class SampleLattice:
    """What a level-wise run over a sample saw: counts of all candidates, the sets kept and the border."""

    size: int
    counts: dict[Itemset, int]
    inside: set[Itemset]
    border: set[Itemset]
    low_count: int = 0
    bound: float = 0.0
    trace: list[dict] = field(default_factory=list)
    cut: bool = False  # stopped at the cap: larger sets were not looked at, and must be counted level by level


def mine_sample(sample: Sample | SpreadSample, low_count: int, cap: int = 1_000_000, max_k: int | None = None, stop: bool = False, watch: tuple[float, float, str] | None = None) -> SampleLattice:
    """All sets with at least low_count draws, and every candidate that fell short.

    The cap holds for sets of two or more items. Beyond it the run raises or, with stop, gives the sizes it finished and says so.

    watch = (min_fr, target, rule) bounds the chance of a miss while mining: as long as the sets left out so far
    exceed the target, the threshold falls to the count of the commonest one of the level, which comes inside,
    and stays there for later levels. The trace has the bound after each level.
    """
    low_count = max(1, low_count)
    out = SampleLattice(sample.size, {}, set(), set(), low_count)
    missed = MissBound()
    fresh: dict[Itemset, int] = {(i,): n for i, n in sample.singles.items()}
    k = 1
    while fresh:
        out.counts |= fresh
        left = sorted((n, s) for s, n in fresh.items() if n < low_count)
        if watch:
            p = {n: miss_probability(n, sample.size, watch[0], watch[2]) for n in {n for n, _ in left}}
            for n, _ in left:
                missed.add(p[n])
            while left and left[-1][0] > 0 and missed.value() > watch[1]:
                low_count = out.low_count = left[-1][0]
                while left and left[-1][0] == low_count:
                    left.pop()
                    missed.add(p[low_count], -1)
            out.bound = missed.value()
        outside = {s for _, s in left}
        level = fresh.keys() - outside
        out.border |= outside
        out.inside |= level
        out.trace.append({"k": k, "kept": len(level), "low_count": low_count, "bound": out.bound})
        if max_k is not None and k >= max_k:
            break
        room = cap - (len(out.counts) - len(sample.singles))
        found = next_candidates(level, most=room)
        if len(found) > room:
            if not stop:
                raise CandidateCap(f"the candidates at size {k + 1} exceed the cap of {cap}: raise the thresholds, the sample size or the cap")
            out.cut = True
            break
        fresh = sample.count_many(found)
        k += 1
    return out
