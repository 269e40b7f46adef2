"""The methods that sampling is compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from basketlab.counting import RAW, RAW_ARROW, PassLedger, count_pass, key, single_counts, unkey
from basketlab.lattice import Itemset, next_candidates
from basketlab.local_miner import Sample, mine_sample
from basketlab.mining import MiningResult, complete_after_miss
from basketlab.params import MiningSpec, need
from basketlab.runtime import ship

PART_ROWS = 50_000


def levelwise(baskets: DataFrame, spec: MiningSpec) -> MiningResult:
    """One full scan per set size; candidates are the border of what is known."""
    ledger = PassLedger()
    n, _, table = count_pass(baskets, (), ledger)
    enough = need(n, spec.min_fr) if n else 1
    considered = table.where("k = 1").count()
    found: dict[Itemset, int] = dict(single_counts(table, enough))
    table.unpersist()
    level = set(found)
    while level and (fresh := next_candidates(level)):
        _, got, table = count_pass(baskets, fresh, ledger)
        table.unpersist()
        considered += len(fresh)
        level = {s for s, c in got.items() if c >= enough}
        found |= {s: got[s] for s in level}
    return MiningResult(baskets.sparkSession, n, found, "levelwise", spec, ledger, [], None, considered)


def local_candidates(baskets: DataFrame, spec: MiningSpec, parts: int | None = None, low_count: int | None = None) -> DataFrame:
    """(itemset, k, n) of sets frequent in at least one part of at most PART_ROWS baskets: whatever is frequent at all is frequent in some part.

    n adds up the parts where the set is frequent; k = 0 gives the rows, and k = -1 says that a part stopped at the
    cap, so that larger sets may be lacking. low_count stands for the threshold where there is one part of known size.
    """
    ship(baskets.sparkSession)
    rows = baskets.select("items") if parts is None else baskets.repartition(parts, "basket_id").select("items")
    min_fr, cap = spec.min_fr, spec.candidate_cap
    most = PART_ROWS if low_count is None else 1 << 62

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Array] = []

        def mined() -> pa.RecordBatch:
            items = pa.chunked_array(held, type=held[0].type)
            sample = Sample(table=pa.table({"items": items, "mult": pa.array(np.ones(len(items), np.int64))}))
            found = mine_sample(sample, low_count or need(len(items), min_fr), cap, stop=True)
            out = [(key(s), len(s), found.counts[s]) for s in found.inside] + [("", 0, len(items))] + [("", -1, 1)] * found.cut
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), RAW_ARROW, strict=True)], schema=RAW_ARROW)

        for b in batches:
            at = 0
            while at < b.num_rows:
                piece = b.column(0).slice(at, most - sum(map(len, held)))
                held.append(piece)
                at += len(piece)
                if sum(map(len, held)) >= most:
                    yield mined()
                    held.clear()
        if held:
            yield mined()

    return rows.mapInArrow(run, RAW).groupBy("itemset", "k").agg(F.sum("n").alias("n"))


def one_part(drawn: DataFrame, low_count: int, cap: int = 1_000_000) -> DataFrame:
    """The partition method on one part alone, at a lowered threshold: what it finds in a sample is what the sampling method finds there."""
    found = local_candidates(drawn.coalesce(1), MiningSpec("1", candidate_cap=cap), None, low_count)
    return found.where("k > 0").withColumnRenamed("n", "n_support")


def two_scan(baskets: DataFrame, spec: MiningSpec, parts: int | None = None) -> MiningResult:
    """Scan 1: sets frequent in some part; scan 2: their exact counts; further scans for what the cap kept out. One scan when nothing is frequent in any part."""
    ledger = PassLedger()
    ledger.passes += 1
    found = local_candidates(baskets, spec, parts).orderBy("k").select("itemset", "k", "n").toArrow()
    candidates: set[Itemset] = set()
    cut, rows, lone = False, 0, 0
    for name, k, n in zip(*(found.column(c).to_pylist() for c in ("itemset", "k", "n")), strict=True):
        if k == 0:
            rows = n
        elif k == 1:
            lone += 1
        elif k == -1 or len(candidates) >= spec.candidate_cap:
            cut = True
        else:
            candidates.add(unkey(name))
    if not lone:
        return MiningResult(baskets.sparkSession, rows, {}, "two_scan", spec, ledger, [], None, 0)
    n, got, table = count_pass(baskets, candidates, ledger)
    enough = need(n, spec.min_fr) if n else 1
    found = {s: c for s, c in got.items() if c >= enough} | dict(single_counts(table, enough))
    considered = table.where("k = 1").count() + len(candidates)
    table.unpersist()
    out = MiningResult(baskets.sparkSession, n, found, "two_scan", spec, ledger, [], None, considered)
    if cut:
        complete_after_miss(baskets, out, {s for s, c in got.items() if c < enough})
    return out
