"""Two ways of choosing the sets to verify so that a miss has at most a given probability."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

from basketlab.lattice import Itemset, next_candidates
from basketlab.local_miner import Sample, SampleLattice, SpreadSample
from basketlab.params import CandidateCap, MiningSpec, SampleTooSmall, need
from basketlab.stats import MissBound, low_count_binomial, miss_probability


def _over_cap(n: int, spec: MiningSpec, stop: bool) -> bool:
    """Whether n sets of two or more items are too many to hold; raises unless the caller can stop there."""
    if n > spec.candidate_cap and not stop:
        raise CandidateCap(f"{n} sets exceed the cap of {spec.candidate_cap}: draw a larger sample or allow a higher miss probability")
    return n > spec.candidate_cap


def greedy_cover(sample: Sample | SpreadSample, spec: MiningSpec, stop: bool = False) -> SampleLattice:
    """Start from nothing; move the likeliest border set inside, one at a time, until the bound on any miss is small enough.

    Of equally likely sets the first by its items moves. Items of the universe that the sample never saw stand
    on the border as one group with count 0. With stop, the lattice is cut at the cap instead of an error.
    """
    w, low = sample.size, {}

    def p_of(m: int) -> float:
        if m not in low:
            low[m] = miss_probability(m, w, float(spec.min_fr), spec.miss_rule)
        return low[m]

    counts = {(i,): n for i, n in sample.singles.items()}
    inside: set[Itemset] = set()
    border = set(counts)
    missed = MissBound()
    for m in counts.values():
        missed.add(p_of(m))
    missed.add(p_of(0), max(0, (spec.universe or 0) - len(counts)))
    heap = [(-m, s) for s, m in counts.items()]
    heapq.heapify(heap)
    by_level: dict[int, set[Itemset]] = {}
    trace = []
    cut = False
    while missed.value() > spec.max_miss and not cut:
        if not heap or heap[0][0] == 0:
            raise SampleTooSmall(f"sets that {w} rows never show still carry a miss probability of {missed.value():.3g} over {spec.max_miss}: draw more rows")
        m, s = heapq.heappop(heap)
        border.discard(s)
        inside.add(s)
        missed.add(p_of(-m), -1)
        by_level.setdefault(len(s), set()).add(s)
        for c in _raised(s, by_level):
            if cut := _over_cap(len(counts) - len(sample.singles), spec, stop):
                break
            n = counts[c] = sample.count(c)
            border.add(c)
            missed.add(p_of(n))
            heapq.heappush(heap, (-n, c))
        trace.append({"count": -m, "inside": len(inside), "bound": missed.value()})
    least = min((counts[s] for s in inside), default=w + 1)
    return SampleLattice(w, counts, inside, border, least, missed.value(), trace, cut)


def _raised(s: Itemset, by_level: dict[int, set[Itemset]]) -> Iterator[Itemset]:
    """Sets one larger than s, all of whose immediate subsets are inside."""
    level = by_level[len(s)]
    for (i,) in by_level.get(1, ()):
        if i not in s:
            c = tuple(sorted((*s, i)))
            if all(c[:j] + c[j + 1 :] in level for j in range(len(c))):
                yield c


def adaptive_levelwise(sample: Sample | SpreadSample, spec: MiningSpec, stop: bool = False) -> SampleLattice:
    """Level-wise on the sample; a set that falls short either uses up some of the allowed miss probability
    or, where it would use too much of what is left, pulls the threshold down to its own count.

    Within a level, sets come by falling count, then by items; equal counts that are seen once share one probability.
    With stop, the lattice is cut at the cap instead of an error.
    """
    w = sample.size
    low = low_count_binomial(w, float(spec.min_fr), spec.max_miss) if spec.warm_start else need(w, spec.min_fr)
    low = max(low, 1)
    spent = 0.0
    counts: dict[Itemset, int] = {}
    inside: set[Itemset] = set()
    border: set[Itemset] = set()
    trace = []
    level = {(i,): n for i, n in sample.singles.items()}
    k = 1
    cut = False

    def offer(m: int) -> bool:
        """Whether a set with m draws is let inside."""
        nonlocal low, spent
        if m >= low:
            return True
        p = miss_probability(m, w, float(spec.min_fr), spec.miss_rule)
        gamma = spec.gamma_policy(k, len(level)) if spec.gamma_policy else spec.gamma
        if p > gamma * (spec.max_miss - spent):
            if m == 0:
                raise SampleTooSmall(f"sets that {w} rows never show would have to be counted: draw more rows")
            low = m
            return True
        spent = 1 - (1 - spent) * (1 - p)
        return False

    while level:
        kept = set()
        for s, m in sorted(level.items(), key=lambda x: (-x[1], x[0])):
            counts[s] = m
            if offer(m):
                kept.add(s)
            else:
                border.add(s)
        if k == 1:
            for _ in range(max(0, (spec.universe or 0) - len(level))):
                offer(0)
        inside |= kept
        trace.append({"k": k, "candidates": len(level), "kept": len(kept), "low_count": low, "bound": spent})
        if spec.max_k is not None and k >= spec.max_k:
            break
        held = len(counts) - len(sample.singles)
        fresh = next_candidates(kept, most=spec.candidate_cap - held)
        if cut := _over_cap(held + len(fresh), spec, stop):
            break
        level = sample.count_many(fresh)
        k += 1
    return SampleLattice(w, counts, inside, border, low, spent, trace, cut)
