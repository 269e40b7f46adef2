"""Parameters and exact thresholds."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from fractions import Fraction


def exact(x: float | str | Fraction) -> Fraction:
    """A threshold as written: 0.005 means 1/200, not its binary neighbour."""
    return x if isinstance(x, Fraction) else Fraction(str(x))


def need(n: int, fr: float | str | Fraction) -> int:
    """Least support that reaches frequency fr in n rows (at least fr, not above)."""
    return max(1, -(-exact(fr).numerator * n // exact(fr).denominator))


@dataclass(frozen=True)
class SampleSpec:
    """kind: replacement, poisson, bernoulli, bottom_k, block or stratified; size in rows or, where size < 1, as a share.

    block draws whole blocks of block_rows consecutive ids; stratified needs a column stratum and the shares in strata.
    """

    kind: str = "bernoulli"
    size: float = 0.2
    seed: int = 7
    block_rows: int = 100
    strata: dict[str, float] | None = None


@dataclass(frozen=True)
class MiningSpec:
    """min_fr is inclusive. low_fr wins over low_rule; delta is the miss probability of one set, max_miss that of any.

    monitor lowers the threshold further while the sample is mined, until the bound on any miss is at most max_miss.
    universe is the number of items there are, where it is known before the pass: items that the sample never saw
    then count in the bound from the start; otherwise they are added once the pass has counted them.
    A sample of more than driver_cells item occurrences is not brought to the driver but mined on the cluster.
    """

    min_fr: float | str
    min_conf: float | str = "0.5"
    low_fr: float | str | None = None
    low_rule: str = "binomial"
    delta: float = 0.001
    max_miss: float = 0.1
    gamma: float = 0.01
    gamma_policy: Callable[[int, int], float] | None = None
    warm_start: bool = False
    miss_rule: str = "exact"
    sample: SampleSpec = field(default_factory=SampleSpec)
    scope: str = "all"
    second_pass: bool = True
    candidate_cap: int = 1_000_000
    monitor: bool = False
    universe: int | None = None
    driver_cells: int = 20_000_000
    growth_cap: int = 100_000
    max_k: int | None = None

    def __post_init__(self) -> None:
        if not 0 < exact(self.min_fr) <= 1:
            raise ValueError("min_fr must lie in (0, 1]")
        if not 0 < self.gamma < 1:
            raise ValueError("gamma must lie in (0, 1)")
        if self.scope == "rest" and self.sample.kind in ("replacement", "poisson"):
            raise ValueError("scope 'rest' needs a sample without replacement")


class SampleTooSmall(RuntimeError):
    """The sample cannot bound the miss probability: draw more rows."""


class CandidateCap(RuntimeError):
    """More candidates than may be held and broadcast."""
