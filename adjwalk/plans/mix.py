"""Priors over gaps and walk lengths, the published settings, and the rewrites made before Spark sees a plan.

A zero weight removes its whole branch (`live`); length 1 of the swap score takes a closed form;
one two-sided propagation serves both legs of a round trip (see `operators`).
"""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def _checked(weights: Mapping[int, float], least: int, what: str) -> dict[int, float]:
    if not weights:
        raise ValueError(f"{what}: no weights")
    for k, v in weights.items():
        if int(k) != k or k < least:
            raise ValueError(f"{what}: {k} must be an integer of at least {least}")
        if not v >= 0:
            raise ValueError(f"{what}: weight {v} of {k} is negative")
    if abs(sum(weights.values()) - 1) > 1e-9:
        raise ValueError(f"{what}: weights sum to {sum(weights.values())}, not 1")
    return {int(k): float(v) for k, v in sorted(weights.items())}


@dataclass(frozen=True)
class GapMix:
    """Weight of each gap graph."""

    beta: Mapping[int, float]

    def __post_init__(self):
        object.__setattr__(self, "beta", _checked(self.beta, 1, "gap weights"))

    @property
    def live(self) -> list[int]:
        return [k for k, v in self.beta.items() if v > 0]

    def weight(self, gap: Column) -> Column:
        return F.element_at(F.create_map(*[F.lit(x) for k in self.live for x in (k, self.beta[k])]), gap.cast("int"))


@dataclass(frozen=True)
class LengthMix:
    """Weight of each walk length."""

    alpha: Mapping[int, float]
    least: int = 0

    def __post_init__(self):
        object.__setattr__(self, "alpha", _checked(self.alpha, self.least, "length weights"))

    @property
    def live(self) -> list[int]:
        return [k for k, v in self.alpha.items() if v > 0]


def uniform(s: int) -> dict[int, float]:
    return {i: 1 / s for i in range(1, s + 1)}


def decaying(s: int, ratio: float) -> dict[int, float]:
    total = sum(ratio**i for i in range(s))
    return {i + 1: ratio**i / total for i in range(s)}


# The published settings.
SWAP_ALPHA, SWAP_BETA = {1: 1.0}, {1: 0.8, 2: 0.2}
FOLLOW_ALPHA, FOLLOW_BETA = {1: 0.7, 2: 0.3}, {1: 0.7, 2: 0.2, 3: 0.1}
