"""Settings of mining, index and archive."""

from __future__ import annotations

from dataclasses import dataclass, field


class BelowPrimaryThreshold(ValueError):
    """A query asks below the thresholds that the stored rules were mined with."""


class UnavailableTime(ValueError):
    """A time specification is finer than the basic period, or has gaps, or lies outside the stored periods."""


@dataclass(frozen=True)
class Thresholds:
    """Primary thresholds of the offline phase; both are inclusive."""

    theta: float
    lam: float

    def __post_init__(self) -> None:
        if not (0.0 <= self.theta <= 1.0 and 0.0 <= self.lam <= 1.0):
            raise ValueError("thresholds lie in [0, 1]")


@dataclass(frozen=True)
class MiningConfig:
    thresholds: Thresholds
    max_len: int = 3
    miner: str = "levelwise"  # levelwise | fpgrowth | fpgrowth_each | grouped
    consequent: str = "any"  # any | single


@dataclass(frozen=True)
class IndexConfig:
    cuts: str = "materialised"  # materialised | implicit
    gx: int = 16
    gy: int = 16
    shards: bool = False


@dataclass(frozen=True)
class ArchiveConfig:
    segment: int = 62
    digits: int | None = None
    params: tuple[str, ...] = field(default=("support", "confidence"))
