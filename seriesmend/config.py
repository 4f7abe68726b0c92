"""Settings of the methods."""

from __future__ import annotations

from dataclasses import dataclass, field

STRATEGIES = ("single_flip", "anticipatory", "multiflip")


@dataclass(frozen=True)
class SignConfig:
    strategy: str = "anticipatory"
    warm: bool = True
    zero_tol: float = 1e-12
    max_passes: int | None = None
    polish: int = 64  # rows that a pass after multi-flips may flip, where a pass goes over many tasks

    def __post_init__(self):
        if self.strategy not in STRATEGIES:
            raise ValueError(f"strategy must be one of {STRATEGIES}")


@dataclass(frozen=True)
class RankConfig:
    rule: str = "entropy"  # or energy, fixed
    keep: int | None = None
    fraction: float = 0.9
    refresh: str = "each"  # or first
    max_keep_fraction: float | None = None


@dataclass(frozen=True)
class FillConfig:
    interior: str = "linear"
    edge: str = "zero"  # or nearest, linear


@dataclass(frozen=True)
class RecoverConfig:
    sign: SignConfig = field(default_factory=SignConfig)
    rank: RankConfig = field(default_factory=RankConfig)
    fill: FillConfig = field(default_factory=FillConfig)
    eps: float = 1e-6
    max_iter: int = 200
    norm: str = "per_cell"  # or per_block
    path: str = "auto"  # or grouped, expr
    max_group_bytes: int = 256 << 20


@dataclass(frozen=True)
class StreamConfig:
    bucket: str = "1 hour"
    watermark: str = "2 hours"
    window_rows: int | None = 256
    timers: bool = False  # silent groups are filled, too, as the watermark passes their buckets
