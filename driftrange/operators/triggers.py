"""When to recompute the partition table. A trigger looks at a round's statistics and names its reason, or none."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class RoundStats:
    first: bool = False  # no table yet
    max_oob: int = 0  # held keys of the fullest rank
    loads: tuple[int, ...] = ()  # rows per partition since the last table
    position: float = 0.0  # share of the epoch seen, 0 to 1
    signal: bool = False
    rounds_since: int = 0


@dataclass(frozen=True)
class BootstrapTrigger:
    def __call__(self, s: RoundStats) -> str | None:
        return "bootstrap" if s.first else None


@dataclass(frozen=True)
class OobTrigger:
    capacity: int = 512

    def __call__(self, s: RoundStats) -> str | None:
        return "oob" if s.max_oob >= self.capacity else None


@dataclass(frozen=True)
class IntervalTrigger:
    every: int = 1  # rounds

    def __call__(self, s: RoundStats) -> str | None:
        return "interval" if s.rounds_since >= self.every else None


@dataclass(frozen=True)
class SignalTrigger:
    def __call__(self, s: RoundStats) -> str | None:
        return "signal" if s.signal else None


@dataclass(frozen=True)
class DriftTrigger:
    theta: float = 0.5

    def __call__(self, s: RoundStats) -> str | None:
        return "drift" if s.loads and np.mean(s.loads) > 0 and np.std(s.loads) / np.mean(s.loads) > self.theta else None


def first_reason(triggers, stats: RoundStats) -> str | None:
    return next((r for t in triggers if (r := t(stats))), None)
