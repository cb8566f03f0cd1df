"""Pivots and partition tables: the small objects that travel instead of keys."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass(frozen=True)
class Pivots:
    """k pieces of equal mass between k + 1 edges, each piece uniform, a piece without width an atom."""

    mass: float
    edges: tuple[float, ...]

    def pieces(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        e = np.array(self.edges)
        return e[:-1], e[1:], np.full(len(e) - 1, self.mass / max(1, len(e) - 1))


@dataclass(frozen=True)
class PartitionTable:
    """Contiguous ranges [bounds[i], bounds[i + 1]), the last one closed; bounds rise strictly."""

    bounds: tuple[float, ...]
    version: int = 0
    epoch: int | None = None
    reason: str = "bootstrap"
    extra: dict = field(default_factory=dict, compare=False)

    def __post_init__(self):
        if any(b <= a for a, b in zip(self.bounds, self.bounds[1:], strict=False)):
            raise ValueError("bounds must rise strictly; collapse atoms first")

    @property
    def partitions(self) -> int:
        return len(self.bounds) - 1

    def locate(self, keys: np.ndarray) -> np.ndarray:
        """Partition of each key, -1 below, ``partitions`` above."""
        at = np.searchsorted(self.bounds, keys, side="right") - 1
        at[keys == self.bounds[-1]] = self.partitions - 1
        return at

    def extended(self, low: float, high: float) -> PartitionTable:
        """The same table with its ends moved out to cover low and high."""
        b = list(self.bounds)
        b[0], b[-1] = min(b[0], low), max(b[-1], high)
        return PartitionTable(tuple(b), self.version, self.epoch, self.reason)


def collapse(bounds) -> tuple[float, ...]:
    """Equal bounds become one; a single value gets a range of its own."""
    out = sorted({float(b) for b in bounds})
    return tuple(out) if len(out) > 1 else (out[0], float(np.nextafter(out[0], np.inf)))
