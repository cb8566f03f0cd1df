"""Parameters of the adaptive layout."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Options:
    partitions: int = 8
    receivers: int | None = None  # fewer tasks than partitions; a task then holds neighbouring partitions
    ranks: int = 4
    pivots: int = 512
    rebalance_per_epoch: int = 6
    oob_capacity: int = 512
    bootstrap_rows: int = 2048
    fanout: int = 64
    subpartitions: int = 1
    stray_policy: str = "separate"  # mix | separate | drain
    inflight_lag: int = 0  # rows of a round that still travel when the next table comes
    sort_segments: bool = True
    segment_rows: int = 1_000_000
    estimator: str = "hist"  # hist | exact | kll | gk | reservoir
    topology: str = "tree"  # tree | flat
    drift_threshold: float | None = None
    signal_column: str | None = None
    async_replan: bool = False


def memory_footprint(partitions: int, oob_items: int = 512, record_bytes: int = 64, memtable_bytes: int = 12_000_000, shuffle_bytes: int = 2_000_000) -> int:
    """Bytes a rank holds: shuffle buffers, two memtables, table and counters of 4 bytes a partition, held records."""
    return shuffle_bytes + 2 * memtable_bytes + 4 * partitions + 4 * partitions + oob_items * record_bytes
