"""Pivots from histograms, their union, and partition tables from the union. Small data only: numpy on the driver or in one task."""

from __future__ import annotations

import numpy as np

from ..model import PartitionTable, Pivots, collapse


def _cut(lo: np.ndarray, hi: np.ndarray, mass: np.ndarray, k: int) -> np.ndarray:
    """k + 1 edges of equal mass over disjoint pieces in order, linear inside a piece."""
    has = mass > 0
    lo, hi, mass = lo[has], hi[has], mass[has]
    after = np.cumsum(mass)
    targets = after[-1] * np.arange(k + 1) / k
    at = np.minimum(np.searchsorted(after, targets * (1 - 1e-15)), len(mass) - 1)
    inside = np.clip((targets - (after[at] - mass[at])) / mass[at], 0, 1)
    edges = np.minimum(lo[at] + inside * (hi[at] - lo[at]), hi[at])  # rounding may not pass the piece's end
    edges[0], edges[-1] = lo[0], hi[-1]
    return np.maximum.accumulate(edges)


def sample_pivots(bounds, counts, k: int, oob=(), weight: float = 1.0) -> Pivots | None:
    """Pivots of a histogram (bounds of its bins, counts), with keys outside the bins as atoms of one ``weight``."""
    bounds, counts, oob = np.asarray(bounds, float), np.asarray(counts, float), np.asarray(oob, float)
    lo, hi, mass = bounds[:-1], bounds[1:], counts
    if len(oob):
        lo, hi, mass = np.concatenate([lo, oob]), np.concatenate([hi, oob]), np.concatenate([mass, np.full(len(oob), weight)])
        order = np.lexsort((hi, lo))
        lo, hi, mass = lo[order], hi[order], mass[order]
    return Pivots(float(mass.sum()), tuple(_cut(lo, hi, mass, k).tolist())) if mass.sum() > 0 else None


def bootstrap_pivots(keys, k: int) -> Pivots | None:
    """Pivots of keys alone: no table exists yet."""
    keys = np.sort(np.asarray(keys, float))
    return Pivots(float(len(keys)), tuple(_cut(keys, keys, np.ones(len(keys)), k).tolist())) if len(keys) else None


def cdf(parts: list[Pivots], x: np.ndarray, right: bool = True) -> np.ndarray:
    """Mass at or below x (below x if not ``right``)."""
    total = np.zeros(len(x))
    for p in parts:
        edges, share = np.array(p.edges), p.mass / max(1, len(p.edges) - 1)
        # the last edge at or below x: pieces before it lie below x whole, and of the next one a part
        at = np.searchsorted(edges, x, side="right" if right else "left") - 1
        inside = np.clip(at, 0, len(edges) - 2)
        width = edges[inside + 1] - edges[inside]
        part = np.clip((x - edges[inside]) / np.where(width > 0, width, 1), 0, 1)
        total += share * np.where(at < 0, 0, np.where(at >= len(edges) - 1, len(edges) - 1, inside + part))
    return total


def union_pivots(parts: list[Pivots | None], k: int) -> Pivots | None:
    """Pivots of all parts together: their distribution functions add up, and the sum is cut again into k pieces."""
    parts = [p for p in parts if p is not None]
    if not parts:
        return None
    x = np.unique(np.concatenate([p.edges for p in parts]))
    at, below = cdf(parts, x), cdf(parts, x, right=False)
    # between two breakpoints mass is uniform; at a breakpoint it may jump
    lo = np.stack([x, x], axis=1).reshape(-1)[:-1]
    hi = np.stack([x, np.append(x[1:], x[-1])], axis=1).reshape(-1)[:-1]
    mass = np.stack([at - below, np.append(below[1:] - at[:-1], 0)], axis=1).reshape(-1)[:-1]
    mass = np.where(mass > 1e-9, mass, 0)
    return Pivots(float(sum(p.mass for p in parts)), tuple(_cut(lo, hi, mass, k).tolist()))


def resample(pivots: Pivots, partitions: int, **names) -> PartitionTable:
    """Ranges of equal mass; equal bounds collapse, so that atoms give fewer partitions."""
    lo, hi, mass = pivots.pieces()
    return PartitionTable(collapse(_cut(lo, hi, mass, partitions)), **names)


def reduce_pivots(parts: list[Pivots | None], k: int, fanout: int = 64, topology: str = "tree") -> Pivots | None:
    """Union along a tree of the given fan-in, or all at once."""
    while topology == "tree" and len(parts) > fanout:
        parts = [union_pivots(parts[i : i + fanout], k) for i in range(0, len(parts), fanout)]
    return union_pivots(parts, k)


def message_bytes(k: int, children: int) -> int:
    """What a node of the tree receives in one round."""
    return (k + 1) * 8 * children


_NODE = "epoch int, node long, mass double, edges array<double>"


def rank_pivots(counters, tables: dict, k: int):
    """(epoch, node, mass, edges) of each rank, where its counters are: rows (epoch, rank, kind, pid, n_rows, keys) of kind
    ``count`` against the epoch's bounds, and of kind ``oob`` with held keys. ``tables``: bounds by epoch, some numbers each."""

    def local(table):
        column = lambda c: table.column(c).to_numpy()
        epoch, rank, oob = int(column("epoch")[0]), max(0, int(column("rank")[0])), column("kind") == "oob"
        keys = np.concatenate([np.zeros(0), *[np.asarray(x, float) for x in table.column("keys").to_pylist() if x]])
        bounds = tables.get(epoch)
        if bounds is None and not len(keys):
            return _nodes([])
        counts = np.zeros(0)
        if bounds is not None:
            counted = ~oob & (column("pid") >= 0)
            counts = np.bincount(column("pid")[counted].astype(int), weights=column("n_rows")[counted], minlength=len(bounds) - 1)
        got = sample_pivots(bounds if bounds is not None else (), counts, k, keys, float(column("n_rows")[oob].sum()) / max(1, len(keys)))
        return _nodes([] if got is None else [(epoch, rank, got)])

    return counters.select("epoch", "rank", "kind", "pid", "n_rows", "keys").groupBy("epoch", "rank").applyInArrow(local, _NODE)


def _nodes(rows: list):
    import pyarrow as pa

    return pa.table({
        "epoch": pa.array([e for e, _, _ in rows], pa.int32()), "node": pa.array([n for _, n, _ in rows], pa.int64()), "mass": pa.array([p.mass for _, _, p in rows], pa.float64()),
        "edges": pa.array([list(p.edges) for _, _, p in rows], pa.list_(pa.float64())),
    })


def tree_reduce(pivots_df, k: int, fanout: int = 64, top: int | None = None):
    """The same reduction on a DataFrame (epoch, node, mass, edges): one small shuffle a level, until one node is left.
    ``top``: the greatest node, counted if it is not known."""
    from pyspark.sql import functions as F

    def level(table):
        got = union_pivots([Pivots(float(m), tuple(e)) for m, e in zip(table.column("mass").to_pylist(), table.column("edges").to_pylist(), strict=True)], k)
        return _nodes([(table.column("epoch")[0].as_py(), table.column("node")[0].as_py(), got)])

    n = (pivots_df.agg(F.max("node")).first()[0] or 0) if top is None else top
    while n > 0:
        up = pivots_df.select(F.col("epoch").cast("int").alias("epoch"), F.floor(F.col("node") / fanout).cast("long").alias("node"), "mass", "edges")
        pivots_df = up.groupBy("epoch", "node").applyInArrow(level, _NODE)
        n //= fanout
    return pivots_df
