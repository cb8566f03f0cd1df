"""Exact top-k search with a vector-approximation file.

Every dimension of a block is cut into 256 cells of one width, and a vector is kept as its cell numbers, a byte each, and its
distance from the centre of its cells. Inner products with the centres are one matrix product for a block; that distance times
the query's length bounds by how much the inner product itself can be larger. Exact vectors are read only where the bound
reaches the kth best score found so far, which makes the result exact.

Sums of whole numbers below 2^53 are exact in double. Where a block's components are so large that sums may pass that, the
block is scanned in Python's integers, without bounds; a score beyond 64 bits raises an OverflowError.
"""

from __future__ import annotations

import sys

import numpy as np

from . import vectors

CELLS = 256
SCORE, DESCENDING, KEEP_ZERO = "long", True, True


def whole(matrix: np.ndarray) -> np.ndarray:
    """floor(256 x), exact in double."""
    return np.floor(matrix * 256.0)


def _centres(cells: np.ndarray, low: np.ndarray, width: np.ndarray) -> np.ndarray:
    return low + (cells + 0.5) * width


def index(matrix: np.ndarray) -> bytes:
    """lowest value | width of a cell in each dimension | distances from the centres | cells of the whole-number vectors."""
    values = whole(matrix)
    low = values.min(axis=0)
    width = (values.max(axis=0) - low) / CELLS
    cells = np.clip((values - low) // np.where(width > 0, width, 1), 0, CELLS - 1).astype(np.uint8)
    away = np.linalg.norm(values - _centres(cells, low, width), axis=1)
    return low.tobytes() + width.tobytes() + away.tobytes() + cells.tobytes()


def data_side(index, n: int, dim: int):
    """From the approximation alone: centres and distances from them, to scale."""
    numbers = np.frombuffer(index, count=2 * dim + n)
    low, width, away = numbers[:dim], numbers[dim : 2 * dim], numbers[2 * dim :]
    centres = _centres(np.frombuffer(index, np.uint8, offset=8 * len(numbers)).reshape(n, dim), low, width)
    scale = max((np.linalg.norm(centres, axis=1) + away).max(), 1.0)
    return (np.concatenate([centres, away[:, None]], axis=1) / scale).astype(np.float32), scale


def prepare(queries: np.ndarray):
    """Queries as stored | lengths | the largest component."""
    length, most = np.empty(len(queries)), 0.0
    for part in vectors.pieces(len(queries)):
        values = whole(queries[part].astype(float))
        length[part] = np.maximum(np.linalg.norm(values, axis=1), 1.0)
        most = max(most, np.abs(values).max())
    return queries, length, most


def query_side(scale: float, prepared, part: slice):
    """Directions with a one for the distance. A pair's product is at least its score, to scale, less what sums in 4-byte floats may lose."""
    queries, length = prepared[0][part], prepared[1][part]
    asked = np.ones((len(queries), queries.shape[1] + 1), np.float32)
    asked[:, :-1] = whole(queries.astype(float)) / length[:, None]
    slack = (asked.shape[1] + 8) * 2.0**-23
    return asked, lambda kth: -kth / length / scale - slack


def exact(queries: np.ndarray, found: np.ndarray) -> np.ndarray:
    return -(whole(found) * whole(queries)).sum(axis=1)


def scores(badness: np.ndarray) -> np.ndarray:
    return (-badness).astype(np.int64)


def apart(matrix: np.ndarray, prepared) -> bool:
    return not np.abs(whole(matrix.astype(float))).max(initial=0.0) * prepared[2] * matrix.shape[1] < 2.0**53


def visit(ids, matrix, index, query_ids, queries, _, k):
    """(query numbers, ids, scores) of a block whose sums may pass 2^53."""
    return _in_integers(ids, matrix.astype(float), query_ids, whole(queries), k)


def _in_integers(ids, matrix, query_ids, queries, k):
    """Each query's k best of a block, in integers of any size."""
    rows, found = [[int(x) for x in row] for row in whole(matrix)], []
    for j, q in enumerate([[int(x) for x in row] for row in queries]):
        scores = ((-sum(a * b for a, b in zip(q, row, strict=True)), int(i)) for i, row in zip(ids, rows, strict=True) if i != query_ids[j])
        found += [(j, i, -s) for s, i in sorted(scores)[:k]]
    if any(not -(1 << 63) <= s < 1 << 63 for _, _, s in found):
        raise OverflowError("an inner product is beyond 64 bits")
    return tuple(np.array([x[c] for x in found], np.int64) for c in range(3))


def top(rows, modulus: int = 50, k: int = 5, id_column: str = "vec_id", column: str = "embedding"):
    """Each query's k highest inner products of whole-number vectors, exactly."""
    return vectors.search(rows, modulus, k, sys.modules[__name__], id_column, column)
