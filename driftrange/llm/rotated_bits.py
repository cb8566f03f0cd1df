"""Approximate nearest neighbours with randomly rotated codes.

A vector less its block's mean, scaled to length one and rotated by a random orthogonal matrix, keeps ``BITS`` bits per
dimension, its sign first, with two correction scalars: its distance from the mean and the inner product of the code with
what it stands for. A query is rotated likewise; its inner products with all codes of a block are one matrix product. The
estimate's error is bounded by a multiple (``EPSILON``) of its deviation, so that only vectors whose lowest possible
distance is within the kth distance found so far are reranked by the exact one.

With the sign alone the deviation is 0.09 of the lengths at 64 dimensions, which leaves a large share of all pairs to the rerank
where vectors have no near neighbours; with four bits it is 0.012.
"""

from __future__ import annotations

import sys
from functools import lru_cache

import numpy as np

from . import vectors

EPSILON = 2.5
BITS = 4
#: Of sums in 4-byte floats, as a share of the lengths.
_SLACK = 1e-5
SCORE, DESCENDING, KEEP_ZERO = "double", False, False


@lru_cache(maxsize=4)
def rotation(dim: int, seed: int = 7) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def _centred(codes: np.ndarray) -> np.ndarray:
    """Codes as directions of length one."""
    values = codes - (0.5 * (1 << BITS) - 0.5)
    return values / np.linalg.norm(values, axis=1, keepdims=True)


def index(matrix: np.ndarray) -> bytes:
    """mean | distances | inner products with the codes | codes, two to a byte."""
    mean = matrix.mean(axis=0)
    rest = matrix - mean
    norm = np.linalg.norm(rest, axis=1)
    unit = rest / np.where(norm > 0, norm, 1)[:, None] @ rotation(matrix.shape[1])
    step = np.abs(unit).max(axis=1, keepdims=True) / (1 << (BITS - 1))
    codes = np.clip(np.floor(unit / np.where(step > 0, step, 1)) + (1 << (BITS - 1)), 0, (1 << BITS) - 1).astype(np.uint8)
    own = (_centred(codes) * unit).sum(axis=1)
    if codes.shape[1] % 2:
        codes = np.concatenate([codes, np.zeros((len(codes), 1), np.uint8)], axis=1)
    return mean.tobytes() + norm.tobytes() + np.where(own > 0, own, 1).tobytes() + (codes[:, ::2] | (codes[:, 1::2] << 4)).tobytes()


def data_side(index, n: int, dim: int):
    """From the index alone: corrected codes, bounds of their errors and squared distances from the mean, to scale."""
    numbers = np.frombuffer(index, count=dim + 2 * n)
    mean, norm, own = numbers[:dim], numbers[dim : dim + n], numbers[dim + n :]
    packed = np.frombuffer(index, np.uint8, offset=8 * (dim + 2 * n)).reshape(n, -1)
    codes = np.stack([packed & 15, packed >> 4], axis=2).reshape(n, -1)[:, :dim]
    scale = max(norm.max(), sys.float_info.min)
    norm = norm / scale
    error = np.sqrt(np.maximum(1 - own**2, 0)) / own * min(EPSILON / np.sqrt(max(dim - 1, 1)), 1)
    side = np.concatenate([_centred(codes) * (norm / own)[:, None], (norm * error)[:, None], -(norm**2)[:, None] / 2], axis=1)
    return side.astype(np.float32), (mean @ rotation(dim), scale)


def prepare(queries: np.ndarray) -> np.ndarray:
    turned = np.empty(queries.shape)
    for part in vectors.pieces(len(queries)):
        turned[part] = queries[part].astype(float) @ rotation(queries.shape[1])
    return turned


def query_side(header, turned: np.ndarray, part: slice):
    """A pair's product is at least (length^2 - distance^2) / 2, to scale, where the error is within its bound."""
    mean, scale = header
    rest = turned[part] - mean
    length = np.linalg.norm(rest, axis=1)
    larger = np.maximum(length, scale)
    asked = np.concatenate([rest / larger[:, None], (length / larger)[:, None], (scale / larger)[:, None]], axis=1).astype(np.float32)

    def limits(kth: np.ndarray) -> np.ndarray:
        return (length / scale * (length / larger) - kth / scale * (kth / larger)) / 2 - _SLACK * (1 + length / larger * length / scale)

    return asked, limits


def exact(queries: np.ndarray, found: np.ndarray) -> np.ndarray:
    return np.sqrt(((found - queries) ** 2).sum(axis=1))


def scores(badness: np.ndarray) -> np.ndarray:
    return badness


def apart(matrix: np.ndarray, prepared: np.ndarray) -> bool:
    return False


def nearest(rows, modulus: int = 100, k: int = 10, id_column: str = "vec_id", column: str = "embedding"):
    """Each query's k nearest found, by Euclidean distance of the original vectors. Zero vectors take no part."""
    return vectors.search(rows, modulus, k, sys.modules[__name__], id_column, column)
