"""Blocks of vectors dealt to a grid of cells, in which queries meet data.

Data blocks carry their index beside the exact vectors. A data block is dealt to one column of the grid and sent to all of
its rows, a block of queries to one row and sent to all columns, so that every pair meets in one cell. A cell's rows are
sorted: its queries come first and are held, its data blocks are then read one by one. The grid's rows are as few as keep a
cell's queries under ``QUERY_BYTES``, and its columns at most as many as make the copies of the queries and the cells' results half
as large as the data (``grid``). A cell returns each query's best few as arrays, which are staged in the shared folder and merged for
each block of queries.
Neither the queries nor the data is broadcast or gathered, and no step depends on an estimate of their size.

In a cell, the index turns into a matrix product that no pair among the best falls short of by more than its error bound
allows; only pairs that reach their query's limit, which follows the kth best found so far, are computed exactly.

Defined cases: vectors that are null or hold a null or non-finite component take no part, nor do rows without an id;
vectors are compared with those of their own length; repeated rows are candidates each, a repeated query id is
answered once, for its least vector; extra columns are left out.
"""

from __future__ import annotations

from contextlib import contextmanager

import numpy as np
import pyarrow as pa

from .shared import shuffle_width, staged

BLOCK_ROWS, QUERY_ROWS = 2048, 512
BLOCK_BYTES = 4 << 20
#: Of queries in a cell, as doubles; it holds them as they are stored, beside what ``prepare`` makes of them. Of data in a column
#: at least.
QUERY_BYTES, COLUMN_BYTES = 128 << 20, 256 << 10
_EXACT_BYTES, _WAITING, _SETTLED = 1 << 20, 1 << 18, 1 << 14
#: Of an Arrow batch: the JVM and a worker hold several copies of one, besides the JVM's sort.
_BATCH_BYTES = 4 << 20
_TILE = 512  # queries to a matrix product, whose result is to stay in a core's cache
_BLOCK = "dim int, number long, place long, ids binary, data binary, extra binary"
_FOUND = "number long, ids binary, at binary, found binary, scores binary"


def _valid(ids: pa.Array, vectors: pa.Array, keep_zero: bool):
    """(dimension, ids, matrix) for each length of vector present."""
    if not pa.types.is_list(vectors.type):
        vectors = vectors.cast(pa.list_(vectors.type.value_type))
    lengths = vectors.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
    ok = ids.is_valid().to_numpy(zero_copy_only=False) & (lengths > 0)
    for dim in np.unique(lengths[ok]):
        at = np.flatnonzero(ok & (lengths == dim))
        flat = vectors.take(pa.array(at)).flatten().cast(pa.float64()).to_numpy(zero_copy_only=False)
        matrix = np.asarray(flat, float).reshape(len(at), int(dim))
        fine = np.isfinite(matrix).all(axis=1)
        if not keep_zero:
            fine &= (matrix != 0).any(axis=1)
        if fine.any():
            yield int(dim), ids.take(pa.array(at[fine])).to_numpy(zero_copy_only=False).astype(np.int64), matrix[fine]


def _packed(matrix: np.ndarray) -> bytes:
    """As 4-byte floats where that loses nothing."""
    with np.errstate(over="ignore"):
        short = matrix.astype(np.float32)
    return (short if np.array_equal(short, matrix) else matrix).tobytes()


def _unpacked(data, rows: int, dim: int) -> np.ndarray:
    return np.frombuffer(data, np.float32 if len(data) == 4 * rows * dim else np.float64).reshape(rows, dim)


def blocks(rows, index, keep_zero: bool, size: int = BLOCK_ROWS):
    """``index(matrix)`` -> bytes kept beside a block of (id, vector) rows; ``place`` deals blocks evenly."""

    def run(batches):
        from pyspark import TaskContext

        task, number, held = TaskContext.get().partitionId(), 0, {}

        def block(dim: int, ids: np.ndarray, matrix: np.ndarray):
            nonlocal number
            number += 1
            values = ([dim], [(task << 32) + number], [task + number], [ids.tobytes()], [_packed(matrix)], [index(matrix)])
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(values, kinds, strict=True)], [x.split()[0] for x in _BLOCK.split(", ")])

        for batch in batches:
            for dim, ids, matrix in _valid(batch.column(0), batch.column(1), keep_zero):
                old, most = held.get(dim), max(1, min(size, BLOCK_BYTES // (8 * dim)))
                if old is not None:
                    ids, matrix = np.concatenate([old[0], ids]), np.concatenate([old[1], matrix])
                low = 0
                while len(ids) - low >= most:
                    yield block(dim, ids[low : low + most], matrix[low : low + most])
                    low += most
                held[dim] = ids[low:], matrix[low:]
        for dim, (ids, matrix) in held.items():
            if len(ids):
                yield block(dim, ids, matrix)

    return rows.mapInArrow(run, _BLOCK)


def grid(data: int, queries: int, results: int, width: int) -> tuple[int, int]:
    """Columns and rows of the grid for so many bytes."""
    rows = max(1, -(-queries // QUERY_BYTES))
    return max(1, min(width, data // COLUMN_BYTES, data // max(1, 2 * (queries + results)))), rows


def pieces(n: int, size: int = QUERY_ROWS):
    """Slices of so many rows, so that what is made of them on the way stays small."""
    return (slice(low, min(low + size, n)) for low in range(0, n, size))


@contextmanager
def small_batches(spark):
    """Spark reads this limit when a query runs: what runs meanwhile gets batches of ``_BATCH_BYTES``, or less if the session says so."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(before) > _BATCH_BYTES:
        spark.conf.set(key, str(_BATCH_BYTES))
    try:
        yield
    finally:
        spark.conf.set(key, before)


class _Cell:
    """The queries of a cell, taken out of ``held``, and their best so far. ``best`` holds badness: distances, or inner products less than zero."""

    def __init__(self, method, dim: int, k: int, held: list):
        self.method, self.dim, self.k = method, dim, k
        self.numbers, self.own = [x[0] for x in held], [x[1] for x in held]
        self.ids, self.queries = np.concatenate(self.own), np.concatenate([x[2] for x in held])
        held.clear()
        self.ready = method.prepare(self.queries)
        self.best, self.found = np.full((len(self.ids), k), np.nan), np.zeros((len(self.ids), k), np.int64)
        self.beyond, self.waiting, self.many = [], [], 0

    def meet(self, ids: np.ndarray, matrix: np.ndarray, index) -> None:
        if self.method.apart(matrix, self.ready):
            for low in range(0, len(self.ids), QUERY_ROWS):
                q, found, scores = self.method.visit(ids, matrix, index, self.ids[low : low + QUERY_ROWS], self.queries[low : low + QUERY_ROWS].astype(float), b"", self.k)
                self.beyond.append((q + low, found, scores))
            return
        side, header = self.method.data_side(index, len(ids), self.dim)
        side, sound, wide = np.ascontiguousarray(side.T), np.isfinite(side).all(), -(-len(ids) // 8) * 8
        sums, reach = np.empty((_TILE, len(ids)), np.float32), np.zeros((_TILE, wide), bool)
        for low in range(0, len(self.ids), _TILE):
            part = slice(low, min(low + _TILE, len(self.ids)))
            n = part.stop - low
            asked, limits = self.method.query_side(header, self.ready, part)
            np.matmul(asked, side, out=sums[:n])
            if not (sound and np.isfinite(asked).all()):
                sums[:n] = np.inf
            worst = self.best[part, -1].copy()
            first = self._first(sums, ids, matrix, worst, low)
            with np.errstate(invalid="ignore", over="ignore"):
                limit = limits(worst).astype(np.float32)
            # what cannot be compared counts as reaching the limit
            limit[np.isnan(limit)] = -np.inf
            np.greater_equal(sums[:n], limit[:, None], out=reach[:n, : len(ids)])
            if first is not None:
                reach[first] = True
            words = np.flatnonzero(reach[:n].reshape(-1).view(np.uint64))
            word, bit = np.nonzero(reach[:n].reshape(-1, 8)[words])
            q, x = np.divmod(words[word] * 8 + bit, wide)
            other = ids[x] != self.ids[q + low]
            if other.any():
                self._take(q[other] + low, x[other], ids, matrix, worst[q[other]])
            if self.many > 4 * len(self.ids) + _WAITING:
                self._settle()
        if self.many > 4 * len(self.ids):
            self._settle()

    def _first(self, sums: np.ndarray, ids: np.ndarray, matrix: np.ndarray, worst: np.ndarray, low: int):
        """For queries that have not k yet, the nearest by the index among some rows: where they are. Sets ``worst``."""
        fresh = np.flatnonzero(np.isnan(worst))
        if not len(fresh) or len(ids) <= 4 * self.k:
            return None
        some = sums[fresh, : min(512, len(ids))]
        x = np.argpartition(-some, 2 * self.k, axis=1)[:, : 2 * self.k]
        q = np.repeat(fresh, x.shape[1])
        bad = self._exact(q + low, x.reshape(-1), matrix)
        bad[ids[x.reshape(-1)] == self.ids[q + low]] = np.inf
        worst[fresh] = np.partition(bad.reshape(x.shape), self.k - 1, axis=1)[:, self.k - 1]
        return q, x.reshape(-1)

    def _exact(self, q: np.ndarray, x: np.ndarray, matrix: np.ndarray) -> np.ndarray:
        step = max(1, _EXACT_BYTES // (8 * self.dim))
        parts = [self.method.exact(self.queries[q[i : i + step]].astype(float), matrix[x[i : i + step]].astype(float)) for i in range(0, len(q), step)]
        return np.concatenate(parts) if parts else np.zeros(0)

    def _take(self, q: np.ndarray, x: np.ndarray, ids: np.ndarray, matrix: np.ndarray, worst: np.ndarray) -> None:
        bad = self._exact(q, x, matrix)
        found = ids[x]
        near = ~(bad > worst) & ~((bad == self.best[q, -1]) & (found > self.found[q, -1]))
        self.waiting.append((q[near], bad[near], found[near]))
        self.many += int(near.sum())

    def _settle(self) -> None:
        """Merge what waits into the best: rarely, since that sorts the best again, and limits change little between."""
        if not self.waiting:
            return
        q, bad, ids = (np.concatenate(c) for c in zip(*self.waiting, strict=True))
        self.waiting, self.many = [], 0
        order = np.argsort(q, kind="stable")
        q, bad, ids = q[order], bad[order], ids[order]
        for part in pieces(len(self.ids), _SETTLED):
            own = slice(*np.searchsorted(q, (part.start, part.stop)))
            if own.stop > own.start:
                self._merge(q[own], bad[own], ids[own])

    def _merge(self, q: np.ndarray, bad: np.ndarray, ids: np.ndarray) -> None:
        touched = np.unique(q)
        all_q = np.concatenate([np.repeat(touched, self.k), q])
        all_bad = np.concatenate([self.best[touched].reshape(-1), bad])
        all_ids = np.concatenate([self.found[touched].reshape(-1), ids])
        order = np.lexsort((all_ids, all_bad, all_q))  # places not filled yet are not numbers, which come last
        all_q = all_q[order]
        rank = np.arange(len(order)) - np.searchsorted(all_q, all_q)
        kept = rank < self.k
        self.best[all_q[kept], rank[kept]] = all_bad[order[kept]]
        self.found[all_q[kept], rank[kept]] = all_ids[order[kept]]

    def results(self):
        """(number, query ids, places, ids, scores) for each block of queries."""
        self._settle()
        low = 0
        for number, own in zip(self.numbers, self.own, strict=True):
            part = slice(low, low + len(own))
            at, place = np.nonzero(~np.isnan(self.best[part]))
            got = [(at, self.found[part][at, place], self.method.scores(self.best[part][at, place]))]
            for q, ids, scores in self.beyond:
                mine = (q >= low) & (q < part.stop)
                got.append((q[mine] - low, ids[mine], scores[mine]))
            at, ids, scores = (np.concatenate([x[i] for x in got]) for i in range(3))
            if len(at):
                yield number, own, at.astype(np.int32), ids, scores
            low = part.stop


def search(rows, modulus: int, k: int, method, id_column: str = "vec_id", column: str = "embedding"):
    """query_id, rank, vec_id, score for queries whose id is divisible by ``modulus``.

    ``method`` (a module) has ``index(matrix)`` -> bytes; ``data_side(index, n, dim)`` -> (float matrix, header);
    ``prepare(queries as stored)``; ``query_side(header, prepared, slice)`` -> (float matrix, kth badness -> limits of the products);
    ``exact(queries, vectors)`` -> badness of each pair; ``scores(badness)``; ``apart(vectors, prepared)``, whether a block is to
    be visited by ``visit`` instead; ``SCORE``, ``DESCENDING`` and ``KEEP_ZERO``.
    """
    from pyspark.sql import functions as F

    rows = rows.select(F.col(id_column).cast("long").alias("vec_id"), F.col(column).alias("embedding"))
    # only vectors that take part may stand for a query id
    fine = F.forall("embedding", lambda x: F.coalesce(F.abs(x.cast("double")) < float("inf"), F.lit(False)))
    if not method.KEEP_ZERO:
        fine &= F.exists("embedding", lambda x: x.cast("double") != 0)
    is_query = F.col("vec_id") % modulus == 0
    asked = rows.filter(is_query & (F.size("embedding") > 0) & fine).groupBy("vec_id").agg(F.min("embedding").alias("embedding"))
    total = rows.filter(F.size("embedding") > 0).select(F.size("embedding").cast("long").alias("n"), is_query.alias("q"))
    total = total.agg(F.sum("n").alias("data"), F.sum(F.when(F.col("q"), F.col("n"))).alias("queries"), F.count(F.when(F.col("q"), 1)).alias("n")).first()
    across, down = grid(8 * (total.data or 0), 8 * (total.queries or 0), 20 * k * total.n, shuffle_width(rows.sparkSession))

    def dealt(to, kind: int, own: int, others: int, cell):
        to = to.withColumn("own", F.pmod("place", F.lit(own))).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(others - 1))))
        return to.select(cell.cast("int").alias("cell"), "dim", F.lit(kind).alias("kind"), "number", "ids", "data", "extra")

    data = dealt(blocks(rows, method.index, method.KEEP_ZERO), 1, across, down, F.col("own") * down + F.col("other"))
    queries = dealt(blocks(asked, lambda m: b"", method.KEEP_ZERO, QUERY_ROWS), 0, down, across, F.col("other") * down + F.col("own"))
    kind, descending = method.SCORE, method.DESCENDING

    def meet(batches):
        now, held, cell = None, [], None

        def told():
            names = [x.split()[0] for x in _FOUND.split(", ")]
            for number, own, at, ids, scores in cell.results() if cell else ():
                values = [pa.array([number], pa.int64()), *(pa.array([x.tobytes()], pa.binary()) for x in (own, at, ids, scores))]
                yield pa.RecordBatch.from_arrays(values, names)

        for batch in batches:
            for i in range(batch.num_rows):
                place, dim, kind, number = (batch.column(c)[i].as_py() for c in range(4))
                ids = np.frombuffer(batch.column(4)[i].as_buffer(), np.int64)
                matrix = _unpacked(batch.column(5)[i].as_buffer(), len(ids), dim)
                if (place, dim) != now:
                    yield from told()
                    now, held, cell = (place, dim), [], None
                if kind == 0:
                    held.append((number, ids.copy(), matrix.copy()))
                elif held or cell:
                    if cell is None:
                        cell = _Cell(method, dim, k, held)
                    cell.meet(ids, matrix, batch.column(6)[i].as_buffer())
        yield from told()

    def merge(table):
        at, ids, scores, own = [], [], [], None
        for number, own_, at_, ids_, scores_ in zip(*(table.column(c) for c in range(5)), strict=True):
            own = np.frombuffer(own_.as_buffer(), np.int64)
            at.append(np.frombuffer(at_.as_buffer(), np.int32))
            ids.append(np.frombuffer(ids_.as_buffer(), np.int64))
            scores.append(np.frombuffer(scores_.as_buffer(), np.float64 if kind == "double" else np.int64))
        at, ids, scores = np.concatenate(at), np.concatenate(ids), np.concatenate(scores)
        order = np.lexsort((ids, ~scores if descending else scores, at))
        at, ids, scores = at[order], ids[order], scores[order]
        rank = np.arange(len(at)) - np.searchsorted(at, at)
        kept = rank < k
        return pa.table({"query_id": own[at[kept]], "rank": pa.array(rank[kept] + 1, pa.int32()), "vec_id": ids[kept], "score": scores[kept]})

    cells = data.unionByName(queries).repartitionById(across * down, F.col("cell")).sortWithinPartitions("cell", "dim", "kind", "number")
    with small_batches(rows.sparkSession):
        found = staged(cells.mapInArrow(meet, _FOUND), "found")
    return found.groupBy("number").applyInArrow(merge, f"query_id long, rank int, vec_id long, score {kind}")
