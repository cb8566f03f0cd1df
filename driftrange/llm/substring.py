"""Substring deduplication: windows of words that start at more than one place.

1. A count-min sketch of all windows is built in parts: each block adds its windows to its own sketch, kept sparse
   as sorted cell numbers of every row of the sketch; the parts are merged by ranges of cells, and each block gets
   back which of its cells hold two or more. The sketch is as wide as the corpus needs, is nowhere held whole, and
   only overestimates, so that no repeated window is lost.
2. A second pass groups exactly (by 128-bit hashes) the windows whose estimate, the least of their cells, is two or more.
3. Words covered by a repeated window are removed.

Texts cross the network as compressed blocks; a window that is estimated unique never does. A passage with very
many copies appears once per block in the merge, not once per copy.

Defined cases: null and empty texts have no words; a text shorter than a window keeps all of them; repeated rows
are places of their own, so that all their windows repeat; extra columns stay (``remove``) or are left out.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from . import textkit as tk
from .bpe import release
from .shared import shuffle_width

SKETCH_ROWS = 2
CELLS_PER_WINDOW = 16
BLOCK_BYTES = 8 << 20
_U = np.uint64
_ROW = "block long, bucket int, body binary"
_NOTE = 1 << 30


def _table(block: int, buckets: list[int], bodies: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"block": pa.array([block] * len(buckets), pa.int64()), "bucket": pa.array(buckets, pa.int32()), "body": pa.array(bodies, pa.binary())})


class Block:
    """Words and windows of one block of texts."""

    def __init__(self, column: pa.Array, width: int, hashed: bool = True):
        self.texts, self.width = tk.Texts(column), width
        self.starts, self.ends, self.first = self.texts.words()
        if hashed:
            self.hash, self.begins = tk.runs(self.texts.hashes(self.starts, self.ends), self.first, width)
        else:
            self.begins = np.concatenate([[0], np.cumsum(np.maximum(np.diff(self.first) - width + 1, 0))])

    def second_hash(self) -> np.ndarray:
        return tk.runs(self.texts.hashes(self.starts, self.ends, 1), self.first, self.width, 1)[0]

    def covered(self, windows: np.ndarray) -> np.ndarray:
        """Words that a marked window covers."""
        n = np.diff(self.begins)
        at = np.flatnonzero(windows) + np.repeat(self.first[:-1] - self.begins[:-1], n)[windows]
        steps = np.zeros(len(self.starts) + 1, np.int64)
        steps[at] = 1  # a word begins one window at most
        steps[at + self.width] -= 1
        return np.cumsum(steps[:-1]) > 0

    def joined(self, removed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of all texts' kept words, joined by one space inside a text, and each text's first byte."""
        texts, kept = self.texts, np.flatnonzero(~removed)
        count = np.searchsorted(kept, self.first)
        more = np.ones(len(kept), bool)
        more[(count[1:] - 1)[np.diff(count) > 0]] = False
        steps = np.zeros(len(texts.data) + 1, np.int8)
        steps[self.starts[kept]] = 1
        steps[self.ends[kept]] -= 1
        stays = np.cumsum(steps[:-1], dtype=np.int8, out=steps[:-1]).view(bool)
        data = texts.data.copy()
        # a kept word before another one is followed by white space
        data[self.ends[kept[more]]] = 0x20
        stays[self.ends[kept[more]]] = True
        size = np.zeros(len(kept) + 1, np.int64)
        np.cumsum(self.ends[kept] - self.starts[kept] + more, out=size[1:])
        return data[stays], size[count]


def _cells(hashes: np.ndarray, row: int, bits: int) -> np.ndarray:
    return tk.mix(hashes + _U((row * 0x632BE59BD9B4E019) & ((1 << 64) - 1))) >> _U(64 - bits)


def _spread(cells: np.ndarray, bits: int) -> np.ndarray:
    """Cell numbers at the top of 64 bits, so that ranges of cells are buckets."""
    return cells << _U(64 - bits)


def _among(values: np.ndarray, items: np.ndarray) -> np.ndarray:
    """Which well-mixed values are among the sorted items. A table of low bits rules out most others at once."""
    mask = _U((1 << max(10, (8 * len(items)).bit_length())) - 1)
    seen = np.zeros(int(mask) + 1, bool)
    seen[items & mask] = True
    out = seen[values & mask]
    at = np.flatnonzero(out)
    place = np.searchsorted(items, values[at])
    out[at] = items[np.minimum(place, len(items) - 1)] == values[at] if len(items) else False
    return out


def _note(where: np.ndarray, of: np.ndarray, edges: np.ndarray) -> bytes:
    """Places of candidate windows, the number of each one's pair of hashes, and how many pairs each bucket was asked."""
    parts = [tk.planes(np.diff(where, prepend=0)), tk.planes(of), tk.planes(np.diff(edges))]
    return np.array([len(p) for p in parts], "<u4").tobytes() + b"".join(parts)


def _noted(note: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    ends = np.cumsum(np.frombuffer(note[:12], "<u4").astype(np.int64)) + 12
    where, of, sizes = (tk.from_planes(note[a:z]) for a, z in zip([12, *ends[:-1]], ends, strict=True))
    return np.cumsum(where), of, np.concatenate([[0], np.cumsum(sizes)])


def _bits(docs) -> int:
    from pyspark.sql import functions as F

    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return max(16, int(np.ceil(np.log2(max(1, size / 6 * CELLS_PER_WINDOW)))))


def judge(docs, width: int, finish, schema: str):
    """``finish(table, block, removed)`` -> table, for every block of ``docs``: ``removed`` marks words; ``table`` holds all columns."""
    spark = docs.sparkSession
    n, bits = 2 * shuffle_width(spark), _bits(docs)
    stride = _U(64 - bits)

    def sketch(batches):
        release()
        for ordinal, table in tk.blocks(batches, limit=BLOCK_BYTES):
            block, buckets, bodies = Block(tk.one(table, "text"), width), [], []
            for row in range(SKETCH_ROWS):
                cells, counts = np.unique(_cells(block.hash, row, bits), return_counts=True)
                edges, _ = tk.by_bucket(_spread(cells, bits), n)
                twice = counts > 1
                for b in range(n):
                    a, z = edges[b], edges[b + 1]
                    if z > a:
                        buckets.append(b * SKETCH_ROWS + row)
                        held = tk.deltas(cells[a:z])
                        bodies.append(np.uint32(len(held)).tobytes() + held + tk.pack(np.packbits(twice[a:z]).tobytes()))
            if buckets:
                yield _table(tk.block_id(ordinal, table), buckets, bodies)

    def merge(table: pa.Table) -> pa.Table:
        parts, twice = [], []
        for body in tk.one(table, "body").to_pylist():
            size = int(np.frombuffer(body[:4], np.uint32)[0])
            parts.append(tk.undeltas(body[4 : 4 + size]))
            twice.append(np.unpackbits(np.frombuffer(tk.unpack(body[4 + size :]), np.uint8), count=len(parts[-1])).astype(bool))
        cells, inverse = tk.grouped(np.concatenate(parts), bits)
        heavy = np.bincount(inverse, minlength=len(cells)) > 1
        heavy[inverse[np.concatenate(twice)]] = True
        said, at, bodies = heavy[inverse], 0, []
        for p in parts:
            bodies.append(tk.pack(np.packbits(said[at : at + len(p)]).tobytes()))
            at += len(p)
        return pa.table({"block": table.column("block"), "bucket": table.column("bucket"), "body": pa.array(bodies, pa.binary())})

    def estimated(block: Block, answers: dict[int, bytes]) -> np.ndarray:
        """Windows whose least cell holds two or more."""
        where = np.arange(len(block.hash))
        for row in range(SKETCH_ROWS):
            own = _cells(block.hash, row, bits)
            cells = tk.distinct(own)
            edges, _ = tk.by_bucket(_spread(cells, bits), n)
            heavy = np.zeros(len(cells), bool)
            for b in range(n):
                a, z = edges[b], edges[b + 1]
                if z > a:
                    heavy[a:z] = np.unpackbits(np.frombuffer(tk.unpack(answers[b * SKETCH_ROWS + row]), np.uint8), count=z - a).astype(bool)
            where = where[_among(own[where], cells[heavy])]
        return where

    def candidates(block: Block, answers: dict[int, bytes]):
        """Distinct candidate windows as sorted pairs of hashes, how many places each has, the places in order, and the
        number of each one's pair."""
        where = estimated(block, answers)
        one, two = block.hash[where], block.second_hash()[where]
        order = np.argsort(one)
        a, b = one[order], two[order]
        if ((a[1:] == a[:-1]) & (b[1:] != b[:-1])).any():
            order = np.lexsort((two, one))
            a, b = one[order], two[order]
        new = np.ones(len(a), bool)
        new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
        group = np.cumsum(new) - 1
        number = np.empty(len(order), np.int64)
        number[order] = group
        return a[new], b[new], np.bincount(group, minlength=int(new.sum())), where, number

    def replies(table: pa.Table) -> dict[int, bytes]:
        return dict(zip(table.column("bucket").to_pylist(), tk.one(table, "body").to_pylist(), strict=True)) if table.num_rows else {}

    def ask(texts: pa.Table, answers: pa.Table) -> pa.Table:
        release()
        blocks, buckets, bodies = [], [], []
        for number, body in zip(texts.column("block").to_pylist(), texts.column("body").to_pylist(), strict=True):
            block = Block(tk.one(tk.from_ipc(body), "text"), width)
            if not len(block.hash):
                continue
            one, two, many, where, of = candidates(block, replies(answers))
            edges, _ = tk.by_bucket(one, n)
            for b in range(n):
                a, z = edges[b], edges[b + 1]
                if z > a:
                    blocks.append(number)
                    buckets.append(b)
                    bodies.append(np.uint32(z - a).tobytes() + one[a:z].tobytes() + two[a:z].tobytes() + (many[a:z] > 1).tobytes())
            # the block's own note for the last stage, which need not find its candidates again
            blocks.append(number)
            buckets.append(n + number % n)
            bodies.append(_note(where, of, edges))
        return pa.table({"block": pa.array(blocks, pa.int64()), "bucket": pa.array(buckets, pa.int32()), "body": pa.array(bodies, pa.binary())})

    def group(table: pa.Table) -> pa.Table:
        if table.column("bucket")[0].as_py() >= n:
            return table.set_column(1, "bucket", pa.array([_NOTE] * table.num_rows, pa.int32()))
        parts = []
        for body in tk.one(table, "body").to_pylist():
            k = int(np.frombuffer(body[:4], np.uint32)[0])
            parts.append((np.frombuffer(body[4 : 4 + 8 * k], np.uint64), np.frombuffer(body[4 + 8 * k : 4 + 16 * k], np.uint64), np.frombuffer(body[4 + 16 * k :], bool)))
        one, two, twice = (np.concatenate([p[i] for p in parts]) for i in range(3))
        order = np.lexsort((two, one))
        a, b = one[order], two[order]
        new = np.ones(len(a), bool)
        new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
        number = np.cumsum(new) - 1
        repeated = np.bincount(number) > 1
        repeated[number[twice[order]]] = True
        said = np.empty(len(one), bool)
        said[order] = repeated[number]
        at, bodies = 0, []
        for p in parts:
            bodies.append(tk.pack(np.packbits(said[at : at + len(p[0])]).tobytes()))
            at += len(p[0])
        return pa.table({"block": table.column("block"), "bucket": table.column("bucket"), "body": pa.array(bodies, pa.binary())})

    def last(texts: pa.Table, answers: pa.Table) -> pa.Table:
        said, out = replies(answers), []
        for body in texts.column("body").to_pylist():
            table = tk.from_ipc(body)
            block = Block(tk.one(table, "text"), width, False)
            windows = np.zeros(int(block.begins[-1]), bool)
            if len(windows):
                where, of, edges = _noted(said[_NOTE])
                repeated = np.zeros(edges[-1], bool)
                for b in range(n):
                    a, z = edges[b], edges[b + 1]
                    if z > a:
                        repeated[a:z] = np.unpackbits(np.frombuffer(tk.unpack(said[b]), np.uint8), count=z - a).astype(bool)
                windows[where[repeated[of]]] = True
            out.append(finish(table, block, block.covered(windows)))
        return pa.concat_tables(out) if out else empty

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    empty = to_arrow_schema(_parse_datatype_string(schema) if isinstance(schema, str) else schema).empty_table()
    # one job: all scans of it cut the same blocks, however often a task runs
    texts = tk.text_blocks(docs, BLOCK_BYTES)
    heavy = docs.select("doc_id", "text").mapInArrow(lambda batches: tk.tidied(sketch(batches)), _ROW).groupBy("bucket").applyInArrow(lambda t: tk.tidy(merge, t), _ROW)
    asked = texts.groupBy("block").cogroup(heavy.groupBy("block")).applyInArrow(lambda a, b: tk.tidy(ask, a, b), _ROW)
    told = asked.groupBy("bucket").applyInArrow(lambda t: tk.tidy(group, t), _ROW)
    return texts.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(lambda a, b: tk.tidy(last, a, b).cast(empty.schema), schema)


def digests(docs, width: int = 35):
    """doc_id, n_words, n_removed, kept_sha256 of every document."""
    from hashlib import sha256

    def finish(table, block, removed):
        total = np.concatenate([[0], np.cumsum(removed)])
        gone = total[block.first[1:]] - total[block.first[:-1]]
        data, begins = block.joined(removed)
        kept = [sha256(data[a:z]).hexdigest() for a, z in zip(begins[:-1], begins[1:], strict=True)]
        return pa.table({"doc_id": tk.one(table, "doc_id"), "n_words": pa.array(np.diff(block.first), pa.int64()), "n_removed": pa.array(gone, pa.int64()), "kept_sha256": pa.array(kept, pa.string())})

    return judge(docs.select("doc_id", "text"), width, finish, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def remove(docs, width: int = 35):
    """All columns of ``docs``, text without the covered words; a text that loses none, null included, stays as it is."""
    from pyspark.sql.types import StructType

    at = docs.columns.index("text")

    def finish(table, block, removed):
        total = np.concatenate([[0], np.cumsum(removed)])
        gone = total[block.first[1:]] - total[block.first[:-1]]
        texts = tk.one(table, "text").to_pylist()
        if gone.any():
            data, begins = block.joined(removed)
            for i in np.flatnonzero(gone):
                texts[i] = data[begins[i] : begins[i + 1]].tobytes().decode()
        return table.set_column(at, "text", pa.array(texts, pa.string()))

    return judge(docs, width, finish, StructType(docs.schema.fields))
