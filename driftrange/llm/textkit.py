"""Vectorised words, hashes and compressed blocks of documents for the Arrow stages.

A *block* is a run of rows of one scan task, cut at about ``BLOCK_BYTES`` of text. Blocks let operators that
need one answer per distinct word, window or n-gram ship each distinct item once per block: a block sends
its sorted distinct items to hash buckets, a bucket answers in the same order, and block and answers meet
again. Scans of the same files with the same settings cut the same blocks, so a retried task sends the same.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
import zstandard

BLOCK_BYTES = 16 << 20


def _return_memory() -> None:
    """Large arrays, Arrow's too, come from the system and go back to it, so that an idle Python worker keeps little."""
    try:
        ctypes.CDLL(None).mallopt(-3, 4 << 20)  # glibc's M_MMAP_THRESHOLD
        pa.set_memory_pool(pa.system_memory_pool())
    except (AttributeError, OSError):
        pass  # another C library: its own habits hold


_return_memory()


def trim() -> None:
    """Give back what is free between small arrays, which no threshold returns."""
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def tidy(function, *tables: pa.Table) -> pa.Table:
    """``function`` of a group, after which the worker keeps no memory that it does not use."""
    try:
        return function(*tables)
    finally:
        trim()


def tidied(batches):
    """The same for the batches of a scan."""
    try:
        yield from batches
    finally:
        trim()


_SLICE = 1 << 20
_WHITE = np.zeros(256, bool)
_WHITE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_U = np.uint64


def pack(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(data)


def unpack(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit of 64-bit values (a bijection)."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


class _Poly:
    """Sums of bytes times powers of an odd base, with the inverse powers that move them to origin 0."""

    def __init__(self, base: int):
        self.base, self.inverse, self.up, self.down = base, pow(base, -1, 1 << 64), None, None

    def tables(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if self.up is None or len(self.up) < n:
            n = max(n, _SLICE + (1 << 16))
            self.up, self.down = _powers(self.base, n), _powers(self.inverse, n)
        return self.up, self.down


_POLY = (_Poly(0x9E3779B97F4A7C15), _Poly(0xD6E8FEB86659FD93))


class Texts:
    """UTF-8 bytes and offsets of a column of texts; nulls are empty."""

    def __init__(self, column: pa.Array):
        column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
        if column.null_count:
            column = column.fill_null("")
        n = len(column)
        _, offsets, data = column.buffers()
        self.offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1].copy() if n else np.zeros(1, np.int64)
        low, high = int(self.offsets[0]), int(self.offsets[-1])
        self.data = np.frombuffer(data, np.uint8)[low:high] if data is not None and high > low else np.zeros(0, np.uint8)
        self.offsets -= low

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def text(self, i: int) -> bytes:
        return self.data[self.offsets[i] : self.offsets[i + 1]].tobytes()

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts and ends of the words ``[^\\x20\\x09-\\x0D]+``, and each document's first word."""
        inside = ~_WHITE[self.data]
        if not len(inside):
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(self) + 1, np.int64)
        edge = np.zeros(len(inside) + 1, bool)
        edge[self.offsets] = True
        edge[0] = edge[-1] = True
        first = inside.copy()
        first[1:] &= ~inside[:-1] | edge[1:-1]
        last = inside
        last[:-1] &= ~(inside[1:] & ~edge[1:-1])
        starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
        return starts, ends, np.searchsorted(starts, self.offsets)

    def hashes(self, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
        """64-bit hashes of byte ranges, in slices of about 1 MB so that memory stays bounded."""
        out, poly, i = np.empty(len(starts), np.uint64), _POLY[which], 0
        while i < len(starts):
            low = int(starts[i])
            j = max(i + 1, int(np.searchsorted(starts, low + _SLICE)))
            high = int(ends[j - 1])
            up, down = poly.tables(high - low + 1)
            total = np.zeros(high - low + 1, np.uint64)
            part = self.data[low:high].astype(np.uint64)
            part += _U(1)
            part *= up[: high - low]
            np.cumsum(part, out=total[1:])
            a, b = starts[i:j] - low, ends[i:j] - low
            out[i:j] = mix((total[b] - total[a]) * down[a] + (b - a).astype(np.uint64) * _U(0xC2B2AE3D27D4EB4F))
            i = j
        return out


def runs(word_hashes: np.ndarray, first: np.ndarray, width: int, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all ``width`` consecutive words inside each document, and each document's first window.
    ``first`` has the documents' first words and the total."""
    n = np.maximum(np.diff(first) - width + 1, 0)
    begins = np.concatenate([[0], np.cumsum(n)])
    if not begins[-1]:
        return np.zeros(0, np.uint64), begins
    at = np.arange(begins[-1]) + np.repeat(first[:-1] - begins[:-1], n)
    out, poly = np.empty(len(at), np.uint64), _POLY[which]
    for low in range(0, len(at), 1 << 18):
        part = at[low : low + (1 << 18)]
        begin, end = int(part[0]), int(part[-1]) + width
        up, down = poly.tables(end - begin)
        # sums of words times powers, moved to origin 0
        total = np.zeros(end - begin + 1, np.uint64)
        np.cumsum(word_hashes[begin:end] * up[: end - begin], out=total[1:])
        part = part - begin
        out[low : low + len(part)] = mix((total[part + width] - total[part]) * down[part])
    return out, begins


def blocks(batches, columns=("doc_id", "text"), limit: int | None = None):
    """(ordinal, table of one chunk per column): record batches regrouped by bytes of text."""
    limit, held, size, ordinal = limit or BLOCK_BYTES, [], 0, 0
    for batch in batches:
        batch, low = batch.select(list(columns)), 0
        lengths = np.asarray(Texts(batch.column(columns.index("text"))).offsets) if "text" in columns else None
        while low < batch.num_rows:
            high = int(np.searchsorted(lengths, lengths[low] + limit - size, side="right"))
            high = min(max(high - 1, low + (not size)), batch.num_rows)
            if high > low:
                held.append(batch.slice(low, high - low))
                size += int(lengths[high] - lengths[low])
                low = high
            if low < batch.num_rows or size >= limit:
                yield ordinal, pa.Table.from_batches(held).combine_chunks()
                held, size, ordinal = [], 0, ordinal + 1
    if held:
        yield ordinal, pa.Table.from_batches(held).combine_chunks()


def one(table: pa.Table, name: str) -> pa.Array:
    column = table.column(name)
    return column.chunk(0) if column.num_chunks == 1 else pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)


def block_id(ordinal: int, table: pa.Table) -> int:
    """Unique in a job, the same when a task runs again, and another where the block's texts differ: answers for
    other texts are then missed, not mistaken."""
    from hashlib import blake2b
    from zlib import crc32

    from pyspark import TaskContext

    name = f"{TaskContext.get().partitionId()} {ordinal} {table.num_rows} {crc32(Texts(one(table, 'text')).data)}"
    return int.from_bytes(blake2b(name.encode(), digest_size=8).digest(), "little", signed=True)


def to_ipc(table: pa.Table) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as out:
        out.write_table(table)
    return pack(sink.getvalue())


def from_ipc(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(unpack(data)).read_all().combine_chunks()


def text_blocks(docs, limit: int | None = None):
    """DataFrame (block, body): each block's rows of ``docs``, with all columns, as one compressed Arrow stream.
    ``docs`` is a table as read, not the result of a shuffle, whose rows may come in another order each time."""
    columns = tuple(docs.columns)

    def run(batches):
        for ordinal, table in blocks(batches, columns, limit):
            yield pa.RecordBatch.from_pydict({"block": pa.array([block_id(ordinal, table)], pa.int64()), "body": pa.array([to_ipc(table)], pa.binary())})

    return docs.mapInArrow(run, "block long, body binary")


def distinct(items: np.ndarray) -> np.ndarray:
    """Sorted distinct values, by a sort: np.unique alone takes a hash table, which is slower for many values."""
    items = np.sort(items)
    new = np.ones(len(items), bool)
    new[1:] = items[1:] != items[:-1]
    return items[new]


def by_bucket(items: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of well-mixed 64-bit items that are sorted: bucket edges follow the order, so a bucket is a slice."""
    width = (1 << 64) // n + 1
    edges = np.array([min(i * width, (1 << 64) - 1) for i in range(1, n)], np.uint64)
    return np.concatenate([[0], np.searchsorted(items, edges), [len(items)]]), edges


def deltas(items: np.ndarray) -> bytes:
    """Sorted 64-bit integers as byte planes of their gaps, compressed."""
    gaps = np.diff(items, prepend=_U(0)) if len(items) else items
    return np.uint32(len(items)).tobytes() + pack(np.ascontiguousarray(gaps.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes())


def undeltas(data: bytes) -> np.ndarray:
    n = int(np.frombuffer(data[:4], np.uint32)[0])
    planes = np.frombuffer(unpack(data[4:]), np.uint8).reshape(8, n)
    return np.cumsum(np.ascontiguousarray(planes.T).view("<u8").reshape(-1), dtype=np.uint64)


def planes(x: np.ndarray) -> bytes:
    """Unsigned integers as byte planes, as many as the largest needs, compressed."""
    x = x.astype("<u8")
    width = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
    return np.array([len(x), width], "<u4").tobytes() + pack(np.ascontiguousarray(x.view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes())


def from_planes(data: bytes) -> np.ndarray:
    n, width = (int(v) for v in np.frombuffer(data[:8], "<u4"))
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = np.frombuffer(unpack(data[8:]), np.uint8).reshape(width, n).T
    return out.view("<i8").reshape(-1)


def grouped(keys: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values of keys of so many bits, and the place of each key among them. Where a key and its place
    fit 64 bits, one sort of both together does it."""
    room = len(keys).bit_length()
    if bits + room > 64:
        order = np.argsort(keys, kind="stable")
        keys = keys[order]
    else:
        both = np.sort((keys << _U(room)) | np.arange(len(keys), dtype=np.uint64))
        keys, order = both >> _U(room), (both & _U((1 << room) - 1)).astype(np.int64)
    new = np.ones(len(keys), bool)
    new[1:] = keys[1:] != keys[:-1]
    inverse = np.empty(len(keys), np.int64)
    inverse[order] = np.cumsum(new) - 1
    return keys[new], inverse


class Table:
    """Numbers of 64-bit hashes by open addressing, for many at a time."""

    def __init__(self, bits: int = 16):
        self.bits, self.n = bits, 0
        self.keys, self.numbers = np.zeros(1 << bits, np.uint64), np.zeros(1 << bits, np.int32)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The number of each (none is 0), or -1."""
        slot = (hashes >> _U(64 - self.bits)).astype(np.int64)
        met = self.keys[slot]
        out = np.where(met == hashes, self.numbers[slot], -1)
        at = np.flatnonzero((met != hashes) & (met != 0))
        slot = slot[at]
        while len(at):
            slot = (slot + 1) & (len(self.keys) - 1)
            met, own = self.keys[slot], hashes[at]
            hit, more = met == own, (met != own) & (met != 0)
            out[at[hit]] = self.numbers[slot[hit]]
            at, slot = at[more], slot[more]
        return out

    def add(self, hashes: np.ndarray) -> None:
        """Distinct hashes that are not in the table, numbered on from the last."""
        numbers = np.arange(self.n, self.n + len(hashes), dtype=np.int32)
        self.n += len(hashes)
        if 2 * self.n > len(self.keys):
            old = self.keys != 0
            hashes, numbers = np.concatenate([self.keys[old], hashes]), np.concatenate([self.numbers[old], numbers])
            self.bits = int(4 * self.n).bit_length()
            self.keys, self.numbers = np.zeros(1 << self.bits, np.uint64), np.zeros(1 << self.bits, np.int32)
        slot = (hashes >> _U(64 - self.bits)).astype(np.int64)
        while len(hashes):
            free = np.flatnonzero(self.keys[slot] == 0)
            self.keys[slot[free]] = hashes[free]
            mine = self.keys[slot] == hashes
            self.numbers[slot[mine]] = numbers[mine]
            hashes, numbers, slot = hashes[~mine], numbers[~mine], (slot[~mine] + 1) & (len(self.keys) - 1)


def numbered(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values of well-mixed hashes, of which few differ, and the place of each among them."""
    table, at = Table(), np.empty(len(hashes), np.int64)
    hashes = np.where(hashes == 0, _U(1), hashes)
    for low in range(0, len(hashes), 1 << 18):
        part = hashes[low : low + (1 << 18)]
        own = table.find(part)
        new = np.flatnonzero(own < 0)
        if len(new):
            table.add(distinct(part[new]))
            own[new] = table.find(part[new])
        at[low : low + len(part)] = own
    words = np.zeros(table.n, np.uint64)
    held = table.keys != 0
    words[table.numbers[held]] = table.keys[held]
    order = np.argsort(words)
    rank = np.empty(len(words), np.int64)
    rank[order] = np.arange(len(words))
    return words[order], rank[at]
