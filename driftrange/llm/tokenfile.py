"""Token-id output: frequency-ranked ids in a byte-aligned variable-length code with separate control bytes.

A *segment* is one self-contained byte string of some hundred thousand ids of documents in ascending doc_id order:

    magic, counts | document ids | ids per document | rank table | control bytes | data bytes

The rank table lists the segment's distinct ids by falling frequency; an id is stored as its rank, in one, two,
three or four bytes. Control bytes hold four two-bit lengths each and lie apart from the data, so that numpy
decodes by table lookup: a 256-row table turns control bytes into lengths, their running sum into places, and a
gather of byte planes into ranks and ids. Ranking by segment keeps one pass over the texts and lets a segment
be read alone.

Segments are kept as rows of Parquet, whose commit protocol leaves whole files only, on any store and after a
lost executor; ``write_file`` and ``read_file`` give the same bytes as plain files to be memory-mapped.

Defined cases: null and empty texts hold the end id alone; null doc_ids come first; equal doc_ids are neighbours,
ordered by a hash of their text; extra columns are left out.
"""

from __future__ import annotations

from zlib import crc32

import numpy as np
import pyarrow as pa

from . import bpe
from .shared import shuffle_width, staged

SEGMENT_IDS = 1 << 19
_MAGIC = b"VBRANK01"
_LENGTHS = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6])) & 3).astype(np.uint8) + 1


def encode_segment(doc_ids: list, sizes: np.ndarray, ids: np.ndarray) -> bytes:
    """doc_ids may hold None."""
    if len(ids) and int(ids.max()) < 1 << 22:
        # a count for every possible id is cheaper than a sort
        counts = np.bincount(ids)
        table = np.flatnonzero(counts)
        order = np.argsort(-counts[table], kind="stable")
        rank = np.empty(len(counts), np.uint32)
        rank[table[order]] = np.arange(len(table), dtype=np.uint32)
        ranks = rank[ids]
    else:
        table, inverse, counts = np.unique(ids, return_inverse=True, return_counts=True)
        order = np.argsort(-counts, kind="stable")
        rank = np.empty(len(table), np.uint32)
        rank[order] = np.arange(len(table), dtype=np.uint32)
        ranks = rank[inverse]
    lengths = np.ones(len(ranks), np.uint8)
    for bits in (8, 16, 24):
        lengths += ranks >= (1 << bits)
    planes = ranks.astype("<u4").view(np.uint8).reshape(-1, 4)
    data = planes[np.arange(4) < lengths[:, None]]
    codes = np.zeros(-(-len(ranks) // 4) * 4, np.uint8)
    codes[: len(ranks)] = lengths - 1
    control = (codes.reshape(-1, 4) << np.array([0, 2, 4, 6], np.uint8)).sum(axis=1).astype(np.uint8)
    header = np.array([len(doc_ids), len(ids), len(table), len(control), len(data)], "<u8")
    names = np.array([0 if x is None else x for x in doc_ids], "<i8")
    absent = np.array([x is None for x in doc_ids], np.uint8)
    return b"".join(x.tobytes() for x in (np.frombuffer(_MAGIC, np.uint8), header, names, absent, sizes.astype("<u8"), table[order].astype("<u4"), control, data))


def decode_segment(data) -> tuple[list, np.ndarray, np.ndarray]:
    """doc_ids, ids per document, ids; ``data``: bytes or a memory map."""
    raw = np.frombuffer(data, np.uint8)
    if raw[:8].tobytes() != _MAGIC:
        raise ValueError("not a token segment")
    docs, n, distinct, n_control, n_data = (int(x) for x in raw[8:48].view("<u8"))
    at = 48

    def part(count: int, kind: str) -> np.ndarray:
        nonlocal at
        size = count * np.dtype(kind).itemsize
        out = np.frombuffer(raw[at : at + size].tobytes(), kind)
        at += size
        return out

    names, absent, sizes, table = part(docs, "<i8"), part(docs, "u1"), part(docs, "<u8").astype(np.int64), part(distinct, "<u4")
    lengths = _LENGTHS[raw[at : at + n_control]].reshape(-1)[:n]
    at += n_control
    bytes_, begins = raw[at : at + n_data], np.cumsum(lengths, dtype=np.int64) - lengths
    ranks = np.zeros(n, np.uint32)
    for k in range(4):
        has = lengths > k
        if not has.any():
            break
        ranks[has] |= bytes_[begins[has] + k].astype(np.uint32) << np.uint32(8 * k)
    return [None if a else int(x) for x, a in zip(names, absent, strict=True)], sizes, table[ranks]


def write_file(path: str, segment: bytes) -> None:
    with open(path, "wb") as out:
        out.write(segment)


def read_file(path: str) -> tuple[list, np.ndarray, np.ndarray]:
    return decode_segment(np.memmap(path, np.uint8, "r"))


def ordered(docs):
    """Rows in ascending doc_id order over the partitions, sorted inside each. The exchange samples keys only."""
    from pyspark.sql import functions as F

    n, keys = shuffle_width(docs.sparkSession), docs.select("doc_id")
    cuts = keys.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)] or [0.5], 10_000)).first()[0] or []
    cuts = sorted({float(c) for c in cuts})
    rows = docs.select("doc_id", "text")
    if cuts:
        from pyspark.ml.feature import Bucketizer

        infinite = float("inf")
        search = Bucketizer(splits=[-infinite, *cuts, infinite], inputCol="key", outputCol="part", handleInvalid="keep")
        rows = search.transform(rows.withColumn("key", F.col("doc_id").cast("double")))
        rows = rows.withColumn("part", F.when(F.col("doc_id").isNull(), 0).otherwise(F.col("part").cast("int"))).select("doc_id", "text", "part")
    else:
        rows = rows.withColumn("part", F.lit(0))
    placed = rows.repartitionById(len(cuts) + 1, F.col("part"))
    return placed.sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))


def write_segments(docs, json_text: str | None = None, end_id: int = 1, path: str | None = None):
    """Encode every whole text and write segments: (part, segment, before, n_docs, n_ids, body), where before counts the
    part's ids in earlier segments. Returns what was written."""
    json_text = json_text or bpe.tokenizer_json()

    def run(batches):
        encoder, names, parts, sizes, held, segment, before = bpe.encoder(json_text), [], [], [], 0, 0, 0
        part = None

        def flush():
            nonlocal names, parts, sizes, held, segment, before
            out = pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int64()), "segment": pa.array([segment], pa.int64()), "before": pa.array([before], pa.int64()), "n_docs": pa.array([len(names)], pa.int64()), "n_ids": pa.array([held], pa.int64()), "body": pa.array([encode_segment(names, np.array(sizes), np.concatenate(parts))], pa.binary())})
            names, parts, sizes, held, segment, before = [], [], [], 0, segment + 1, before + held
            return out

        for got in batches:
            if got.num_rows:
                part = got.column("part")[0].as_py()
            for low, high in bpe.slices(got.column("text")):
                flat, begins = encoder(got.column("text").slice(low, high - low))
                count = np.diff(begins)
                ends = np.cumsum(count + 1)
                with_end = np.full(int(ends[-1]), end_id, np.uint32)
                inside = np.ones(len(with_end), bool)
                inside[ends - 1] = False
                with_end[inside] = flat
                names += got.column("doc_id").slice(low, high - low).to_pylist()
                sizes += (count + 1).tolist()
                parts.append(with_end)
                held += len(with_end)
                if held >= SEGMENT_IDS:
                    yield flush()
        if names:
            yield flush()

    rows = ordered(docs).mapInArrow(run, "part long, segment long, before long, n_docs long, n_ids long, body binary")
    if path is None:
        return staged(rows, "tokens")
    rows.write.parquet(path)
    return docs.sparkSession.read.parquet(path)


def read_segments(segments):
    """doc_id, start, n_tokens, ids_crc32 of every document, from the written bytes.

    A segment's first position is its place in its part and the ids of all parts before: one small row per part, of
    which there are no more than the shuffle is wide, so that those rows may be broadcast.
    """
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    parts = segments.groupBy("part").agg(F.sum("n_ids").alias("n"))
    parts = parts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before_part"))

    def run(batches):
        bpe.release()
        for got in batches:
            for begin, body in zip(got.column("begin").to_pylist(), got.column("body").to_pylist(), strict=True):
                names, sizes, ids = decode_segment(body)
                ends = np.cumsum(sizes)
                raw = ids.astype("<u4")
                yield pa.RecordBatch.from_pydict({
                    "doc_id": pa.array(names, pa.int64()), "start": pa.array(begin + ends - sizes, pa.int64()), "n_tokens": pa.array(sizes, pa.int64()),
                    "ids_crc32": pa.array([crc32(raw[b - n : b].tobytes()) for b, n in zip(ends, sizes, strict=True)], pa.int64()),
                })

    return segments.join(F.broadcast(parts), "part").select((F.col("before") + F.col("before_part")).alias("begin"), "body").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
