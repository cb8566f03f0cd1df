"""Jaccard join on word shingles with Bayesian pruning of candidates.

Texts become sets of hashed shingles; texts with the same set are one class. Classes get MinHash signatures, and
bands of a signature name the buckets in which classes meet (252 values in 42 bands of 6: two sets at a similarity of
0.8 miss all common buckets once in 300,000 times). Inside a bucket signatures are compared a few values at a time: under
a uniform prior the similarity given m equal of n values is Beta(m + 1, n - m + 1), and a pair goes once the
probability of reaching the threshold falls below a tolerance. What remains connects classes into small groups, whose
members are then compared exactly, by their whole sets.

A bucket or group of any size is dealt into chunks, pairs of chunks are tasks, and a task returns a row for each
member, not for each pair: its number of links and the least member it is connected with. Buckets with the same members
are compared once. Pairs of a very large group of near copies are all counted, exactly.

Defined cases: null texts and texts without words have no links and are classes of their own; a text with fewer words
than a shingle is one shingle; repeated rows are copies of each other; extra columns are left out.
"""

from __future__ import annotations

from functools import lru_cache
from math import lgamma

import numpy as np
import pyarrow as pa

from . import textkit as tk
from .components import components
from .shared import staged

BANDS, ROWS, STEP = 42, 6, 36
HASHES = BANDS * ROWS
TOLERANCE = 1e-6
_U = np.uint64


def shingles(texts: tk.Texts, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, flat, and begins. Short texts are one shingle; empty ones none."""
    starts, ends, first = texts.words()
    words = texts.hashes(starts, ends)
    hashes, begins = tk.runs(words, first, width)
    count = np.diff(first)
    short = (count > 0) & (count < width)
    if short.any():
        sizes = np.diff(begins) + short
        out, to = np.zeros(int(sizes.sum()), np.uint64), np.concatenate([[0], np.cumsum(sizes)])
        is_short = np.zeros(len(out), bool)
        is_short[to[:-1][short]] = True
        out[~is_short] = hashes
        for i in np.flatnonzero(short):
            total = _U(count[i])
            for h in words[first[i] : first[i + 1]]:
                total = tk.mix(np.array([total], np.uint64) * _U(0x9E3779B97F4A7C15) + h)[0]
            out[to[i]] = total
        hashes, begins = out, to
    owner = np.repeat(np.arange(len(count)), np.diff(begins))
    order = np.lexsort((hashes, owner))
    hashes = hashes[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    return hashes[new], np.concatenate([[0], np.cumsum(np.bincount(owner[new], minlength=len(count)))])


@lru_cache(maxsize=1)
def _functions() -> tuple[np.ndarray, np.ndarray]:
    random = np.random.default_rng(20)
    return random.integers(1, 1 << 63, HASHES, dtype=np.uint64) * _U(2) + _U(1), random.integers(0, 1 << 63, HASHES, dtype=np.uint64)


def signature(hashes: np.ndarray) -> np.ndarray:
    """Low 16 bits of the least value under each hash function; two sets agree by chance once in 65,536."""
    scale, shift = _functions()
    best = np.full(HASHES, (1 << 64) - 1, np.uint64)
    for low in range(0, len(hashes), 512):
        part = hashes[low : low + 512]
        values = np.multiply.outer(scale, part)
        values += shift[:, None]
        np.minimum(best, values.min(axis=1), out=best)
    return (tk.mix(best) & _U(0xFFFF)).astype("<u2")


def bands(signatures: np.ndarray) -> np.ndarray:
    """Bucket keys of signatures (n, HASHES): (n, BANDS)."""
    parts = signatures.reshape(len(signatures), BANDS, ROWS).astype(np.uint64)
    key = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), parts.shape[:2]).copy()
    for r in range(ROWS):
        key = tk.mix(key * _U(0x9E3779B97F4A7C15) + parts[:, :, r])
    return key


def set_ids(hashes: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """One 64-bit id for a set, whatever the order of its members."""
    total = np.concatenate([[_U(0)], np.cumsum(tk.mix(hashes + _U(0x51ED270B)), dtype=np.uint64)])
    return tk.mix(total[begins[1:]] - total[begins[:-1]] + np.diff(begins).astype(np.uint64)).view(np.int64)


@lru_cache(maxsize=8)
def least_matches(threshold: float, tolerance: float) -> tuple[int, ...]:
    """For STEP, 2 STEP, ... compared values: the fewest equal ones at which a pair stays."""
    x = np.linspace(threshold, 1, 2001)
    mid = (x[1:] + x[:-1]) / 2
    out = []
    for n in range(STEP, HASHES + 1, STEP):
        for m in range(n + 1):
            log = lgamma(n + 2) - lgamma(m + 1) - lgamma(n - m + 1) + m * np.log(mid) + (n - m) * np.log1p(-mid)
            if np.exp(log).sum() * (x[1] - x[0]) >= tolerance:
                out.append(m)
                break
    return tuple(out)


def survives(one: np.ndarray, other: np.ndarray, least: tuple[int, ...]) -> np.ndarray:
    """Which pairs of signature rows stay, comparing STEP values at a time."""
    at, same = np.arange(len(one)), np.zeros(len(one), np.int64)
    for k, m in enumerate(least):
        cut = slice(k * STEP, (k + 1) * STEP)
        same[at] += (one[at, cut] == other[at, cut]).sum(axis=1)
        at = at[same[at] >= m]
    out = np.zeros(len(one), bool)
    out[at] = True
    return out


class Union:
    """Labels that only fall: members of one group share the least index."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            x, y = self.label[a], self.label[b]
            apart = x != y
            a, b, x, y = a[apart], b[apart], x[apart], y[apart]
            if not len(a):
                return
            np.minimum.at(self.label, np.maximum(x, y), np.minimum(x, y))
            while (again := self.label[self.label]).tobytes() != self.label.tobytes():
                self.label = again


def connect(signatures: np.ndarray, least: tuple[int, ...]) -> np.ndarray:
    """Groups of rows that surviving pairs connect. Pairs already in one group need no comparison."""
    n = len(signatures)
    union, everything = Union(n), np.arange(n)
    for pivot in range(min(n, 8)):
        other = everything[union.label != union.label[pivot]]
        stays = other[survives(np.broadcast_to(signatures[pivot], (len(other), HASHES)), signatures[other], least)]
        union.join(np.full(len(stays), pivot), stays)
    for i in range(8, n):
        other = everything[:i][union.label[:i] != union.label[i]]
        if len(other):
            stays = other[survives(np.broadcast_to(signatures[i], (len(other), HASHES)), signatures[other], least)]
            union.join(np.full(len(stays), i), stays)
    return union.label


def exact_links(flat: np.ndarray, begins: np.ndarray, chunk: np.ndarray | None, threshold: float) -> np.ndarray:
    """Pairs (n, n) of sets at or over the threshold; where two chunks meet, only pairs across them."""
    n, sizes = len(begins) - 1, np.diff(begins)
    owner = np.repeat(np.arange(n), sizes)
    _, column, counts = np.unique(flat, return_inverse=True, return_counts=True)
    shared = counts[column] > 1
    owner, column = owner[shared], column[shared]
    number = np.cumsum(counts > 1) - 1
    column = number[column]
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    common = np.zeros((n, n), np.float32)
    total = int(column[-1]) + 1 if len(column) else 0
    for low in range(0, total, 4096):
        a, z = np.searchsorted(column, [low, low + 4096])
        table = np.zeros((n, min(4096, total - low)), np.float32)
        table[owner[a:z], column[a:z] - low] = 1
        common += table @ table.T
    union = sizes[:, None] + sizes[None, :] - common
    linked = common >= threshold * union - 1e-6
    np.fill_diagonal(linked, False)
    if chunk is not None:
        linked &= chunk[:, None] != chunk[None, :]
    return linked


def _per_text(batches, each):
    """Slices of about 2 MB of text: ``each(doc_ids, texts)`` -> record batch."""
    from .bpe import release, slices

    release()
    for batch in batches:
        column = batch.column(batch.schema.get_field_index("text"))
        for low, high in slices(column):
            yield each(batch.slice(low, high - low), tk.Texts(column.slice(low, high - low)))
    tk.trim()


def _dealt(rows, key: str, parts):
    """Rows of a group for each pair of its chunks: (key, lo, hi, chunk)."""
    from pyspark.sql import functions as F

    rows = rows.withColumn("parts", parts).withColumn("chunk", F.pmod(F.xxhash64("sid"), F.col("parts")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts").cast("int") - 1)))
    return rows.withColumn("lo", F.least("chunk", "other")).withColumn("hi", F.greatest("chunk", "other")).drop("parts", "other")


def join(docs, threshold: float = 0.8, width: int = 5, tolerance: float = TOLERANCE, chunk: int = 512, row: str | None = None):
    """A row per document: doc_id, class_id (least doc_id it is connected with by links), set_id, n_links (other
    documents at or over the threshold, copies included). With ``row``, a long column of ``docs`` that tells its rows
    apart, also row_id and root: one root for a class, whatever its doc_ids are, and null for texts without words."""
    from pyspark.sql import functions as F

    signed_schema, own = "doc_id long, sid long, sign binary", []
    if row:
        docs, signed_schema, own = docs.withColumn("row_id", F.col(row)), signed_schema + ", row_id long", ["row_id"]
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *own)
    least = least_matches(threshold, tolerance)

    def sketch(rows, texts):
        flat, begins = shingles(texts, width)
        ids = set_ids(flat, begins)
        signs = [signature(flat[a:b]).tobytes() if b > a else None for a, b in zip(begins[:-1], begins[1:], strict=True)]
        return pa.RecordBatch.from_pydict({"doc_id": rows.column("doc_id"), "sid": pa.array(ids, pa.int64()), "sign": pa.array(signs, pa.binary())} | {c: rows.column(c) for c in own})

    signed = staged(docs.mapInArrow(lambda batches: _per_text(batches, sketch), signed_schema), "signatures")
    classes = staged(signed.filter("sign is not null").groupBy("sid").agg(F.count("*").alias("weight"), F.min("doc_id").alias("first_doc"), F.max("sign").alias("sign")), "classes")

    def buckets(batches):
        for batch in batches:
            if batch.num_rows:
                keys = bands(np.frombuffer(b"".join(batch.column(1).to_pylist()), "<u2").reshape(-1, HASHES))
                yield pa.RecordBatch.from_pydict({"key": pa.array(keys.reshape(-1).view(np.int64)), "sid": pa.array(np.repeat(batch.column(0).to_numpy(), BANDS))})

    met = classes.select("sid", "sign").mapInArrow(buckets, "key long, sid long")
    full = met.groupBy("key").agg(F.count("*").alias("size"), F.bit_xor(F.xxhash64("sid")).alias("who")).filter("size > 1")
    kept = full.groupBy("who", "size").agg(F.min("key").alias("key")).select("key", "size")
    members = met.join(kept, "key")
    dealt = _dealt(members, "key", F.ceil(F.col("size") / chunk))

    def compare(table: pa.Table) -> pa.Table:
        sids = np.asarray(tk.one(table, "sid"))
        signs = np.frombuffer(b"".join(tk.one(table, "sign").to_pylist()), "<u2").reshape(-1, HASHES)
        order = np.argsort(sids)
        label = connect(signs[order], least)
        sids = sids[order]
        apart = label != np.arange(len(label))
        return pa.table({"a": pa.array(sids[apart]), "b": pa.array(sids[label[apart]])})

    edges = dealt.join(classes.select("sid", "sign"), "sid").select("key", "lo", "hi", "sid", "sign").groupBy("key", "lo", "hi").applyInArrow(compare, "a long, b long")
    groups = staged(components(edges).withColumnsRenamed({"node": "sid", "root": "grp"}), "groups")

    wanted = groups.join(classes.select("sid", "weight", "first_doc"), "sid")

    def sets(rows, texts):
        flat, begins = shingles(texts, width)
        right = np.flatnonzero(set_ids(flat, begins) == np.asarray(rows.column("sid")))
        bodies = [flat[begins[i] : begins[i + 1]].tobytes() for i in right]
        rows = rows.take(pa.array(right))
        return pa.RecordBatch.from_pydict({"grp": rows.column("grp"), "sid": rows.column("sid"), "weight": rows.column("weight"), "n": pa.array(np.diff(begins)[right], pa.int64()), "body": pa.array(bodies, pa.binary())})

    texts = docs.join(wanted, docs.doc_id.eqNullSafe(wanted.first_doc)).select("grp", "sid", "weight", "text")
    found = staged(texts.mapInArrow(lambda batches: _per_text(batches, sets), "grp long, sid long, weight long, n long, body binary"), "sets")
    size = found.groupBy("grp").agg(F.count("*").alias("size"), F.sum("n").alias("mass"))
    dealt = _dealt(found.join(size, "grp"), "grp", F.greatest(F.ceil(F.col("size") / chunk), F.ceil(F.col("mass") / 1_000_000)))

    def verify(table: pa.Table) -> pa.Table:
        # rows with one doc_id and one text are one set: keep one of each
        sids, place = np.unique(np.asarray(tk.one(table, "sid")), return_index=True)
        table = table.take(pa.array(place))
        parts = [np.frombuffer(b, np.uint64) for b in tk.one(table, "body").to_pylist()]
        weight, begins = np.asarray(tk.one(table, "weight")), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        across = table.column("lo")[0].as_py() != table.column("hi")[0].as_py()
        linked = exact_links(np.concatenate(parts), begins, np.asarray(tk.one(table, "chunk")) if across else None, threshold)
        union = Union(len(sids))
        union.join(*np.nonzero(linked))
        return pa.table({"sid": pa.array(sids), "links": pa.array(linked @ weight, pa.int64()), "root": pa.array(sids[union.label])})

    verified = staged(dealt.select("grp", "lo", "hi", "chunk", "sid", "weight", "body").groupBy("grp", "lo", "hi").applyInArrow(verify, "sid long, links long, root long"), "verified")
    links = verified.groupBy("sid").agg(F.sum("links").alias("links"))
    roots = components(verified.select("sid", "root"), "sid", "root")
    placed = classes.select("sid", "weight", "first_doc").join(links, "sid", "left").join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
    heads = placed.groupBy("root").agg(F.min("first_doc").alias("class_id"))
    root = ["root"] if row else []
    placed = placed.join(heads, "root").select("sid", "class_id", (F.col("weight") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), *root)
    alone = signed.filter("sign is null").select("doc_id", F.col("doc_id").alias("class_id"), F.lit(None).cast("long").alias("set_id"), F.lit(0).cast("long").alias("n_links"), *own, *[F.lit(None).cast("long").alias(c) for c in root])
    return signed.filter("sign is not null").join(placed, "sid").select("doc_id", "class_id", F.col("sid").alias("set_id"), "n_links", *own, *root).unionByName(alone)
