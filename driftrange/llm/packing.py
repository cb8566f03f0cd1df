"""Vector bin packing of examples into training sequences.

A sequence has limits on several resources at once: tokens, segments (pieces of examples) and loss-bearing tokens.
The dot-product heuristic fills one sequence at a time: among the waiting examples that fit all limits it takes
the one whose demand, scaled by the limits, has the largest dot product with what is left. Where examples may be
cut, the gap that no whole example fits is filled with the head of the longest waiting one.

Each scan task packs its own rows from a bounded window, so that nothing is shuffled and a source with a third of
all rows is packed by as many tasks as read it. What is left at a task's end closes as sequences of powers of
two, which need no padding.

Defined cases: a null or empty text is its end id alone; an example over a limit is cut if cutting is allowed,
otherwise it raises; repeated rows are examples of their own; extra columns are left out.
"""

from __future__ import annotations

from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa

from . import bpe

WINDOW = 2048


@dataclass(frozen=True)
class Limits:
    tokens: int = 2048
    segments: int = 512
    loss_tokens: int = 2048


class Packer:
    """Examples in, closed sequences out. An example is (key, tokens, loss): loss counts its loss-bearing tokens,
    as a cumulative array (``loss[i]``: of the first i tokens)."""

    def __init__(self, limits: Limits, cut: bool = True, window: int = WINDOW):
        self.limits, self.cut, self.window = limits, cut, window
        self.most = np.array([limits.tokens, limits.segments, limits.loss_tokens], float)
        self.keys: list = []
        self.loss: list = []
        self.start = np.zeros(0, np.int64)
        self.size = np.zeros((0, 3))
        self.fresh: list = []
        self.sequence = 0

    def add(self, key, tokens: int, loss: np.ndarray | None = None):
        if not self.cut and (tokens > self.limits.tokens or (tokens if loss is None else loss[-1]) > self.limits.loss_tokens):
            raise ValueError("an example is over a limit; allow cutting")
        self.fresh.append((key, tokens, loss))
        if len(self.keys) + len(self.fresh) >= self.window:
            yield from self._drain(self.window // 2)

    def close(self):
        yield from self._drain(0)

    def _merge(self) -> None:
        if self.fresh:
            self.keys += [k for k, _, _ in self.fresh]
            self.loss += [x for _, _, x in self.fresh]
            self.start = np.concatenate([self.start, np.zeros(len(self.fresh), np.int64)])
            self.size = np.concatenate([self.size, np.array([(t, 1, t if x is None else x[-1]) for _, t, x in self.fresh], float)])
            self.fresh = []

    def _drain(self, keep: int):
        self._merge()
        alive = np.ones(len(self.keys), bool)
        n, total = len(self.keys), float(self.size[:, 0].sum())
        while n > keep:
            whole = self._fill(alive, self.most)
            used = sum(x[2] for x in whole)
            if self.cut and not keep and used < self.limits.tokens and not alive.any() and used & (used - 1):
                yield from self._powers(whole, used)
            else:
                yield from self._emit(whole)
            n, total = int(alive.sum()), total - used
        left = np.flatnonzero(alive)
        self.keys, self.loss = [self.keys[i] for i in left], [self.loss[i] for i in left]
        self.start, self.size = self.start[left], self.size[left]

    def _fill(self, alive: np.ndarray, most: np.ndarray) -> list:
        """One sequence: (example, start, length)."""
        left, out = most.copy(), []
        # one array for each resource: comparisons run over whole columns
        sizes = np.ascontiguousarray(self.size.T)
        while True:
            fits = alive & (sizes[0] <= left[0])
            fits &= sizes[1] <= left[1]
            fits &= sizes[2] <= left[2]
            at = np.flatnonzero(fits)
            if len(at):
                share = left / most / most
                scores = sizes[0][at] * share[0]
                scores += sizes[1][at] * share[1]
                scores += sizes[2][at] * share[2]
                i = int(at[np.argmax(scores)])
                out.append((i, int(self.start[i]), int(sizes[0, i])))
                left -= sizes[:, i]
                alive[i] = False
            elif self.cut and left[0] >= 1 and left[1] >= 1 and alive.any():
                i = int(np.argmax(np.where(alive, sizes[0], -1.0)))
                length = self._head(i, left)
                if not length:
                    return out
                loss = self._loss(i, int(self.start[i]), length)
                out.append((i, int(self.start[i]), length))
                self.start[i] += length
                self.size[i] -= (length, 0, loss)
                left -= (length, 1, loss)
                sizes[:, i] = self.size[i]
            else:
                return out

    def _loss(self, i: int, start: int, length: int) -> int:
        x = self.loss[i]
        return length if x is None else int(x[start + length] - x[start])

    def _head(self, i: int, left: np.ndarray) -> int:
        """The longest head of example i that keeps to the tokens and loss-bearing tokens left."""
        start, most = int(self.start[i]), int(min(left[0], self.size[i, 0]))
        if self.loss[i] is None:
            return int(min(most, left[2]))
        return int(np.searchsorted(self.loss[i], self.loss[i][start] + left[2], side="right")) - 1 - start if self._loss(i, start, most) > left[2] else most

    def _powers(self, whole: list, used: int):
        """The last sequence of a task, cut into lengths that are powers of two."""
        parts, room, pieces = [], 1 << (used.bit_length() - 1), list(whole)
        while pieces:
            i, start, length = pieces.pop(0)
            take = min(length, room)
            parts.append((i, start, take))
            if take < length:
                pieces.insert(0, (i, start + take, length - take))
            room, used = room - take, used - take
            if not room:
                yield from self._emit(parts)
                parts, room = [], 1 << (used.bit_length() - 1) if used else 0

    def _emit(self, parts: list):
        offset = 0
        for i, start, length in parts:
            yield self.keys[i], start, length, self.sequence, offset
            offset += length
        self.sequence += 1


_PIECES = "doc_id long, start long, length long, doc_tokens long, sequence_id long, offset long"


def pack_documents(docs, json_text: str | None = None, end_id: int = 1, limits: Limits = Limits(), with_ids: bool = False):
    """A row per piece: doc_id, start, length, doc_tokens, sequence_id, offset, ids_crc32 and, if asked for, ids."""
    json_text = json_text or bpe.tokenizer_json()

    def run(batches):
        from pyspark import TaskContext

        encoder, packer, base = bpe.encoder(json_text), Packer(limits), TaskContext.get().partitionId() << 33
        rows: list = []

        def take(pieces):
            for (doc_id, ids), start, length, sequence, offset in pieces:
                part = ids[start : start + length]
                rows.append((doc_id, start, length, len(ids), base + sequence, offset, crc32(part.tobytes()), part if with_ids else None))

        def batch():
            columns = list(zip(*rows, strict=True))
            names = ["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids_crc32"]
            out = {n: pa.array(c, pa.int64()) for n, c in zip(names, columns, strict=False)}
            if with_ids:
                out["ids"] = pa.array([x.astype(np.int32) for x in columns[7]], pa.list_(pa.int32()))
            rows.clear()
            return pa.RecordBatch.from_pydict(out)

        for got in batches:
            for low, high in bpe.slices(got.column(1)):
                flat, begins = encoder(got.column(1).slice(low, high - low))
                for j, doc_id in enumerate(got.column(0).slice(low, high - low).to_pylist()):
                    ids = np.append(flat[begins[j] : begins[j + 1]], np.uint32(end_id)).astype("<u4")
                    take(packer.add((doc_id, ids), len(ids)))
                if len(rows) >= 10_000:
                    yield batch()
        take(packer.close())
        if rows:
            yield batch()

    return docs.select("doc_id", "text").mapInArrow(run, _PIECES + ", ids_crc32 long" + ", ids array<int>" * with_ids)


def pack_conversations(turns, json_text: str | None = None, end_id: int = 1, limits: Limits = Limits(), trained_role: str = "assistant"):
    """Instruction data: turns (conv_id, turn, role, text) make examples in which only ``trained_role`` bears loss.

    Returns a row per piece: conv_id, start, length, sequence_id, offset, loss_tokens. Conversations meet by a shuffle on
    conv_id; one conversation's turns and the packing window are held at a time. Each turn ends with ``end_id``. Turns without
    a conv_id are examples by themselves; equal turns of a conversation all count, in the order of turn, role and text.
    """
    from pyspark.sql import functions as F

    from .shared import shuffle_width

    json_text = json_text or bpe.tokenizer_json()
    names = ["conv_id", "start", "length", "sequence_id", "offset", "loss_tokens"]

    def run(batches):
        from pyspark import TaskContext

        encoder, packer, base = bpe.encoder(json_text), Packer(limits), TaskContext.get().partitionId() << 33
        rows: list = []

        def take(pieces):
            for (conv_id, loss), start, length, sequence, offset in pieces:
                rows.append((conv_id, start, length, base + sequence, offset, int(loss[start + length] - loss[start])))

        def example(key, parts):
            loss = np.concatenate([[0], np.cumsum(np.concatenate(parts))])
            take(packer.add((key, loss), len(loss) - 1, loss))

        def batch():
            out = pa.RecordBatch.from_pydict({n: pa.array(c, pa.int64()) for n, c in zip(names, zip(*rows, strict=True), strict=True)})
            rows.clear()
            return out

        key, parts = None, []
        for got in batches:
            texts = got.column("text")
            for low, high in bpe.slices(texts):
                _, begins = encoder(texts.slice(low, high - low))
                some = got.slice(low, high - low)
                for conv_id, role, n in zip(some.column("conv_id").to_pylist(), some.column("role").to_pylist(), np.diff(begins), strict=True):
                    if parts and (conv_id is None or conv_id != key):
                        example(key, parts)
                        parts = []
                    key = conv_id
                    parts.append(np.full(n + 1, int(role == trained_role), np.int64))
                if len(rows) >= 10_000:
                    yield batch()
        if parts:
            example(key, parts)
        take(packer.close())
        if rows:
            yield batch()

    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", "role", "text")
    # turns without a conversation need not meet, and are dealt by what they say
    placed = rows.repartition(shuffle_width(turns.sparkSession), F.coalesce("conv_id", F.xxhash64("turn", "role", "text")))
    return placed.sortWithinPartitions("conv_id", "turn", "role", "text").mapInArrow(run, ", ".join(f"{n} long" for n in names))
