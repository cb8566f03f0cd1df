"""Language-model scores from an n-gram trie in Elias-Fano form.

1. Words are known by 64-bit fingerprints. A block of texts is cut into tokens once; its tokens, as numbers of the block's
   distinct words, and those words with their counts are staged. Hash buckets of words count them over all training
   documents, give them dense ids (frequent words first) and answer with id and count.
2. Blocks send their distinct n-grams of 2 to ``order`` words to buckets of the first word, as nested lists: followers of
   a word, followers of those pairs, and so on. A word with more than a bucket's share of all tokens is dealt over several
   buckets by its follower, in proportion to its count, so that no bucket holds a frequent word alone.
3. A bucket counts its n-grams, builds its shard of the trie (levels of Elias-Fano sequences and quantised
   probabilities in one flat byte string that can be memory-mapped) and answers every n-gram it was asked for by a successor
   search among the followers of its context. Buckets of a frequent word each tell how many followers they hold.
4. A document's score is summed in its block.

Smoothing: interpolated absolute discounting, P(w | h) = max(c(h w) - D, 0) / c(h) + D T(h) / c(h) P(w | h') with c(h) the
times h has a follower, T(h) the number of distinct followers, h' the context without its first word, and P(w) =
(c(w) - D1) / N for known words, D1 V / N for all unknown ones. A text's first words have the context there is, which begins
with one end token. D is a parameter and D1 = n1 / (n1 + 2 n2) from the corpus' counts of counts, so that scores depend
neither on the number of buckets nor on how the input is split. The discounted parts and back-off weights are kept as 16-bit
codes on a logarithmic scale (steps of 1/32 in log2), so that each is within 0.005 in log10 of the unquantised one.

Defined cases: null and empty texts hold the end token alone; repeated rows count again; a null doc_id is in training;
integer ids of any width are returned as long; extra columns are left out.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from . import textkit as tk
from .shared import shuffle_width, staged

_U = np.uint64
_END = _U(0xE0D0E0D0E0D0E0D1)
_ROW = "block long, bucket int, body binary"
_TOKENS, _STATS = -1, -2
_STEP = 32.0
#: Text that a block holds: its tokens and n-grams are arrays in one task.
BLOCK_BYTES = 12 << 20
#: What is taken off each count of an n-gram of two words or more.
DISCOUNT = 0.75
# For each byte and r the place of its r-th one.
_SELECT = np.array([[([i for i in range(8) if b >> i & 1] + [8] * 8)[r] for r in range(8)] for b in range(256)], np.uint8)


class EliasFano:
    """A non-decreasing sequence: low bits packed, high bits in unary. ``starts`` holds how many ones come before every 64
    bytes of the high bits, so that a place is found without decoding: the arrays may be views of a memory map."""

    def __init__(self, n: int, low_bits: int, low: np.ndarray, high: np.ndarray, starts: np.ndarray):
        self.n, self.low_bits, self.low, self.high, self.starts = n, low_bits, low, high, starts

    @classmethod
    def build(cls, values: np.ndarray, universe: int) -> EliasFano:
        n, v = len(values), values.astype("<u8")
        low_bits = min(56, max(0, int(universe // max(1, n)).bit_length() - 1))
        low = np.zeros(0, np.uint8)
        if low_bits:
            raw = np.unpackbits(v.view(np.uint8).reshape(-1, 8)[:, : -(-low_bits // 8)], axis=1, bitorder="little")
            low = np.packbits(raw[:, :low_bits].reshape(-1), bitorder="little")
        ones = (v >> _U(low_bits)).astype(np.int64) + np.arange(n)
        bits = np.zeros(-(-(int(ones[-1]) + 1 if n else 0) // 512) * 512, np.uint8)
        bits[ones] = 1
        high = np.packbits(bits, bitorder="little")
        starts = np.concatenate([[0], np.cumsum(np.bitwise_count(high.view("<u8")).reshape(-1, 8).sum(axis=1, dtype=np.int64))])
        # eight bytes more, so that any low part is one load of eight bytes
        return cls(n, low_bits, np.concatenate([low, np.zeros(8, np.uint8)]), high, starts.astype("<u8"))

    def _ones(self, i: np.ndarray) -> np.ndarray:
        """Places of the i-th ones."""
        at = np.searchsorted(self.starts, i.astype(np.uint64), side="right") - 1
        rest, bit = i - self.starts[at].astype(np.int64), at * 512
        for kind, size, count in (("<u8", 64, 8), ("u1", 8, 8)):
            view = self.high.view(kind)
            going = np.ones(len(i), bool)
            for _ in range(count - 1):
                ones = np.bitwise_count(view[bit // size]).astype(np.int64)
                going &= rest >= ones
                rest, bit = rest - ones * going, bit + size * going
        return bit + _SELECT[self.high[bit >> 3], rest]

    def _lows(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        bit = i.astype(np.int64) * self.low_bits
        words = np.lib.stride_tricks.as_strided(self.low, (len(self.low) - 7, 8), (1, 1))[bit >> 3].view("<u8").reshape(-1)
        return (words >> (bit & 7).astype(np.uint64)) & _U((1 << self.low_bits) - 1)

    def get(self, i: np.ndarray) -> np.ndarray:
        return ((self._ones(i) - i).astype(np.uint64) << _U(self.low_bits)) | self._lows(i)

    def all(self) -> np.ndarray:
        ones, at = np.flatnonzero(np.unpackbits(self.high, bitorder="little")), np.arange(self.n)
        return ((ones - at).astype(np.uint64) << _U(self.low_bits)) | self._lows(at)

    def successor(self, x: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """For each x the first index in [begin, end) whose value is >= x, or end. Few are found by binary search over
        all x at once, without decoding; many by one pass over the decoded sequence."""
        if 8 * len(x) >= self.n:
            return np.clip(np.searchsorted(self.all(), x), begin, end)
        lo, hi = begin.astype(np.int64).copy(), end.astype(np.int64).copy()
        while len(at := np.flatnonzero(lo < hi)):
            mid = (lo[at] + hi[at]) >> 1
            less = self.get(mid) < x[at]
            lo[at] = np.where(less, mid + 1, lo[at])
            hi[at] = np.where(less, hi[at], mid)
        return lo

    def to_bytes(self) -> bytes:
        head = np.array([self.n, self.low_bits, len(self.starts), len(self.low), len(self.high)], "<u8")
        return b"".join(x.tobytes() for x in (head, self.starts, self.high, self.low)) + bytes(-len(self.low) % 8)

    @classmethod
    def from_bytes(cls, raw: np.ndarray, at: int) -> tuple[EliasFano, int]:
        n, low_bits, a, b, c = (int(x) for x in raw[at : at + 40].view("<u8"))
        at += 40
        low = at + 8 * a + c
        return cls(n, low_bits, raw[low : low + b], raw[at + 8 * a : low], raw[at : at + 8 * a].view("<u8")), low + b + -b % 8


def quantise(p: np.ndarray) -> np.ndarray:
    """Codes of probabilities in (0, 1]: 0 stands for none."""
    with np.errstate(divide="ignore"):
        code = np.round(-np.log2(p) * _STEP)
    return np.where(p > 0, np.clip(code, 0, 65534) + 1, 0).astype("<u2")


def restore(code: np.ndarray) -> np.ndarray:
    return np.where(code > 0, np.exp2(-(code.astype(np.float64) - 1) / _STEP), 0.0)


class Trie:
    """Levels of an n-gram trie. ``ids[0]``: sorted distinct roots; below each level, children of a node lie together,
    as ids relative to their context: a level stores child id + context number * universe, which only rises."""

    MAGIC = b"EFTRIE02"

    def __init__(self, universe: int, ids: list, pointers: list, values: list, backoff: list):
        self.universe, self.ids, self.pointers, self.values, self.backoff = universe, ids, pointers, values, backoff

    @classmethod
    def build(cls, grams: list[np.ndarray], probabilities: list[np.ndarray], backoff: list[np.ndarray], universe: int) -> Trie:
        """grams[k]: sorted distinct rows of k + 1 word ids (< universe), each one's prefix present in grams[k - 1];
        probabilities[k]: one for each; backoff[k]: weights of the grams of level k (but the last)."""
        keys, levels = [], []
        for rows in grams:
            parent = np.zeros(len(rows), np.int64)
            for j, key in enumerate(keys):
                parent = np.searchsorted(key, parent.astype(np.uint64) * _U(universe) + rows[:, j].astype(np.uint64))
            levels.append((rows[:, -1], parent))
            keys.append(parent.astype(np.uint64) * _U(universe) + rows[:, -1].astype(np.uint64))
        return cls.assemble(levels, probabilities, backoff, universe)

    @classmethod
    def assemble(cls, levels: list[tuple[np.ndarray, np.ndarray]], probabilities: list[np.ndarray], backoff: list[np.ndarray], universe: int) -> Trie:
        """levels[k]: the nodes' last words, and their parents' places in the level above, in sorted order."""
        ids, pointers, above = [], [], 1
        for k, (last, parent) in enumerate(levels):
            ids.append(EliasFano.build(last.astype(np.uint64) + parent.astype(np.uint64) * _U(universe), max(1, above) * universe))
            if k:
                pointers.append(EliasFano.build(np.concatenate([[0], np.cumsum(np.bincount(parent, minlength=above))]), len(last) + 1))
            above = len(last)
        return cls(universe, ids, pointers, [quantise(p) for p in probabilities], [quantise(b) for b in backoff])

    def step(self, k: int, up: np.ndarray, words: np.ndarray) -> np.ndarray:
        """Nodes of level ``k`` for the nodes above (none for the roots) and the next words; -1 where there is none."""
        out, q = np.full(len(words), -1, np.int64), np.flatnonzero(up >= 0) if k else np.arange(len(words))
        if k == 0:
            begin, end, key = np.zeros(len(q), np.int64), np.full(len(q), self.ids[0].n), words.astype(np.uint64)
        else:
            own = up[q]
            if 8 * len(own) >= self.pointers[k - 1].n:
                edges = self.pointers[k - 1].all().astype(np.int64)
                begin, end = edges[own], edges[own + 1]
            else:
                begin, end = self.pointers[k - 1].get(own).astype(np.int64), self.pointers[k - 1].get(own + 1).astype(np.int64)
            key = words[q].astype(np.uint64) + own.astype(np.uint64) * _U(self.universe)
        found = self.ids[k].successor(key, begin, end)
        hit = np.flatnonzero(found < end)
        at = found[hit]
        if 8 * len(at) >= self.ids[k].n:
            right = self.ids[k].all()[at] == key[hit]
        else:
            right = self.ids[k].get(at) == key[hit]
        out[q[hit[right]]] = at[right]
        return out

    def find(self, grams: np.ndarray) -> list[np.ndarray]:
        """For each query (row of ids) the node of each of its prefixes, or -1."""
        nodes = [self.step(0, np.zeros(0, np.int64), grams[:, 0])]
        for k in range(1, grams.shape[1]):
            nodes.append(self.step(k, nodes[-1], grams[:, k]))
        return nodes

    def to_bytes(self) -> bytes:
        out = [self.MAGIC, np.array([self.universe, len(self.ids)], "<u8").tobytes()]
        for k, level in enumerate(self.ids):
            out.append(level.to_bytes())
            if k:
                out.append(self.pointers[k - 1].to_bytes())
            for codes in (self.values[k], self.backoff[k] if k < len(self.backoff) else self.values[k][:0]):
                out += [np.array([len(codes)], "<u8").tobytes(), codes.tobytes(), bytes(-2 * len(codes) % 8)]
        return b"".join(out)

    @classmethod
    def from_bytes(cls, data) -> Trie:
        """``data``: bytes, or numpy.memmap of a file that holds them. Nothing is copied or decoded."""
        raw = np.frombuffer(data, np.uint8) if not isinstance(data, np.ndarray) else data
        if raw[:8].tobytes() != cls.MAGIC:
            raise ValueError("not a trie")
        universe, n = (int(x) for x in raw[8:24].view("<u8"))
        at, ids, pointers, codes = 24, [], [], ([], [])
        for k in range(n):
            level, at = EliasFano.from_bytes(raw, at)
            ids.append(level)
            if k:
                level, at = EliasFano.from_bytes(raw, at)
                pointers.append(level)
            for into in codes:
                size = int(raw[at : at + 8].view("<u8")[0])
                into.append(raw[at + 8 : at + 8 + 2 * size].view("<u2"))
                at += 8 + 2 * size + -2 * size % 8
        return cls(universe, ids, pointers, codes[0], codes[1][:-1])


def lowered(column: pa.Array) -> pa.Array:
    """A-Z in lower case, all else unchanged."""
    texts = tk.Texts(column)
    data = texts.data.copy()
    data[(data >= 65) & (data <= 90)] += 32
    return pa.Array.from_buffers(pa.large_string(), len(texts), [None, pa.py_buffer(texts.offsets), pa.py_buffer(data)])


def _tokens(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprints of all tokens with each document's end token, and the documents' first tokens."""
    texts = tk.Texts(lowered(tk.one(table, "text")))
    starts, ends, first = texts.words()
    n = len(texts)
    out = np.full(len(starts) + n, _END, np.uint64)
    is_word = np.ones(len(out), bool)
    is_word[first[1:] + np.arange(n)] = False
    out[is_word] = texts.hashes(starts, ends)
    return out, first + np.arange(n + 1)


def is_held_out(doc_ids: pa.Array, modulus: int, remainder: int) -> np.ndarray:
    from zlib import crc32

    return np.array([crc32(str(x).encode()) % modulus == remainder if x is not None else False for x in doc_ids.to_pylist()], bool)


def _join(*parts: bytes) -> bytes:
    return np.array([len(parts), *map(len, parts)], "<u4").tobytes() + b"".join(parts)


def _parts(data: bytes) -> list[bytes]:
    n = int(np.frombuffer(data[:4], "<u4")[0])
    at, out = 4 * n + 4, []
    for size in np.frombuffer(data[4:at], "<u4").tolist():
        out.append(data[at : at + size])
        at += size
    return out


def _rows(rows: list[tuple[int, int, bytes]]) -> dict:
    return {"block": pa.array([a for a, _, _ in rows], pa.int64()), "bucket": pa.array([b for _, b, _ in rows], pa.int32()), "body": pa.array([x for _, _, x in rows], pa.binary())}


class _Block:
    """A staged block: its documents, and its tokens as numbers of its distinct words, which are sorted by bucket."""

    def __init__(self, body: bytes):
        docs, sizes, held, tokens, edges, end = _parts(body)
        self.docs = tk.one(tk.from_ipc(docs), "doc_id")
        self.first = np.concatenate([[0], np.cumsum(tk.from_planes(sizes))]).astype(np.int64)
        self.held = tk.from_planes(held).astype(bool)
        self.tokens, self.edges, self.end = tk.from_planes(tokens), tk.from_planes(edges), int(tk.from_planes(end)[0])

    def words(self, answers: dict[int, bytes]) -> None:
        """Global ids and counts of the block's words, by what the buckets answered."""
        self.ids, self.counts = np.zeros(self.edges[-1], np.int64), np.zeros(self.edges[-1], np.int64)
        for b in np.flatnonzero(np.diff(self.edges)):
            ids, counts = _parts(answers[int(b)])
            self.ids[self.edges[b] : self.edges[b + 1]], self.counts[self.edges[b] : self.edges[b + 1]] = tk.from_planes(ids), tk.from_planes(counts)

    def levels(self, order: int, n: int, total: int) -> list[_Level]:
        """The block's distinct n-grams of 2 .. order words, sorted by bucket, context and last word."""
        by_id = np.argsort(self.ids)
        rank = np.empty(len(by_id), np.int64)
        rank[by_id] = np.arange(len(by_id))
        ids, bits = self.ids[by_id].astype(np.uint64), max(1, len(by_id).bit_length())
        # buckets of a frequent word: in proportion to its share of all tokens
        ways = 1 + self.counts[by_id] * n // max(total, 1)
        word, begins = rank[self.tokens], self.first[:-1]
        since = (np.arange(len(word)) - np.repeat(begins, np.diff(self.first))).astype(np.int32)
        before = np.empty_like(word)
        before[1:] = word[:-1]
        before[begins] = rank[self.end]
        train = np.repeat(~self.held, np.diff(self.first))
        out, at, contexts = [], np.arange(len(word)), 0
        for words in range(2, order + 1):
            keys, inverse = tk.grouped((before.astype(np.uint64) << _U(bits)) | word[at].astype(np.uint64), bits + (bits if words == 2 else contexts.bit_length()))
            context, last = (keys >> _U(bits)).astype(np.int64), (keys & _U((1 << bits) - 1)).astype(np.int64)
            if words == 2:
                split = np.where(ways[context] > 1, ids[last].astype(np.int64) % ways[context], 0)
                bucket = _home(ids[context], split, n)
                order_ = np.argsort(bucket.astype(np.uint16) if n < 1 << 16 else bucket, kind="stable")
                place = np.empty(len(order_), np.int64)
                place[order_] = np.arange(len(order_))
                context, last, bucket, inverse = context[order_], last[order_], bucket[order_], place[inverse]
                edges = np.searchsorted(bucket, np.arange(n + 1))
            else:
                edges = np.searchsorted(context, edges)
            of = np.full(len(word), -1, np.int32)
            of[at] = inverse
            out.append(_Level(context, ids[last], np.bincount(inverse[train[at]], minlength=len(keys)), of, edges))
            del inverse
            # the n-grams that end one token before
            at, contexts = np.flatnonzero(since >= words - 1), len(keys)
            before = of[at - 1]
        self.first_ids, self.ways, self.rank, self.by_id = ids, ways, rank, by_id
        return out

    def hot(self, level: _Level, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words of several buckets that are contexts here: one row for each bucket: bucket, word, and its edges."""
        seen = np.zeros(len(self.ways), bool)
        seen[level.context] = True
        hot = np.flatnonzero(seen & (self.ways > 1))
        word = np.repeat(hot, self.ways[hot])
        split = np.arange(len(word)) - np.repeat(np.cumsum(self.ways[hot]) - self.ways[hot], self.ways[hot])
        bucket = _home(self.first_ids[word], split, n)
        order = np.lexsort((word, bucket))
        bucket, word = bucket[order], word[order]
        # two splits may share a bucket: it is asked once
        new = np.ones(len(word), bool)
        new[1:] = (bucket[1:] != bucket[:-1]) | (word[1:] != word[:-1])
        return bucket[new], word[new], np.searchsorted(bucket[new], np.arange(n + 1))


class _Level:
    def __init__(self, context: np.ndarray, last: np.ndarray, counts: np.ndarray, of: np.ndarray, edges: np.ndarray):
        self.context, self.last, self.counts, self.of, self.edges = context, last, counts, of, edges


def _home(ids: np.ndarray, split: np.ndarray, n: int) -> np.ndarray:
    return (tk.mix(ids * _U(0x9E3779B97F4A7C15) + split.astype(np.uint64) + _U(1)) % _U(n)).astype(np.int64)


def _runs(sorted_values: np.ndarray) -> np.ndarray:
    """Where a new value begins."""
    new = np.ones(len(sorted_values), bool)
    new[1:] = sorted_values[1:] != sorted_values[:-1]
    return new


class _Asked:
    """What one block asks of one bucket: nested lists of n-grams, and the frequent words whose followers it wants counted."""

    def __init__(self, body: bytes):
        parts = [tk.from_planes(x).astype(np.int64) for x in _parts(body)]
        self.hot, self.hot_counts, first, *rest = parts
        self.first, self.levels = np.cumsum(first), [tuple(rest[i : i + 3]) for i in range(0, len(rest), 3)]


def _asked(block: _Block, levels: list[_Level], n: int):
    """(bucket, body) for each bucket that the block needs."""
    bucket, word, hot_edges = block.hot(levels[0], n)
    counts = block.counts[block.by_id]
    for b in range(n):
        hot, a, z = word[hot_edges[b] : hot_edges[b + 1]], levels[0].edges[b], levels[0].edges[b + 1]
        if z == a and not len(hot):
            continue
        first = block.first_ids[levels[0].context[a:z]].astype(np.int64)
        parts = [tk.planes(block.first_ids[hot]), tk.planes(counts[hot]), tk.planes(np.diff(first, prepend=0))]
        for k, level in enumerate(levels):
            low, high = level.edges[b], level.edges[b + 1]
            up = level.context[low:high] - levels[k - 1].edges[b] if k else None
            many = np.bincount(up, minlength=int(levels[k - 1].edges[b + 1] - levels[k - 1].edges[b])) if k else np.zeros(0, np.int64)
            parts += [tk.planes(many), tk.planes(level.last[low:high]), tk.planes(level.counts[low:high])]
        yield b, _join(*parts)


class _Shard:
    """A bucket's n-grams as a trie, and the place of everything asked in it."""

    def __init__(self, asked: list[_Asked], order: int, universe: int, discount: float):
        bits = max(1, int(universe).bit_length())
        mask = _U((1 << bits) - 1)
        roots, up = tk.grouped(np.concatenate([x.first for x in asked]).astype(np.uint64), bits)
        self.roots, self.places, self.words, self.parents, times = roots, [up], [roots.astype(np.int64)], [None], []
        for k in range(order - 1):
            last = np.concatenate([x.levels[k][1] for x in asked]).astype(np.uint64)
            if k:
                up = np.repeat(up, np.concatenate([x.levels[k][0] for x in asked]))
            keys, inverse = tk.grouped((up.astype(np.uint64) << _U(bits)) | last, bits + max(1, len(self.words[-1])).bit_length())
            times.append(np.bincount(inverse, weights=np.concatenate([x.levels[k][2] for x in asked]), minlength=len(keys)))
            self.words.append((keys & mask).astype(np.int64))
            self.parents.append((keys >> _U(bits)).astype(np.int64))
            self.places.append(inverse)
            up = inverse
        whole = np.full(len(roots), -1.0)
        for x in asked:
            at = np.searchsorted(roots, x.hot.astype(np.uint64))
            ok = np.flatnonzero(at < len(roots))
            ok = ok[roots[at[ok]].astype(np.int64) == x.hot[ok]]
            whole[at[ok]] = x.hot_counts[ok]
        self._build(times, whole, universe, discount)

    def _build(self, times: list[np.ndarray], whole: np.ndarray, universe: int, discount: float) -> None:
        """The trie of what training holds. ``whole``: the counts of roots that have followers in other buckets too."""
        kept = [np.bincount(self.parents[1][times[0] > 0], minlength=len(self.roots)) > 0, *[t > 0 for t in times]]
        number = [np.cumsum(x) - 1 for x in kept]
        levels, shares, backoff = [(self.words[0][kept[0]], np.zeros(int(kept[0].sum()), np.int64))], [np.ones(int(kept[0].sum()))], []
        self.kinds = np.zeros(len(self.roots), np.int64)
        for k, t in enumerate(times):
            own = kept[k + 1]
            parent, c = number[k][self.parents[k + 1][own]], t[own]
            total = np.bincount(parent, weights=c, minlength=int(kept[k].sum()))
            kinds = np.bincount(parent, minlength=len(total))
            if k == 0:
                self.kinds[kept[0]] = kinds
                total = np.where(whole[kept[0]] >= 0, whole[kept[0]], total)
            levels.append((self.words[k + 1][own], parent))
            shares.append((c - discount) / np.maximum(total, 1)[parent])
            backoff.append(np.where(total > 0, discount * kinds / np.maximum(total, 1), 1.0))
        self.trie = Trie.assemble(levels, shares, backoff, universe)

    def answers(self, asked: list[_Asked]):
        """A body for each block, in the order that it asked: shares of all n-grams, weights of all contexts, and followers."""
        trie, up, codes = self.trie, None, []
        for k, words in enumerate(self.words):
            nodes = trie.step(k, np.zeros(0, np.int64) if k == 0 else up[self.parents[k]], words)
            share = np.zeros(len(nodes), "<u2")
            share[nodes >= 0] = trie.values[k][nodes[nodes >= 0]]
            # a context that training never followed backs off with weight one
            weight = np.ones(len(nodes), "<u2")
            if k < len(trie.backoff):
                weight[nodes >= 0] = trie.backoff[k][nodes[nodes >= 0]]
            codes.append((share, weight))
            up = nodes
        read = [0] * len(codes)
        for x in asked:
            place = self.places[0][read[0] : read[0] + len(x.first)]
            at = np.searchsorted(self.roots, x.hot.astype(np.uint64))
            kinds = np.append(self.kinds, 0)[np.where((at < len(self.roots)) & (np.append(self.roots, 0)[at].astype(np.int64) == x.hot), at, len(self.roots))]
            parts = [tk.planes(kinds), tk.planes(codes[0][1][place[_runs(x.first)]])]
            read[0] += len(x.first)
            for k, (_, last, _) in enumerate(x.levels, 1):
                place = self.places[k][read[k] : read[k] + len(last)]
                parts.append(tk.planes(codes[k][0][place]))
                if k < len(x.levels):
                    parts.append(tk.planes(codes[k][1][place[x.levels[k][0] > 0]]))
                read[k] += len(last)
            yield _join(*parts)


def _counted(docs, modulus: int):
    """Staged blocks and word answers, and the corpus' figures."""
    from pyspark.sql import functions as F

    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    n = 4 * shuffle_width(docs.sparkSession)

    def cut(batches):
        for ordinal, table in tk.blocks(batches, limit=BLOCK_BYTES):
            fingerprints, first = _tokens(table)
            words, at = tk.numbered(fingerprints)
            del fingerprints
            number, held = tk.block_id(ordinal, table), is_held_out(tk.one(table, "doc_id"), modulus, 0)
            counts = np.bincount(at[np.repeat(~held, np.diff(first))], minlength=len(words))
            edges, _ = tk.by_bucket(words, n)
            rows = [(number, b, _join(tk.deltas(words[edges[b] : edges[b + 1]]), tk.planes(counts[edges[b] : edges[b + 1]]))) for b in np.flatnonzero(np.diff(edges)).tolist()]
            body = _join(tk.to_ipc(table.select(["doc_id"])), tk.planes(np.diff(first)), tk.planes(held), tk.planes(at), tk.planes(edges), tk.planes(np.searchsorted(words, [_END])))
            yield pa.RecordBatch.from_pydict(_rows([*rows, (number, _TOKENS, body)]))

    def count(table: pa.Table) -> pa.Table:
        sent = [_parts(x) for x in tk.one(table, "body").to_pylist()]
        words, bucket = [tk.undeltas(a) for a, _ in sent], table.column("bucket")[0].as_py()
        known, inverse = tk.grouped(np.concatenate(words), 64)
        counts = np.bincount(inverse, weights=np.concatenate([tk.from_planes(b) for _, b in sent]).astype(float), minlength=len(known)).astype(np.int64)
        ids = np.empty(len(known), np.int64)
        ids[np.argsort(-counts, kind="stable")] = np.arange(len(known)) * n + bucket
        rows, at = [], 0
        for block, w in zip(table.column("block").to_pylist(), words, strict=True):
            own = inverse[at : at + len(w)]
            rows.append((block, bucket, _join(tk.planes(ids[own]), tk.planes(counts[own]))))
            at += len(w)
        trained = counts[counts > 0]
        stats = [int(trained.sum()), len(trained), int((trained == 1).sum()), int((trained == 2).sum()), int(ids.max()) + 1]
        return pa.table(_rows([*rows, (0, _STATS, np.array(stats, "<u8").tobytes())]))

    blocks = staged(docs.mapInArrow(cut, _ROW), "blocks")
    told = staged(blocks.filter(F.col("bucket") >= 0).groupBy("bucket").applyInArrow(count, _ROW), "words")
    # one row of five counts for each bucket
    stats = [np.frombuffer(bytes(r.body), "<u8").astype(np.int64).tolist() for r in told.filter(F.col("bucket") == _STATS).select("body").collect()]
    total, distinct, once, twice = (sum(s[i] for s in stats) for i in range(4))
    d1 = min(max(once / (once + 2 * twice) if once + twice else 0.5, 0.01), 0.99)
    both = blocks.filter(F.col("bucket") == _TOKENS).unionByName(told.filter(F.col("bucket") >= 0))
    return both, n, total, distinct, d1, max((s[4] for s in stats), default=1)


def _of_block(table: pa.Table) -> tuple[int, _Block]:
    said = dict(zip(table.column("bucket").to_pylist(), tk.one(table, "body").to_pylist(), strict=True))
    block = _Block(said[_TOKENS])
    block.words(said)
    return table.column("block")[0].as_py(), block


def _asks(both, n: int, total: int, order: int):
    def ask(table: pa.Table) -> pa.Table:
        number, block = _of_block(table)
        return pa.table(_rows([(number, b, body) for b, body in _asked(block, block.levels(order, n, total), n)]))

    return both.groupBy("block").applyInArrow(ask, _ROW).groupBy("bucket")


def shards(docs, modulus: int = 10, order: int = 3, discount: float = DISCOUNT):
    """The model itself: (bucket, body) with one trie a bucket, to be written wherever it is wanted. ``Trie.from_bytes``
    opens a body that lies in a file by numpy.memmap."""
    both, n, total, _, _, universe = _counted(docs, modulus)

    def build(table: pa.Table) -> pa.Table:
        shard = _Shard([_Asked(x) for x in tk.one(table, "body").to_pylist()], order, universe, discount)
        return pa.table({"bucket": table.column("bucket").slice(0, 1), "body": pa.array([shard.trie.to_bytes()], pa.binary())})

    return _asks(both, n, total, order).applyInArrow(build, "bucket int, body binary")


def score(docs, modulus: int = 10, order: int = 3, discount: float = DISCOUNT):
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every whole text, under a model of
    ``order`` words (2 at least)."""
    both, n, total, distinct, d1, universe = _counted(docs, modulus)

    def answer(table: pa.Table) -> pa.Table:
        asked = [_Asked(x) for x in tk.one(table, "body").to_pylist()]
        shard = _Shard(asked, order, universe, discount)
        shard.trie = Trie.from_bytes(shard.trie.to_bytes())
        return pa.table(_rows(list(zip(table.column("block").to_pylist(), table.column("bucket").to_pylist(), shard.answers(asked), strict=True))))

    def finish(own: pa.Table, answers: pa.Table) -> pa.Table:
        if not own.num_rows:
            return empty
        _, block = _of_block(own)
        levels = block.levels(order, n, total)
        said = {b: [tk.from_planes(x) for x in _parts(body)] for b, body in zip(answers.column("bucket").to_pylist(), tk.one(answers, "body").to_pylist(), strict=True)}
        known = block.counts > 0
        word = np.where(known, (block.counts - d1) / max(total, 1), max(d1 * distinct, 1e-9) / max(total, 1)) if total else np.ones(len(known))
        base = np.log10((block.counts + 0.1) / (total + 0.1 * (distinct + 1)))
        p = word[block.tokens]
        _, hot, hot_edges = block.hot(levels[0], n)
        followers = np.zeros(len(known))
        for k, level in enumerate(levels):
            # shares of the n-grams, and weights of the words or shorter n-grams that are their contexts
            share, weight = np.zeros(len(level.last)), np.ones(len(levels[k - 1].last) if k else len(known))
            followed = np.bincount(level.context, minlength=len(weight)) > 0
            for b, parts in said.items():
                a, z = level.edges[b], level.edges[b + 1]
                share[a:z] = restore(parts[2 + 2 * k])
                if k:
                    up = slice(levels[k - 1].edges[b], levels[k - 1].edges[b + 1])
                    weight[up][followed[up]] = restore(parts[1 + 2 * k])
                else:
                    weight[level.context[a:z][_runs(level.context[a:z])]] = restore(parts[1])
                    np.add.at(followers, hot[hot_edges[b] : hot_edges[b + 1]], parts[0])
            if not k:
                shared = np.flatnonzero(followed & (block.ways > 1))
                weight[shared] = restore(quantise(discount * followers[shared] / block.counts[block.by_id][shared]))
            at = np.flatnonzero(level.of >= 0)
            of = level.of[at]
            p[at] = share[of] + weight[level.context[of]] * p[at]
        p = np.log10(np.minimum(p, 1.0))
        sums = lambda x: np.add.reduceat(x, block.first[:-1])  # noqa: E731  every document holds a token
        return pa.table({
            "doc_id": block.docs, "held_out": pa.array(block.held), "n_tokens": pa.array(np.diff(block.first), pa.int64()), "n_known": pa.array(sums(known[block.tokens].astype(np.int64)), pa.int64()),
            "train_tokens": pa.array([total] * len(block.held), pa.int64()), "base_score": pa.array(sums(base[block.tokens]), pa.float64()), "score": pa.array(sums(p), pa.float64()),
        })

    empty = pa.table({"doc_id": pa.array([], pa.int64()), "held_out": pa.array([], pa.bool_()), "n_tokens": pa.array([], pa.int64()), "n_known": pa.array([], pa.int64()), "train_tokens": pa.array([], pa.int64()), "base_score": pa.array([], pa.float64()), "score": pa.array([], pa.float64())})
    told = _asks(both, n, total, order).applyInArrow(answer, _ROW)
    return both.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(finish, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
