"""BPE encoding and decoding through a table of distinct words.

``encode_decode`` splits texts at white space, sends each block's distinct words to hash buckets, encodes every
distinct word once in its bucket, and joins the ids back to the word positions of the block. Decoding joins
ids with the tokenizer's id-to-piece table (a fixed 49 thousand rows, carried with the task).

Words are what stands between characters of Unicode White_Space. The tokenizer drops white space, and no piece
of it crosses white space, so that a text's ids are its words' ids in order; special tokens inside a word are
found by the library when the word is encoded.

Defined cases: null and empty texts have no ids and decode to an empty text; repeated rows each give a row;
extra columns are left out; a null doc_id is kept as it is.
"""

from __future__ import annotations

import os
import re
from unicodedata import is_normalized, normalize

import numpy as np
import pyarrow as pa

from . import textkit as tk

# The characters of Unicode White_Space.
_WHITE_SPACE = "".join(map(chr, [*range(9, 14), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]))
_ODD = re.compile("[\x1c-\x1f]")
_SPLIT = re.compile(f"[^{_WHITE_SPACE}]+")
CACHE_WORDS = 2_000_000
#: Text a block of the distinct-word table holds: its words are Python strings in one task.
ENCODE_BLOCK_BYTES = 8 << 20


def tokenizer_json(path: str | None = None) -> str:
    if path is None:
        from driftrange import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as file:
        return file.read()


def split(text: str) -> list[str]:
    """str.split() also splits at four control characters that the tokenizer keeps."""
    return _SPLIT.findall(text) if _ODD.search(text) else text.split()


def load(json_text: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_str(json_text)
    tokenizer.no_truncation()
    tokenizer.no_padding()
    return tokenizer


def check(tokenizer, decoding: bool = False) -> None:
    """Raise where a tokenizer file breaks what this module builds on: white space is dropped and parts words, and ids are
    decoded by joining pieces with a space."""
    ids = lambda text: tokenizer.encode(text, add_special_tokens=False).ids
    if ids(" \t\n") or ids("one 2 Three's, end") != ids("one") + ids("2") + ids("three's,") + ids("end") or ids("ab-12") != ids("ab") + ids("-") + ids("12"):
        raise ValueError("the tokenizer does not cut texts at white space and between letters, digits and signs")
    if decoding and tokenizer.decoder is not None:
        raise ValueError("the tokenizer names a decoder; pieces are joined by a space only where it names none")


def encode_words(tokenizer, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Lengths and flat ids of single words."""
    flat, lengths = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
    for low in range(0, len(words), 500):
        part = words[low : low + 500]
        some, ids = _encode_joined(tokenizer, " ".join(part), len(part))
        lengths.append(some)
        flat.append(ids)
    return np.concatenate(lengths), np.concatenate(flat)


def _encode_joined(tokenizer, text: str, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Lengths and flat ids of ``n`` words joined by one space, which the library encodes as one text. A piece stands for
    as many bytes as its vocabulary entry has, so that words end where the bytes of their normal form do. Where
    pieces and words do not end together, the library's offsets tell words apart."""
    sizes = _sizes(tokenizer)
    found = tokenizer.encode(text, add_special_tokens=False)
    ids = np.array(found.ids, np.uint32)
    if text.isascii():
        plain = text.encode()
    else:
        plain = (text if is_normalized("NFC", text) else normalize("NFC", text)).lower().encode()
    gaps = np.flatnonzero(np.frombuffer(plain, np.uint8) == 0x20)
    if len(gaps) == n - 1:
        ends = np.append(gaps, len(plain)) - np.arange(n)
        pieces = np.cumsum(sizes[ids])
        last = np.searchsorted(pieces, ends)
        if len(ids) and pieces[-1] == ends[-1] and (pieces[last] == ends).all():
            return np.diff(last + 1, prepend=0), ids
    begins = np.cumsum([0] + [len(w) + 1 for w in text.split(" ")[:-1]])
    of = np.searchsorted(begins, np.array([a for a, _ in found.offsets], np.int64), side="right") - 1
    return np.bincount(of, minlength=n), ids


_SIZES: dict = {}


def _sizes(tokenizer) -> np.ndarray:
    """Bytes that each id's piece stands for: a byte-level piece has one character for a byte, and perhaps a word end."""
    if _SIZES.get("of") is not tokenizer:
        suffix = getattr(tokenizer.model, "end_of_word_suffix", None) or ""
        added = {x.content: len(x.content.encode()) for x in tokenizer.get_added_tokens_decoder().values()}
        vocabulary = tokenizer.get_vocab()
        out = np.zeros(max(vocabulary.values()) + 1, np.int64)
        for piece, i in vocabulary.items():
            out[i] = added.get(piece, len(piece.removesuffix(suffix)))
        _SIZES.update(of=tokenizer, sizes=out)
    return _SIZES["sizes"]


def gather(flat: np.ndarray, begins: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenated runs ``flat[begins[i]:begins[i + 1]]`` for i in at, and their ends."""
    lengths = begins[at + 1] - begins[at]
    ends = np.cumsum(lengths)
    if not len(at) or not ends[-1]:
        return flat[:0], ends
    return flat[np.repeat(begins[at] - (ends - lengths), lengths) + np.arange(ends[-1])], ends


class _Numbers(dict):
    """Numbers words as they come; ``new`` has those that are not encoded yet."""

    def __init__(self):
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        self[word] = number = len(self)
        self.new.append(word)
        return number


# Kinds of bytes: 0 white space, 1 letter, 2 digit, 3 other, 4 apostrophe, 5 bar, 6 beyond ASCII.
_KIND = np.full(256, 3, np.uint8)
_KIND[[9, 10, 11, 12, 13, 32]] = 0
_KIND[[*range(65, 91), *range(97, 123)]] = 1
_KIND[48:58] = 2
_KIND[[39, 124]] = 4, 5
_KIND[128:] = 6


def _edges() -> tuple[np.ndarray, np.ndarray]:
    """By 8 * kind of a byte + kind of the next: whether a unit begins at the next, and whether one ends at the first.

    Between ASCII letters, digits and other signs the tokenizer always cuts; it does not always do so after an apostrophe, and
    bars occur inside special tokens.
    """
    cuts = [(1, 2), (2, 1), (1, 3), (3, 1), (2, 3), (3, 2), (1, 4), (2, 4), (4, 2)]
    begin, end = np.zeros(64, bool), np.zeros(64, bool)
    for a in range(7):
        for b in range(7):
            cut = (a, b) in cuts
            begin[8 * a + b] = b > 0 and (a == 0 or cut)
            end[8 * a + b] = a > 0 and (b == 0 or cut)
    return begin, end


_BEGINS, _ENDS = _edges()


def units(texts: tk.Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the runs of bytes that the tokenizer encodes by themselves, and each text's first. A-Z becomes
    a-z in ``texts`` where that changes no id: no mark can follow an ASCII letter before another ASCII byte, and a
    slice that may hold the beginning of a special token stays as it is."""
    data = texts.data
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(texts) + 1, np.int64)
    kind = _KIND[data]
    if not ((data[:-1] == 60) & (kind[1:] == 5)).any():
        upper = (data >= 65) & (data <= 90)
        upper[:-1] &= data[1:] < 128
        texts.data = data = data + (upper.astype(np.uint8) << 5)
    pair = kind[:-1] << 3
    pair |= kind[1:]
    begin, end = np.empty(len(data), bool), np.empty(len(data), bool)
    begin[1:], end[:-1] = _BEGINS[pair], _ENDS[pair]
    inner = texts.offsets[1:-1]
    begin[texts.offsets[:-1][texts.offsets[:-1] < len(data)]] = True
    end[inner[inner > 0] - 1] = True
    begin[0] = end[-1] = True
    begin &= kind > 0
    end &= kind > 0
    starts, ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, texts.offsets)


def _heads(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The first eight bytes of each range, zeros after its end."""
    held = np.concatenate([data, np.zeros(8, np.uint8)])
    words = np.lib.stride_tricks.as_strided(held, (len(data) + 1, 8), (1, 1))[starts].view("<u8").reshape(-1)
    return words & _MASKS[np.minimum(ends - starts, 8)]


_MASKS = np.array([(1 << (8 * i)) - 1 for i in range(9)], np.uint64)


class Encoder:
    """Ids of whole texts with a bounded cache, for operators that only need ids at hand.

    Texts are cut into units (``units``) by array operations. A unit is looked up by a 64-bit hash and then by its length and
    first eight bytes; units that are new, or that share a hash with another, are encoded by the library, many at a time.
    """

    def __init__(self, json_text: str, limit: int | None = None):
        self.tokenizer, self.limit = load(json_text), limit
        check(self.tokenizer)
        self.clear()

    def clear(self) -> None:
        self.table, self.flat, self.begins, self.used = tk.Table(), np.zeros(1 << 16, np.uint32), np.zeros(1 << 14, np.int64), 0
        self.marks, self.hits = np.zeros(1 << 14, np.uint64), np.zeros(1 << 14, np.int32)

    def _store(self, hashes: np.ndarray, marks: np.ndarray, lengths: np.ndarray, ids: np.ndarray) -> None:
        n, used = self.table.n, self.used + len(ids)
        self.table.add(hashes)
        if used > len(self.flat):
            self.flat = np.concatenate([self.flat[: self.used], np.zeros(used, np.uint32)])
        if self.table.n + 1 > len(self.begins):
            more = np.zeros(self.table.n + 1, np.int64)
            self.begins = np.concatenate([self.begins[: n + 1], more])
            self.marks, self.hits = np.concatenate([self.marks[:n], more.view(np.uint64), more[:1].view(np.uint64)]), np.concatenate([self.hits[:n], np.zeros(len(more) + 1, np.int32)])
        self.flat[self.used : used] = ids
        self.begins[n + 1 : self.table.n + 1] = self.used + np.cumsum(lengths)
        self.marks[n : self.table.n], self.hits[n : self.table.n] = marks, 0
        self.used = used

    def _forget(self) -> None:
        """Keep the units that were met three times or more; most others never come again."""
        limit = self.limit or CACHE_WORDS
        kept = np.flatnonzero(self.hits[: self.table.n] > 2)
        ids, ends = gather(self.flat, self.begins, kept)
        if len(kept) > limit // 2 or len(ids) > 4 * limit:
            return self.clear()
        hashes = np.zeros(self.table.n, np.uint64)
        held = self.table.keys != 0
        hashes[self.table.numbers[held]] = self.table.keys[held]
        marks, ids = self.marks[kept], ids.copy()
        self.clear()
        self._store(hashes[kept], marks, np.diff(ends, prepend=0), ids)
        self.hits[: len(kept)] = 3

    def _learn(self, texts: tk.Texts, hashes, marks, starts, ends, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Lengths and flat ids of the units ``at``."""
        lengths, flat = [np.zeros(0, np.int64)], [np.zeros(0, np.uint32)]
        sizes = ends[at] - starts[at] + 1
        to = np.cumsum(sizes)
        for low in range(0, len(at), 500):
            own, z = at[low : low + 500], to[low : low + 500]
            base = int(z[0] - sizes[low])
            joined = np.full(int(z[-1]) - base, 0x20, np.uint8)
            many = sizes[low : low + 500] - 1
            inside = np.repeat(starts[own], many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
            places = np.ones(len(joined), bool)
            places[z - base - 1] = False
            joined[places] = texts.data[inside]
            some, ids = _encode_joined(self.tokenizer, joined[:-1].tobytes().decode(), len(own))
            lengths.append(some)
            flat.append(ids)
        return np.concatenate(lengths), np.concatenate(flat)

    def __call__(self, column) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids, and begins by text, of an Arrow array or list of texts."""
        if not isinstance(column, pa.Array):
            column = pa.array(column, pa.large_string())
        limit = self.limit or CACHE_WORDS
        if self.table.n > limit or self.used > 8 * limit:
            self._forget()
        texts = tk.Texts(column)
        starts, ends, first = units(texts)
        hashes = texts.hashes(starts, ends)
        hashes[hashes == 0] = 1
        marks = _heads(texts.data, starts, ends) ^ ((ends - starts).astype(np.uint64) << np.uint64(48))
        at = self.table.find(hashes)
        new = np.flatnonzero(at < 0)
        if len(new):
            one, place = np.unique(hashes[new], return_index=True)
            own = new[place]
            self._store(one, marks[own], *self._learn(texts, hashes, marks, starts, ends, own))
            at[new] = self.table.find(hashes[new])
        odd = np.flatnonzero(self.marks[at] != marks)
        if not len(odd):
            self.hits[: self.table.n] += np.bincount(at, minlength=self.table.n).astype(np.int32)
            ids, to = gather(self.flat, self.begins, at)
        else:  # one hash for two units: encoded here and not kept
            lengths, flat = self._learn(texts, hashes, marks, starts, ends, odd)
            begins = np.concatenate([self.begins[: self.table.n + 1], self.used + np.cumsum(lengths)])
            at = at.astype(np.int64)
            at[odd] = self.table.n + np.arange(len(odd))
            ids, to = gather(np.concatenate([self.flat[: self.used], flat]), begins, at)
        return ids, np.concatenate([[0], to])[first]


_ENCODERS: dict[int, Encoder] = {}


def encoder(json_text: str, limit: int | None = None) -> Encoder:
    """One for each worker process; its cache of ``limit`` units lives on between tasks."""
    key = hash(json_text)
    if key not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[key] = Encoder(json_text)
    _ENCODERS[key].limit = limit
    return _ENCODERS[key]


def release() -> None:
    """Let go of this worker's cache of words, for stages that encode nothing."""
    _ENCODERS.clear()


def slices(column: pa.Array, limit: int = 2 << 20):
    """(low, high) row ranges of about ``limit`` bytes of text."""
    offsets, low = tk.Texts(column).offsets, 0
    while low < len(column):
        high = max(low + 1, int(np.searchsorted(offsets, offsets[low] + limit, side="right")) - 1)
        yield low, high
        low = high


def _distinct(table: pa.Table) -> list[str]:
    found: set[str] = set()
    for text in tk.one(table, "text").to_pylist():
        if text:
            found.update(split(text))
    return sorted(found)


def _bucketed(words: list[str], n: int) -> list[np.ndarray]:
    from zlib import crc32

    bucket = np.fromiter((crc32(word.encode()) % n for word in words), np.int32, len(words))
    return np.split(np.argsort(bucket, kind="stable").astype(np.int32), np.cumsum(np.bincount(bucket, minlength=n))[:-1])


def encode(docs, json_text: str, finish, schema: str):
    """``finish(doc_ids, ids, begins)`` -> dict of columns, applied to every block of ``docs`` (doc_id, text).

    ids are the flat ids of the block's texts and begins each text's first. Words travel once per block and
    bucket, ids come back in the same order; the exchange of words grows with distinct words, not with words.
    """
    from .shared import shuffle_width

    docs = docs.select("doc_id", "text")
    n = 2 * shuffle_width(docs.sparkSession)

    def ask(batches):
        for ordinal, table in tk.blocks(batches, limit=ENCODE_BLOCK_BYTES):
            words = _distinct(table)
            rows = [(b, tk.pack("\n".join([words[i] for i in at.tolist()]).encode())) for b, at in enumerate(_bucketed(words, n)) if len(at)]
            yield pa.RecordBatch.from_pydict({"block": pa.array([tk.block_id(ordinal, table)] * len(rows), pa.int64()), "bucket": pa.array([b for b, _ in rows], pa.int32()), "body": pa.array([x for _, x in rows], pa.binary())})

    def answer(table: pa.Table) -> pa.Table:
        # a block's words are numbered and let go before the next block's are unpacked
        at, asked = _Numbers(), []
        for body in tk.one(table, "body"):
            words = tk.unpack(body.as_py()).decode().split("\n")
            asked.append(np.fromiter(map(at.__getitem__, words), np.int32, len(words)))
        lengths, flat = encode_words(load(json_text), at.new)
        begins, bodies = np.concatenate([[0], np.cumsum(lengths)]), []
        for own in asked:
            ids, _ = gather(flat, begins, own)
            bodies.append(tk.pack(lengths[own].astype("<u4").tobytes() + ids.astype("<u4").tobytes()))
        return pa.table({"block": table.column("block"), "bucket": table.column("bucket"), "body": pa.array(bodies, pa.binary())})

    def join(texts: pa.Table, answers: pa.Table) -> pa.Table:
        out = []
        replies = dict(zip(answers.column("bucket").to_pylist(), answers.column("body").to_pylist(), strict=True))
        for body in texts.column("body").to_pylist():
            table = tk.from_ipc(body)
            words = _distinct(table)
            lengths, parts = np.zeros(len(words), np.int64), [np.zeros(0, np.uint32)] * n
            place = np.zeros(len(words), np.int64)
            base = 0
            for b, own in enumerate(_bucketed(words, n)):
                if len(own):
                    raw = np.frombuffer(tk.unpack(replies[b]), "<u4")
                    if len(raw) < len(own) or len(raw) - len(own) != raw[: len(own)].sum(dtype=np.int64):
                        raise ValueError("a block and its answers differ")
                    lengths[own] = raw[: len(own)]
                    place[own] = base + np.cumsum(raw[: len(own)], dtype=np.int64) - raw[: len(own)]
                    parts[b] = raw[len(own) :]
                    base += len(parts[b])
            flat, at = np.concatenate(parts), dict(zip(words, range(len(words)), strict=True))
            column = tk.one(table, "text")
            for low, high in slices(column):
                said, counts = [], []
                for text in column.slice(low, high - low).to_pylist():
                    found = split(text) if text else []
                    said += found
                    counts.append(len(found))
                own = np.fromiter(map(at.__getitem__, said), np.int64, len(said))
                many = lengths[own]
                ends = np.cumsum(many)
                ids = flat[np.repeat(place[own] - (ends - many), many) + np.arange(ends[-1])] if len(own) and ends[-1] else flat[:0]
                begins = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(counts)]).astype(np.int64)]
                out.append(pa.table(finish(tk.one(table, "doc_id").slice(low, high - low), ids, begins)))
        return pa.concat_tables(out) if out else None

    names = [x.split()[0] for x in schema.split(", ")]
    from pyspark.sql.types import _parse_datatype_string  # public DDL form; used for the empty case only

    fields = _parse_datatype_string(schema)
    from pyspark.sql.pandas.types import to_arrow_schema

    empty = to_arrow_schema(fields).empty_table()

    def joined(texts: pa.Table, answers: pa.Table) -> pa.Table:
        got = join(texts, answers)
        return empty if got is None else got.select(names).cast(empty.schema)

    answers = docs.mapInArrow(ask, "block long, bucket int, body binary").groupBy("bucket").applyInArrow(answer, "block long, bucket int, body binary")
    return tk.text_blocks(docs, ENCODE_BLOCK_BYTES).groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(joined, schema)


def pieces(json_text: str) -> list[str]:
    """The id-to-piece table: one piece for each id, empty where an id is unused."""
    tokenizer = load(json_text)
    check(tokenizer, decoding=True)
    vocabulary = tokenizer.get_vocab(with_added_tokens=True)
    out = [""] * (max(vocabulary.values()) + 1)
    for piece, i in vocabulary.items():
        out[i] = piece
    return out


def decode(ids: np.ndarray, table: list[str]) -> str:
    """Pieces of the ids; the library joins them by a space where a tokenizer file names no decoder."""
    return " ".join(map(table.__getitem__, ids.tolist()))


def encode_decode(docs, json_text: str | None = None):
    """doc_id, ids (array<int>), decoded text, of every whole text."""
    json_text = json_text or tokenizer_json()
    table = pieces(json_text)

    def finish(doc_ids, ids, begins):
        parts = [ids[a:b] for a, b in zip(begins[:-1], begins[1:], strict=True)]
        return {"doc_id": doc_ids, "ids": pa.array([p.astype(np.int32) for p in parts], pa.list_(pa.int32())), "decoded": pa.array([decode(p, table) for p in parts], pa.string())}

    return encode(docs, json_text, finish, "doc_id long, ids array<int>, decoded string")


def digests(docs, json_text: str | None = None):
    """doc_id, n_tokens, and SHA-256 of the ids (little-endian unsigned 32 bits) and of the decoded text."""
    from hashlib import sha256

    json_text = json_text or tokenizer_json()
    table = pieces(json_text)

    def finish(doc_ids, ids, begins):
        ids = ids.astype("<u4")
        parts = [ids[a:b] for a, b in zip(begins[:-1], begins[1:], strict=True)]
        return {
            "doc_id": doc_ids, "n_tokens": pa.array(np.diff(begins), pa.int64()),
            "ids_sha256": pa.array([sha256(p.tobytes()).hexdigest() for p in parts], pa.string()),
            "decoded_sha256": pa.array([sha256(decode(p, table).encode()).hexdigest() for p in parts], pa.string()),
        }

    return encode(docs, json_text, finish, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
