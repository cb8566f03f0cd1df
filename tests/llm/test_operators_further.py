"""Cases that the operators define beyond the common fixture: hot words, frequent lines, wide ids, large sums, odd tokenizers."""

import collections
import json
import random

import numpy as np
import pyarrow as pa
import pytest

from driftrange.llm import bpe, jaccard, line_dedup, lm, packing, quality, rotated_bits, substring, va_file
from driftrange.llm import textkit as tk


@pytest.fixture(scope="module")
def talk(spark):
    r = random.Random(8)
    words = [f"w{i}" for i in range(300)]
    # a third of all words is one word, and one pair is frequent
    say = lambda: " ".join(x for _ in range(r.randrange(5, 60)) for x in (["the"] if r.random() < 0.5 else ["of", "the"]) + [r.choice(words)])
    return spark.createDataFrame([(i, say()) for i in range(150)], "doc_id int, text string")


def test_scores_do_not_depend_on_the_number_of_buckets(spark, talk, monkeypatch):
    asked = collections.Counter()
    whole = lm._Block.hot

    def hot(self, level, n):
        out = whole(self, level, n)
        asked[n] += len(out[1])
        return out

    monkeypatch.setattr(lm._Block, "hot", hot)
    docs, found = talk.repartition(3).cache(), {}
    docs.count()
    for width in (4, 16, 64):
        monkeypatch.setattr(lm, "shuffle_width", lambda _, w=width: w)
        found[width] = {x.doc_id: (x.score, x.base_score, x.n_known) for x in lm.score(docs).collect()}
    assert len(found[4]) == 150
    for width in (16, 64):
        for i, x in found[4].items():
            assert found[width][i] == pytest.approx(x, rel=1e-9), (width, i)


def test_frequent_words_are_dealt_over_several_buckets():
    ids, counts = np.arange(4), np.array([500, 10, 10, 480])
    tokens = np.array([0, 1, 0, 2, 0, 0, 3])
    body = lm._join(tk.to_ipc(__import__("pyarrow").table({"doc_id": [1]})), tk.planes(np.array([7])), tk.planes(np.array([0])), tk.planes(tokens), tk.planes(np.array([0, 4])), tk.planes(np.array([3])))
    block = lm._Block(body)
    block.words({0: lm._join(tk.planes(ids), tk.planes(counts))})
    levels = block.levels(3, 8, 1000)
    bucket, word, _ = block.hot(levels[0], 8)
    assert block.ways.tolist() == [5, 1, 1, 4] and {0, 3} == set(word.tolist())
    assert set(np.flatnonzero(np.diff(levels[0].edges)).tolist()) >= set(lm._home(np.array([0], np.uint64), np.array([1]), 8).tolist())
    assert len(set(bucket[word == 0].tolist())) > 1


def test_shards_are_read_from_mapped_files(spark, talk, tmp_path):
    rows = lm.shards(talk).collect()
    assert len(rows) > 1
    for r in rows[:3]:
        (tmp_path / "shard").write_bytes(bytes(r.body))
        mapped, held = lm.Trie.from_bytes(np.memmap(tmp_path / "shard", np.uint8, "r")), lm.Trie.from_bytes(bytes(r.body))
        assert not mapped.ids[-1].high.flags.owndata
        for level in range(len(held.ids)):
            all_ = held.ids[level].all()
            pick = np.arange(0, len(all_), 9)
            assert (mapped.ids[level].get(pick) == all_[pick]).all()
            # few queries take the binary search, many the pass over all: they agree
            few = all_[pick[:1]]
            begin, end = np.zeros(1, np.int64), np.full(1, len(all_))
            if len(all_) > 16:
                assert mapped.ids[level].successor(few, begin, end) == pick[:1]
                assert mapped.ids[level].successor(few + np.uint64(1), begin, end) == np.searchsorted(all_, few + np.uint64(1))


@pytest.mark.parametrize("universe", [1, 7, 1 << 20, 1 << 50])
def test_elias_fano_of_any_width(universe):
    r = np.random.default_rng(1)
    for n in (0, 1, 5, 700, 5000):
        values = np.sort(r.integers(0, universe, n).astype(np.uint64))
        level = lm.EliasFano.build(values, universe)
        assert (level.all() == values).all() and (level.get(np.arange(n)) == values).all()
        raw = np.frombuffer(level.to_bytes() + b"x" * 8, np.uint8)
        again, end = lm.EliasFano.from_bytes(raw, 0)
        assert end == len(raw) - 8 and (again.get(np.arange(n)) == values).all()


def test_units_and_tables_equal_the_library():
    r, text = random.Random(2), bpe.tokenizer_json()
    tokenizer, encoder = bpe.load(text), bpe.Encoder(text)
    parts = list("aAbHjTs'lLdv05.,!-<>|_=\" \t\n\x1c\x00") + ["́", "̱", "̇", " ", " ", "é", "Σ", "İ", "中", "\U0001f600", "٣", "<|endoftext|>", "<|StartOfText|>", "'ll", "</w>", "K"]
    for _ in range(40):
        texts = ["".join(r.choice(parts) for _ in range(r.randrange(40))) for _ in range(40)]
        ids, begins = encoder(texts)
        for x, a, z in zip(texts, begins[:-1], begins[1:], strict=True):
            assert tokenizer.encode(x, add_special_tokens=False).ids == ids[a:z].tolist(), x


def test_units_that_share_a_hash_are_told_apart(monkeypatch):
    text = bpe.tokenizer_json()
    want = bpe.Encoder(text)(["one two three four", "three one"])
    monkeypatch.setattr(tk.Texts, "hashes", lambda self, starts, ends, which=0: np.full(len(starts), 9, np.uint64))
    got = bpe.Encoder(text)(["one two three four", "three one"])
    assert got[0].tolist() == want[0].tolist() and got[1].tolist() == want[1].tolist()


def test_other_tokenizers_are_refused():
    other = json.loads(bpe.tokenizer_json())
    other["decoder"] = {"type": "ByteLevel", "add_prefix_space": True, "trim_offsets": True, "use_regex": True}
    with pytest.raises(ValueError, match="decoder"):
        bpe.pieces(json.dumps(other))
    other["pre_tokenizer"] = None
    with pytest.raises(ValueError, match="white space"):
        bpe.Encoder(json.dumps(other))


def test_winnowing_selects_fewer_rows_than_runs_begin(spark):
    r = random.Random(3)
    texts = ["\n".join(f"{r.randrange(60)} line" for _ in range(r.randrange(1, 80))) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    starts = sum(max(0, len(t.split("\n")) - 2) for t in texts)
    rows = line_dedup.selected(docs).collect()
    assert len(rows) < 0.75 * starts and len({(x._d, x.s) for x in rows}) == len(rows)
    # every run of three lines is carried by the position that its window selected
    assert sorted((x._d, x.s + e.o) for x in rows for e in x.around) == [(i, j + 1) for i, t in enumerate(texts) for j in range(len(t.split("\n")) - 2)]


def test_a_query_id_with_a_row_that_takes_no_part_is_answered(spark):
    r = np.random.default_rng(1)
    rows = [(i, r.normal(size=4).tolist()) for i in range(201)] + [(100, [None, 1.0, 1.0, 1.0]), (200, [float("nan")] * 4), (0, None)]
    vectors = spark.createDataFrame(rows, "vec_id int, embedding array<double>")
    for found in (rotated_bits.nearest(vectors, 100), va_file.top(vectors, 100)):
        assert {x.query_id for x in found.collect()} == {0, 100, 200}


def test_large_inner_products_are_exact_or_raise(spark):
    r = random.Random(5)
    rows = [(i, [r.uniform(-4e6, 4e6) for _ in range(6)]) for i in range(60)]
    found = collections.defaultdict(list)
    for x in va_file.top(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), 20, 4).collect():
        found[x.query_id].append((x.rank, x.vec_id, x.score))
    whole = {i: [int(np.floor(256.0 * x)) for x in v] for i, v in rows}
    for q in (0, 20, 40):
        want = sorted((-sum(a * b for a, b in zip(whole[q], whole[i], strict=True)), i) for i in whole if i != q)[:4]
        assert sorted(found[q]) == [(k + 1, i, -s) for k, (s, i) in enumerate(want)]
    with pytest.raises(OverflowError):
        va_file.visit(np.array([1, 2]), np.full((2, 3), 1e9), b"", np.array([0]), np.full((1, 3), 1e9), b"", 1)


def test_ids_that_are_integers(spark, talk):
    labels = spark.createDataFrame([(i, i % 2) for i in range(150)], "doc_id int, quality int")
    assert quality.score(talk, quality.train(talk, labels)).schema["doc_id"].dataType.typeName() == "long"
    assert quality.score(talk, None).count() == lm.score(talk).count() == jaccard.join(talk).count() == 150


def test_transition_counts_follow_the_weights():
    r = np.random.default_rng(2)
    scores, move, first = r.normal(size=9), r.normal(size=(2, 2)), np.array([0, 4, 9])
    parts = [quality.marginals(scores[a:z], move, np.array([0, z - a]))[1] for a, z in ((0, 4), (4, 9))]
    both = quality.marginals(scores, move, first, np.array([2.0, 0.5]))[1]
    assert np.allclose(both, 2 * parts[0] + 0.5 * parts[1])


def test_instruction_packing_keeps_its_limits(spark):
    r = random.Random(6)
    rows = [(i // 4, i % 4, "assistant" if i % 2 else "user", " ".join("word" for _ in range(r.randrange(0, 90)))) for i in range(400)]
    rows += [(None, 0, "assistant", "alone"), (None, 1, "user", None), (7, 9, None, "no role"), rows[5]]
    limits = packing.Limits(tokens=128, segments=3, loss_tokens=64)
    got = packing.pack_conversations(spark.createDataFrame(rows, "conv_id int, turn int, role string, text string"), limits=limits).collect()
    sequences, pieces = collections.defaultdict(list), collections.defaultdict(list)
    for x in got:
        sequences[x.sequence_id].append(x)
        pieces[x.conv_id].append((x.start, x.length, x.loss_tokens))
    for parts in sequences.values():
        parts.sort(key=lambda x: x.offset)
        assert [x.offset for x in parts] == np.cumsum([0] + [x.length for x in parts])[:-1].tolist()
        assert sum(x.length for x in parts) <= 128 and len(parts) <= 3 and sum(x.loss_tokens for x in parts) <= 64
    want = collections.Counter()
    for conv, _, role, text in rows:
        want[conv, "all"] += len((text or "").split()) + 1
        want[conv, "loss"] += (len((text or "").split()) + 1) * (role == "assistant")
    for conv, parts in pieces.items():
        assert (sum(n for _, n, _ in parts), sum(n for _, _, n in parts)) == (want[conv, "all"], want[conv, "loss"])
        if conv is not None:
            parts.sort()
            assert [a for a, _, _ in parts] == np.cumsum([0] + [n for _, n, _ in parts])[:-1].tolist()
    assert sum(a == 0 for a, _, _ in pieces[None]) == 2


def test_very_long_texts(spark):
    r = random.Random(9)
    long = " ".join(f"w{r.randrange(50000)}" for _ in range(200_000))
    docs = spark.createDataFrame([(1, long), (2, "x" * 1_000_000), (3, "short")], "doc_id long, text string")
    got = {x.doc_id: x for x in substring.digests(docs).collect()}
    assert (got[1].n_words, got[1].n_removed, got[2].n_words) == (200_000, 0, 1)
    assert {x.doc_id: x.n_tokens for x in lm.score(docs).collect()} == {1: 200_001, 2: 2, 3: 2}
    tokens = {x.doc_id: x.n_tokens for x in bpe.digests(docs).collect()}
    packed = collections.Counter()
    for x in packing.pack_documents(docs).collect():
        packed[x.doc_id] += x.length
    assert packed == {i: n + 1 for i, n in tokens.items()}


def test_substring_blocks_need_little_more_than_their_texts():
    import tracemalloc

    r = random.Random(4)
    texts = [" ".join(f"w{r.randrange(900)}" for _ in range(2000)) for _ in range(200)]
    block = substring.Block(pa.array(texts), 35, False)
    removed = np.zeros(len(block.starts), bool)
    removed[::200] = True
    tracemalloc.start()
    data, begins = block.joined(removed)
    _, peak = tracemalloc.get_traced_memory()
    tracemalloc.stop()
    want = [" ".join(w for i, w in enumerate(t.split()) if i % 200) for t in texts]
    assert [data[a:z].tobytes().decode() for a, z in zip(begins[:-1], begins[1:], strict=True)] == want
    assert peak < 10 * len(block.texts.data)  # places are held a word, not a byte
    assert pa.default_memory_pool().backend_name == "system"


def test_a_group_leaves_no_free_memory_in_its_worker():
    import re

    def anonymous():
        with open("/proc/self/smaps_rollup") as f:
            return int(re.search(r"\nAnonymous:\s+(\d+)", f.read()).group(1)) / 1024

    def function(table):
        held = [np.ones(1 << 15) for _ in range(400)]  # 100 MB in arrays too small for the threshold
        keep.append(held[-1])
        return table

    keep: list = []
    before = anonymous()
    table = pa.table({"a": [1]})
    assert tk.tidy(function, table) is table and anonymous() - before < 50
