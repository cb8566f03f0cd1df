"""Text operators against brute force on a fixture with nulls, empty and long texts, ties, repeated rows and extra columns."""

import collections
import hashlib
import random
import re
from zlib import crc32

import numpy as np
import pytest

from driftrange.llm import bpe, jaccard, line_dedup, lm, packing, quality, substring, tokenfile

WORD = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, block int, sid string, body string, n_removed string"


def _rows():
    r = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    say = lambda n: " ".join(r.choice(words) for _ in range(n))
    passage, base = say(60), say(120)
    lines = [f"line {i} {say(5)}" for i in range(6)]
    texts = [None, "", " \n\t ", "one", "a b", "ÉTÉ naïve Straße İ ǅ", "x <|endoftext|> y\x1cz q don't 12 '!'s", say(30), say(36), base, base, base + " tail"]
    texts += [" ".join(base.split()[:50] + ["changed"] + base.split()[51:]) for _ in range(2)]
    texts += [f"{say(20)} {passage} {say(10)}", f"{say(5)}\n{passage}", say(3000) + " " + passage + " " + passage]
    texts += ["\n".join([say(4), *lines]), "\n".join([say(3), *lines[1:5], say(2)]), "\n".join(lines[:2] + [say(2)]), "same\nsame\nsame\nsame\nsame", "\n\n\n\n\n"]
    texts += ["long" * 5000]
    rows = [(i, t, 1, "x", "y", "z") for i, t in enumerate(texts)]
    return rows + [rows[9]]  # a repeated row


@pytest.fixture(scope="module")
def rows():
    return _rows()


@pytest.fixture(scope="module")
def docs(spark, rows, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("docs")) + "/documents.parquet"
    spark.createDataFrame(rows, SCHEMA).coalesce(2).write.parquet(path)
    return spark.read.parquet(path)


@pytest.fixture(scope="module")
def none(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("none")) + "/documents.parquet"
    spark.createDataFrame([], SCHEMA).write.parquet(path)
    return spark.read.parquet(path)


def _ids():
    tokenizer = bpe.load(bpe.tokenizer_json())
    return tokenizer, lambda t: tokenizer.encode(t or "", add_special_tokens=False).ids


def _same(got, want):
    assert collections.Counter(tuple(r) for r in got) == collections.Counter(want)


def test_distinct_words_equal_library(docs, rows, none):
    tokenizer, ids = _ids()
    want = []
    for r in rows:
        i = ids(r[1])
        want.append((r[0], len(i), hashlib.sha256(np.array(i, "<u4").tobytes()).hexdigest(), hashlib.sha256(tokenizer.decode(i, skip_special_tokens=False).encode()).hexdigest()))
    _same(bpe.digests(docs).collect(), want)
    assert bpe.digests(none).count() == 0
    assert {tuple(r.ids) for r in bpe.encode_decode(docs).collect()} == {tuple(ids(r[1])) for r in rows}


def test_cache_forgets_safely(monkeypatch, rows):
    monkeypatch.setattr(bpe, "CACHE_WORDS", 50)
    encoder, (_, ids) = bpe.Encoder(bpe.tokenizer_json()), _ids()
    for r in rows * 3:
        assert encoder([r[1]])[0].tolist() == ids(r[1])


def test_token_segments(docs, rows, none, tmp_path):
    _, ids = _ids()
    got = sorted(tokenfile.read_segments(tokenfile.write_segments(docs)).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == sorted(r[0] for r in rows)
    at = 0
    for r in got:
        want = np.array(ids(rows[r.doc_id][1]) + [1], "<u4")
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(want), crc32(want.tobytes()))
        at += len(want)
    assert tokenfile.read_segments(tokenfile.write_segments(none)).count() == 0
    numbers = np.array([0, 1, 300, 70_000, 20_000_000, 4_000_000_000, 1], np.uint32)
    tokenfile.write_file(str(tmp_path / "s"), tokenfile.encode_segment([5, None], np.array([3, 4]), numbers))
    names, sizes, back = tokenfile.read_file(str(tmp_path / "s"))
    assert names == [5, None] and sizes.tolist() == [3, 4] and back.tolist() == numbers.tolist()


def test_packing(docs, rows, none):
    _, ids = _ids()
    got = packing.pack_documents(docs, limits=packing.Limits(256, 5, 256), with_ids=True).collect()
    sequences, pieces = collections.defaultdict(list), collections.defaultdict(list)
    for r in got:
        sequences[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].append(r)
        assert crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 256 and len(parts) <= 5
    for r in rows:
        want = (ids(r[1]) + [1]) * (2 if r[0] == 9 else 1)
        assert sum(p.length for p in pieces[r[0]]) == len(want)
    assert packing.pack_documents(none).count() == 0


def test_packing_limits_without_cutting():
    packer = packing.Packer(packing.Limits(100, 3, 40), cut=False, window=8)
    examples = [(i, n, np.minimum(np.arange(n + 1), n // 2)) for i, n in enumerate([60, 40, 30, 20, 10, 10, 10, 5, 5, 70])]
    out = [p for e in examples for p in packer.add(*e)] + list(packer.close())
    assert sorted(p[0] for p in out) == list(range(10))
    used = collections.defaultdict(lambda: np.zeros(3))
    for key, _, length, sequence, _ in out:
        used[sequence] += (length, 1, length // 2)
    assert all((u <= (100, 3, 40)).all() for u in used.values())
    with pytest.raises(ValueError):
        list(packer.add(99, 101))


def test_conversations(spark):
    turns = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet")
    got = packing.pack_conversations(turns)
    _, ids = _ids()
    want = sum(len(ids(r.text)) + 1 for r in turns.collect())
    assert got.groupBy().sum("length").first()[0] == want
    assert got.filter("loss_tokens > length").count() == 0


def test_substring(docs, rows, none):
    words = [WORD.findall(r[1] or "") for r in rows]
    count = collections.Counter(tuple(x[i : i + 35]) for x in words for i in range(len(x) - 34))
    want = []
    for r, x in zip(rows, words, strict=True):
        gone = np.zeros(len(x), bool)
        for i in range(len(x) - 34):
            if count[tuple(x[i : i + 35])] > 1:
                gone[i : i + 35] = True
        kept = " ".join(a for a, g in zip(x, gone, strict=True) if not g)
        want.append((r[0], len(x), int(gone.sum()), hashlib.sha256(kept.encode()).hexdigest()))
    _same(substring.digests(docs).collect(), want)
    assert substring.digests(none).count() == 0
    assert substring.remove(docs).schema == docs.schema and substring.remove(docs).count() == len(rows)


def test_jaccard(docs, rows, none):
    sets = []
    for r in rows:
        x = WORD.findall(r[1] or "")
        sets.append(frozenset(tuple(x[i : i + 5]) for i in range(max(1, len(x) - 4))) if x else frozenset())
    label, links = list(range(len(rows))), [0] * len(rows)
    for a in range(len(rows)):
        for b in range(len(rows)):
            if a != b and sets[a] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                links[a] += 1
                low, high = sorted((label[a], label[b]))
                label = [low if x == high else x for x in label]
    want = [(r[0], min(rows[j][0] for j in range(len(rows)) if label[j] == label[i]), links[i]) for i, r in enumerate(rows)]
    _same(jaccard.join(docs).select("doc_id", "class_id", "n_links").collect(), want)
    assert jaccard.join(none).count() == 0


def test_jaccard_chunks_of_a_large_group(spark, tmp_path):
    r = random.Random(2)
    base = [f"w{r.randrange(999)}" for _ in range(200)]
    texts = []
    for i in range(40):
        x = list(base)
        for _ in range(i % 4):
            x[r.randrange(200)] = f"n{r.randrange(10**6)}"
        texts.append(" ".join(x))
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "d"))
    docs = spark.read.parquet(str(tmp_path / "d"))
    key = lambda df: sorted(map(tuple, df.select("doc_id", "class_id", "n_links").collect()))
    assert key(jaccard.join(docs, chunk=8)) == key(jaccard.join(docs))


def test_lines(docs, rows, none):
    first, marks = {}, collections.defaultdict(set)
    split = [(r[1] or "").split("\n") for r in rows]
    done = set()
    for i in sorted(range(len(rows)), key=lambda i: rows[i][0]):
        if rows[i][0] in done:
            continue
        done.add(rows[i][0])
        for j in range(len(split[i]) - 2):
            run = tuple(split[i][j : j + 3])
            if any(x.strip(" ") for x in run):
                if run in first:
                    marks[rows[i][0]] |= {j, j + 1, j + 2}
                first.setdefault(run, (i, j))
    got = {r.doc_id: r for r in line_dedup.dedup(docs).collect()}
    for r, x in zip(rows, split, strict=True):
        assert got[r[0]].text == (r[1] if not marks[r[0]] else "\n".join(a for k, a in enumerate(x) if k not in marks[r[0]]))
    assert line_dedup.dedup(docs).count() == len(rows) and line_dedup.dedup(none).count() == 0


def test_lines_of_a_long_text_and_clashing_names(spark):
    """A text of very many lines takes one split, and columns of any name keep their values."""
    run = "alpha beta\ngamma delta\nepsilon zeta"
    body = [f"line {i} of a long text" for i in range(60_000)]
    extra = ["_d", "_h", "_w", "_wd", "_gone", "n_lines", "n_removed", "first", "f"]
    texts = [(1, run), (2, "\n".join([*body, *run.split("\n")])), (3, None), (None, "alone")]
    docs = spark.createDataFrame([(*t, *[f"{c}!" for c in extra]) for t in texts], "doc_id long, text string, " + ", ".join(f"{c} string" for c in extra))
    out = line_dedup.dedup(docs, counts=False)
    assert out.columns == docs.columns
    got = {r.doc_id: r for r in out.collect()}
    assert [got[i].text for i in (1, 2, 3, None)] == [run, "\n".join(body), None, "alone"]
    assert all(r[c] == f"{c}!" for r in got.values() for c in extra)


def test_language_model(docs, rows, none):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    tokens = [WORD.findall((r[1] or "").translate(low)) + [None] for r in rows]
    held = [crc32(str(r[0]).encode()) % 10 == 0 for r in rows]
    count = collections.Counter(t for x, h in zip(tokens, held, strict=True) if not h for t in x)
    total, kinds = sum(count.values()), len(count)
    got = {r.doc_id: r for r in lm.score(docs).collect()}
    for r, x, h in zip(rows, tokens, held, strict=True):
        g = got[r[0]]
        base = sum(np.log10((count[t] + 0.1) / (total + 0.1 * (kinds + 1))) for t in x)
        assert (g.held_out, g.n_tokens, g.n_known, g.train_tokens) == (h, len(x), sum(count[t] > 0 for t in x), total)
        assert g.base_score == pytest.approx(base) and g.score <= 0
    assert lm.score(none).count() == 0


@pytest.mark.parametrize("order", [2, 3, 4])
def test_language_model_of_any_order_equals_brute_force(docs, rows, order):
    low, d = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), 0.5
    tokens = [[None] + WORD.findall((r[1] or "").translate(low)) + [None] for r in rows]
    train = [x for r, x in zip(rows, tokens, strict=True) if crc32(str(r[0]).encode()) % 10]
    words = collections.Counter(t for x in train for t in x[1:])
    ones, twos = (sum(c == k for c in words.values()) for k in (1, 2))
    d1 = min(max(ones / (ones + 2 * twos), 0.01), 0.99)
    follow = collections.defaultdict(collections.Counter)
    for x in train:
        for n in range(2, order + 1):
            for i in range(len(x) - n + 1):
                follow[tuple(x[i : i + n - 1])][x[i + n - 1]] += 1

    def p(context, word):
        if not context:
            return (words[word] - d1) / words.total() if words[word] else d1 * len(words) / words.total()
        f, below = follow.get(context), p(context[1:], word)
        return below if f is None else max(f[word] - d, 0) / f.total() + d * len(f) / f.total() * below

    got = {r.doc_id: r for r in lm.score(docs, order=order, discount=d).collect()}
    for r, x in zip(rows, tokens, strict=True):
        want = sum(np.log10(min(p(tuple(x[max(0, i - order + 1) : i]), x[i]), 1)) for i in range(1, len(x)))
        assert got[r[0]].score == pytest.approx(want, abs=0.005 * (order - 1) * (len(x) - 1))
    if order == 3:
        assert lm.score.__defaults__[1] == order


def test_trie_of_three_levels(tmp_path):
    r = np.random.default_rng(3)
    three = np.unique(r.integers(0, 30, (500, 3)), axis=0)
    grams = [np.unique(three[:, :1], axis=0), np.unique(three[:, :2], axis=0), three]
    trie = lm.Trie.build(grams, [np.full(len(g), 0.25) for g in grams], [np.full(len(g), 0.5) for g in grams[:2]], 30)
    (tmp_path / "t").write_bytes(trie.to_bytes())
    trie = lm.Trie.from_bytes(np.memmap(tmp_path / "t", np.uint8, "r"))
    queries = r.integers(0, 30, (300, 3))
    present = {tuple(x) for x in three.tolist()}
    nodes = trie.find(queries)[2]
    assert [n >= 0 for n in nodes] == [tuple(q) in present for q in queries.tolist()]
    assert three[nodes[nodes >= 0]].tolist() == queries[nodes >= 0].tolist()
    assert lm.restore(lm.quantise(np.array([0.5, 0.0])))[1] == 0


def test_quality(spark, tmp_path, none):
    r = random.Random(1)
    good = [(i, "\n".join(" ".join(r.choice(["the", "cat", "sat", "on", "mats"]) for _ in range(12)) + "." for _ in range(1 + i % 5))) for i in range(120)]
    bad = [(1000 + i, "\n".join(" ".join(r.choice(["BUY!!", "NOW$$", "||", "&&&"]) for _ in range(9)) for _ in range(1 + i % 5))) for i in range(60)]
    rows = good + bad + [(5000, None), (5001, ""), (None, "the cat sat")]
    docs = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, q int")
    labels = spark.createDataFrame([(i, int(i < 1000)) for i, _ in good + bad] + [(None, 1), (3, None), (5001, 1), (5001, 0)], "doc_id long, quality int")
    model = quality.train(docs, labels)
    got = {x.doc_id: x for x in quality.score(docs, model).collect()}
    assert all(0 <= x.score <= 1 and x.predicted == (x.score >= 0.5) for x in got.values()) and len(got) == len(rows)
    assert np.mean([got[i].predicted == (i < 1000) for i, _ in good + bad]) > 0.97
    assert quality.keep(docs, model).columns == docs.columns
    assert quality.train(docs, labels.limit(0)) is None and quality.score(none, None).count() == 0


def test_forward_backward_by_enumeration():
    import itertools

    r = np.random.default_rng(5)
    scores, move, first = r.normal(size=7), r.normal(size=(2, 2)), np.array([0, 4, 5, 7])
    good, _, log_z = quality.marginals(scores, move, first)
    total = 0.0
    for a, b in zip(first[:-1], first[1:], strict=True):
        weight = {}
        for y in itertools.product((0, 1), repeat=b - a):
            emit = [1 / (1 + np.exp(-s)) if k else 1 / (1 + np.exp(s)) for s, k in zip(scores[a:b], y, strict=True)]
            weight[y] = np.prod(emit) * np.exp(sum(move[p, q] for p, q in zip(y, y[1:], strict=False)))
        z = sum(weight.values())
        total += np.log(z)
        for t in range(b - a):
            assert good[a + t] == pytest.approx(sum(v for y, v in weight.items() if y[t]) / z)
    assert log_z == pytest.approx(total)
