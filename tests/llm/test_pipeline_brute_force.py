"""The whole pipeline against plain loops over small tables that hold copies, shared lines and shared passages."""

import collections
import math
import re
from zlib import crc32

import numpy as np

import corpus_pipeline
from driftrange.llm import bpe, quality

WORD = re.compile("[^\x20\x09-\x0d]+")
SF = "/root/testdata/sf0.001"


def _say(name, n):
    return " ".join(f"{name}{'abcdefghij'[i % 10]}{'klmnopqrst'[i // 10 % 10]}" for i in range(n))


def _planted(docs):
    """Copies, near copies whose lines are cut otherwise, a line and a passage of 60 words that several documents share, and odd texts."""
    long = [t for _, t in docs if t and len(WORD.findall(t)) > 120][:12]
    passage, line = _say("passage", 60), "one paragraph that many pages repeat word for word"
    texts = [*long[:4], *[" ".join(t.split("\n")) + " and a tail" for t in long[4:8]], *[f"{t} {passage} {_say('end' + str(i) * 3, 9)}" for i, t in enumerate(long[8:])]]
    texts += [f"{_say('opening' + 'xyz'[i], 30)}\n{line}\n{_say('closing' + 'xyz'[i], 30)}" for i in range(3)] + [None, "", "   ", _say("word", 30)]
    return [(100_000 + i, t) for i, t in enumerate(texts)]


def _score(model, text):
    """The chain's quality by log-space recursions over one line after the other."""
    own, sizes = [], []
    for line in (text or "").encode().split(b"\n"):
        counts = [sum(b in members.encode() for b in line) for members in quality._CLASSES] + [sum(b >= 128 for b in line)]
        n = len(line)
        own.append([c / max(n, 1) for c in counts] + [math.log1p(n) / 6, min(n / (counts[3] + 1), 30) / 10, float(n == 0), float(counts[0] + counts[1] == 0)])
        sizes.append(n + 1)
    none = [0.0] * len(own[0])
    rows = [np.array(own[i] + (own[i - 1] if i else none) + (own[i + 1] if i + 1 < len(own) else none) + [1.0]) for i in range(len(own))]
    s = [float((x - model.centre) / model.scale @ model.weights) for x in rows]
    emit = [(-math.log1p(math.exp(x)), -math.log1p(math.exp(-x))) for x in s]
    t = model.transition
    ahead = [list(emit[0])]
    for e in emit[1:]:
        ahead.append([np.logaddexp(ahead[-1][0] + t[0][k], ahead[-1][1] + t[1][k]) + e[k] for k in (0, 1)])
    back = [[0.0, 0.0]]
    for e in emit[:0:-1]:
        back.append([np.logaddexp(t[k][0] + e[0] + back[-1][0], t[k][1] + e[1] + back[-1][1]) for k in (0, 1)])
    good = [1 / (1 + math.exp(a[0] + b[0] - a[1] - b[1])) for a, b in zip(ahead, back[::-1], strict=True)]
    q = sum(g * w for g, w in zip(good, sizes, strict=True)) / sum(sizes)
    return 1 / (1 + math.exp(-(model.slope * q + model.level)))


def _without_later_lines(texts):
    seen, out = set(), {}
    for i in sorted(texts):
        kept = []
        for line in (texts[i] or "").split("\n"):
            if not line.strip(" ") or line not in seen:
                kept.append(line)
            seen.add(line)
        out[i] = None if texts[i] is None else "\n".join(kept)
    return out


def _one_of_each_group(texts):
    sets = {}
    for i, t in texts.items():
        x = WORD.findall(t or "")
        sets[i] = frozenset(tuple(x[j : j + 5]) for j in range(max(1, len(x) - 4))) if x else frozenset()
    root = {i: i for i in texts}
    ids = sorted(texts)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                low, high = sorted((root[a], root[b]))
                root = {i: low if r == high else r for i, r in root.items()}
    return {i: t for i, t in texts.items() if root[i] == i}


def _without_repeated_windows(texts):
    words = {i: WORD.findall(t or "") for i, t in texts.items()}
    count = collections.Counter(tuple(x[j : j + 35]) for x in words.values() for j in range(len(x) - 34))
    out = {}
    for i, x in words.items():
        gone = {k for j in range(len(x) - 34) if count[tuple(x[j : j + 35])] > 1 for k in range(j, j + 35)}
        out[i] = " ".join(a for k, a in enumerate(x) if k not in gone) if gone else texts[i]
    return out


def test_pipeline_equals_brute_force(spark, tmp_path):
    given = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in given.select("doc_id", "text").collect()]
    made = spark.createDataFrame([(i, t, "en", "planted", len(t or "")) for i, t in _planted(rows)], given.schema)
    given.unionByName(made).write.parquet(str(tmp_path / "documents.parquet"))
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    texts = {r.doc_id: r.text for r in docs.collect()}

    model = quality.train(docs, labels)
    scores = {i: _score(model, t) for i, t in texts.items()}
    assert all(abs(x - corpus_pipeline.LEAST_QUALITY) > 1e-9 for x in scores.values())
    kept = [{i: t for i, t in texts.items() if scores[i] >= corpus_pipeline.LEAST_QUALITY}]
    for step in (_without_later_lines, _one_of_each_group, _without_repeated_windows):
        kept.append(step(kept[-1]))
    # every stage has work to do here
    assert len(kept[0]) < len(texts) and kept[1] != kept[0] and len(kept[2]) < len(kept[1]) and kept[3] != kept[2]

    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    pieces, sequences = collections.defaultdict(list), collections.defaultdict(list)
    for r in got:
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append((r.offset, r.length))
    assert set(pieces) == set(kept[-1])
    library = bpe.load(bpe.tokenizer_json())
    for i, t in kept[-1].items():
        ids, at = library.encode(t or "", add_special_tokens=False).ids + [1], 0
        for p in sorted(pieces[i], key=lambda p: p.start):
            assert (p.start, p.doc_tokens) == (at, len(ids))
            at += p.length
            assert crc32(np.array(ids[p.start : at], "<u4").tobytes()) == p.ids_crc32
        assert at == len(ids)
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048
