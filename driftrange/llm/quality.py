"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad. A line's features are shares of character classes, its length and word length, and those of
the lines before and after it. Training takes a bounded sample of labelled documents (``sample`` documents a class,
and of a longer one ``SAMPLE_LINES`` consecutive lines from a place that its text's checksum names), gives each line its document's label and fits emission and transition weights by gradient steps on the log-likelihood.
Forward-backward marginals of a document's lines, weighted by their lengths, aggregate into its quality, which a
logistic curve fitted on the same sample turns into a probability.

Features are computed where the texts are; the driver gets the sample's features only.

Defined cases: null and empty texts are one empty line; repeated rows get equal scores; labels that are null or
contradict each other are left out; without labels of both classes every score is 0.5; extra columns are left out.
"""

from __future__ import annotations

from zlib import crc32

import numpy as np
import pyarrow as pa

from . import textkit as tk

SAMPLE = 3000
#: Most lines of one document that training sees.
SAMPLE_LINES = 512
# Character classes by their ASCII members; all bytes from 128 up are one more class.
_CLASSES = ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t\r\x0b\x0c", "!", "&*$%#@^~+=<>\\/_{}[]`", "|", ".,;:?'\"-()")
_LOOKUP = np.full(256, len(_CLASSES) + 1, np.uint8)
for _k, _members in enumerate(_CLASSES):
    _LOOKUP[np.frombuffer(_members.encode(), np.uint8)] = _k
_LOOKUP[128:] = len(_CLASSES)
N_CLASSES = len(_CLASSES) + 1
N_FEATURES = 3 * (N_CLASSES + 4) + 1


def line_features(texts: tk.Texts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features (lines, N_FEATURES), line lengths, and each text's first line."""
    n, feeds = len(texts), np.flatnonzero(texts.data == 10)
    docs_before = np.searchsorted(texts.offsets[1:], feeds, side="right")
    counts = np.bincount(docs_before, minlength=n) + 1
    first = np.concatenate([[0], np.cumsum(counts)])
    begin, end = np.zeros(first[-1], np.int64), np.zeros(first[-1], np.int64)
    begin[first[:-1]], end[first[1:] - 1] = texts.offsets[:-1], texts.offsets[1:]
    inner = np.ones(first[-1], bool)
    inner[first[:-1]] = False
    begin[inner] = feeds + 1
    inner[:] = True
    inner[first[1:] - 1] = False
    end[inner] = feeds
    kind = _LOOKUP[texts.data]
    length = end - begin
    shares = np.empty((len(begin), N_CLASSES))
    for k in range(N_CLASSES):
        total = np.concatenate([[0], np.cumsum(kind == k, dtype=np.int64)])
        shares[:, k] = total[end] - total[begin]
    spaces = shares[:, 3].copy()
    safe = np.maximum(length, 1)[:, None]
    own = np.concatenate([shares / safe, np.log1p(length)[:, None] / 6, np.minimum(length / (spaces + 1), 30)[:, None] / 10, (length == 0)[:, None], (shares[:, :1] + shares[:, 1:2] == 0)], axis=1)
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    before[first[:-1]] = 0
    after[first[1:] - 1] = 0
    return np.concatenate([own, before, after, np.ones((len(own), 1))], axis=1), length, first


def marginals(scores: np.ndarray, transition: np.ndarray, first: np.ndarray, weights: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, float]:
    """P(good) of each line, expected transition counts (2, 2), log partition; scores: of good against bad. The counts are
    weighted by text where ``weights`` are given.

    All texts step through their lines together, the longest first, in scaled probabilities.
    """
    sizes = np.diff(first)
    order = np.argsort(-sizes, kind="stable")
    begins, sizes = first[:-1][order], sizes[order]
    weights = np.ones(len(sizes)) if weights is None else weights[order]
    emission = np.stack([1 / (1 + np.exp(np.clip(scores, -50, 50))), 1 / (1 + np.exp(np.clip(-scores, -50, 50)))], axis=1)
    move = np.exp(transition)
    forward = np.empty((len(scores), 2))
    log_z, longest = 0.0, int(sizes[0]) if len(sizes) else 0
    alive = np.searchsorted(-sizes, -np.arange(longest), side="left")  # texts with more than t lines
    for t in range(longest):
        at = begins[: alive[t]] + t
        now = emission[at] if t == 0 else (forward[at - 1] @ move) * emission[at]
        scale = now.sum(axis=1, keepdims=True)
        log_z += float(np.log(scale).sum())
        forward[at] = now / scale
    out, pairs = np.empty(len(scores)), np.zeros((2, 2))
    backward = np.ones((len(sizes), 2))
    for t in range(longest - 1, -1, -1):
        at = begins[: alive[t]] + t
        both = forward[at] * backward[: alive[t]]
        both /= both.sum(axis=1, keepdims=True)
        out[at] = both[:, 1]
        if t:
            after = emission[at] * backward[: alive[t]]
            joint = forward[at - 1][:, :, None] * move[None] * after[:, None, :]
            joint /= joint.sum(axis=(1, 2), keepdims=True)
            pairs += (joint * weights[: alive[t], None, None]).sum(axis=0)
            back = after @ move.T
            backward[: alive[t]] = back / back.sum(axis=1, keepdims=True)
    return out, pairs, log_z


class Model:
    def __init__(self, weights: np.ndarray, transition: np.ndarray, slope: float, level: float, centre: np.ndarray, scale: np.ndarray):
        self.weights, self.transition, self.slope, self.level, self.centre, self.scale = weights, transition, slope, level, centre, scale

    def quality(self, features: np.ndarray, lengths: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Length-weighted share of good lines."""
        good, _, _ = marginals((features - self.centre) / self.scale @ self.weights, self.transition, first)
        weight = lengths + 1.0
        return np.add.reduceat(good * weight, first[:-1]) / np.add.reduceat(weight, first[:-1])

    def score(self, features: np.ndarray, lengths: np.ndarray, first: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.quality(features, lengths, first) + self.level, -40, 40)))


def fit(features: np.ndarray, lengths: np.ndarray, first: np.ndarray, labels: np.ndarray, weights: np.ndarray, steps: int = 150) -> Model:
    """labels (0, 1) and weights by document; Adam steps on the weighted log-likelihood of all lines."""
    centre, scale = features.mean(axis=0), features.std(axis=0) + 1e-3
    centre[-1], scale[-1] = 0, 1
    x = (features - centre) / scale
    sizes = np.diff(first)
    y, n = np.repeat(labels, sizes).astype(float), len(x)
    inner = np.ones(n, bool)
    inner[first[:-1]] = False
    balance = np.repeat(weights, sizes)
    # a document's lines share its label: the pairs of its neighbours, weighted as its lines are
    same = np.diag([float(balance[inner & (y == k)].sum()) for k in (0, 1)])
    theta = np.zeros(x.shape[1] + 4)
    mean, square = np.zeros_like(theta), np.zeros_like(theta)
    for step in range(1, steps + 1):
        good, pairs, _ = marginals(x @ theta[:-4], theta[-4:].reshape(2, 2), first, weights)
        gradient = np.concatenate([x.T @ ((y - good) * balance), (same - pairs).reshape(-1)]) / n - 1e-4 * theta
        mean, square = 0.9 * mean + 0.1 * gradient, 0.999 * square + 0.001 * gradient**2
        theta += 0.1 * (mean / (1 - 0.9**step)) / (np.sqrt(square / (1 - 0.999**step)) + 1e-8)
        # lines of one document share its label here; a bound keeps neighbours from deciding alone
        theta[-4:] = np.clip(theta[-4:], -1.0, 1.0)
    model = Model(theta[:-4], theta[-4:].reshape(2, 2), 1.0, 0.0, centre, scale)
    quality = model.quality(features, lengths, first)
    model.slope, model.level = _logistic(quality, labels, weights)
    return model


def _logistic(x: np.ndarray, y: np.ndarray, weights: np.ndarray) -> tuple[float, float]:
    """Newton steps for P(y = 1) over one number."""
    a = np.stack([x, np.ones_like(x)], axis=1)
    theta = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ theta, -40, 40)))
        w = weights * p * (1 - p)
        theta = theta + np.linalg.solve((a * w[:, None]).T @ a + 1e-3 * np.eye(2), a.T @ (weights * (y - p)) - 1e-3 * theta)
    return float(theta[0]), float(theta[1])


def train(docs, labels, sample: int = SAMPLE, modulus: int = 3, held_out: int = 1) -> Model | None:
    """Fit on at most ``sample`` documents a class, picked by a hash of their id, none of them held out."""
    from pyspark.sql import functions as F

    seen = labels.filter(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("q"), F.max("quality").alias("q2"))
    seen = seen.filter("q = q2 and q in (0, 1)").filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % modulus != held_out)
    picked = [seen.filter(F.col("q") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample).select(F.col("doc_id").cast("long").alias("doc_id"), "q") for k in (0, 1)]
    picked = picked[0].unionByName(picked[1])  # at most 2 * sample rows, so that the join may broadcast them
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(picked), "doc_id")

    def run(batches):
        for batch in batches:
            x, lengths, first = line_features(tk.Texts(batch.column(1)))
            texts, bodies = tk.Texts(batch.column(1)), []
            for i, (a, b) in enumerate(zip(first[:-1].tolist(), first[1:].tolist(), strict=True)):
                if b - a > SAMPLE_LINES:
                    a += crc32(texts.text(i)) % (b - a - SAMPLE_LINES + 1)
                    b = a + SAMPLE_LINES
                bodies.append(np.concatenate([lengths[a:b, None], x[a:b, :-1]], axis=1).astype(np.float32).tobytes())
            yield pa.RecordBatch.from_pydict({"q": batch.column(2), "doc_id": batch.column(0), "body": pa.array(bodies, pa.binary())})

    got = sorted(rows.select("doc_id", "text", F.col("q").cast("int").alias("q")).mapInArrow(run, "q int, doc_id long, body binary").collect(), key=lambda r: (r.doc_id, bytes(r.body)))
    y = np.array([r.q for r in got], float)
    if not len(y) or y.min() == y.max():
        return None
    tables = [np.frombuffer(r.body, np.float32).reshape(-1, N_FEATURES) for r in got]
    flat = np.concatenate(tables).astype(float)
    first = np.concatenate([[0], np.cumsum([len(t) for t in tables])])
    share = seen.agg(F.avg(F.col("q").cast("double"))).first()[0]
    weights = np.where(y == 1, share / y.mean(), (1 - share) / (1 - y.mean()))
    return fit(np.concatenate([flat[:, 1:], np.ones((len(flat), 1))], axis=1), flat[:, 0], first, y, weights)


def score(docs, model: Model | None):
    """doc_id, score (0 to 1), predicted (0 or 1) of every whole text."""
    from pyspark.sql import functions as F

    from .bpe import slices

    def run(batches):
        for batch in batches:
            for low, high in slices(batch.column(1)):
                if model is None:
                    p = np.full(high - low, 0.5)
                else:
                    p = model.score(*line_features(tk.Texts(batch.column(1).slice(low, high - low))))
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0).slice(low, high - low), "score": pa.array(p), "predicted": pa.array((p >= 0.5).astype(np.int32))})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double, predicted int")


def keep(docs, model: Model | None, threshold: float = 0.5):
    """The rows of ``docs``, all columns, whose text scores at least ``threshold``."""
    from .bpe import slices

    at = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            for low, high in slices(batch.column(at)):
                part = batch.slice(low, high - low)
                if model is not None:
                    good = model.score(*line_features(tk.Texts(part.column(at)))) >= threshold
                    part = part.filter(pa.array(good))
                yield part

    return docs.mapInArrow(run, docs.schema)
