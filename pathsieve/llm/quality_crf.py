"""Document quality from a linear-chain conditional random field over lines.

Every line is described by what its characters and words look like and by the same measures of the lines next to
it. A two-state chain (good, bad) is trained on documents' labels, the lines' own labels being hidden: rounds of expectation
and maximisation in which each line's label is its marginal under the chain, tilted per document as little as it takes for the
length-weighted mean to lie on the label's side (AGREED). So a line of junk in a good document, or a sound one in a bad document, is
learned as what it looks like, and the changes between the two states are learned with it. Forward-backward gives every
line's marginal, and their mean weighted by line length is the document's score.

Training reads a bounded sample of labelled documents (TRAIN_DOCS, the least hashes of their ids) as line features,
never as text, and fits on the driver; scoring is one map over the documents without a shuffle. Nothing but the text
enters a score. Null, empty and blank texts are lines without characters and get what the model says of them, lines weighing
alike. Repeated rows score alike; a very long text is scored whole; an empty table gives no rows; further columns are ignored by
``score`` and kept by ``keep_good``; without two classes of labels the model has no weights and every text scores 0.5.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.llm.batches import slices
from pathsieve.session import ship

TRAIN_DOCS, STEPS, RATE, RIDGE = 3000, 120, 0.1, 1e-4
#: Rounds after the first, gradient steps of each, and how far on its label's side a document's mean has to be.
ROUNDS, MORE_STEPS, AGREED = 3, 50, 0.7
GOOD = 0.5
OUT = "doc_id long, score double, predicted int, n_lines int, n_bad_lines int"

# Byte classes: s space, u capital, d digit, p plain punctuation, y other ASCII symbol, l all else.
_CLASS = bytearray(b"l" * 256)
for _chars, _to in ((range(33), b"s"), (range(65, 91), b"u"), (range(48, 58), b"d"), (b".,;:'\"?-()", b"p"), (b"!#$%&*+/<=>@[\\]^_`{|}~", b"y")):
    for _c in _chars:
        _CLASS[_c] = _to[0]
_CLASS = bytes(_CLASS)
_ENDS_ODD = re.compile(r"[^\w\s.,;:'\"?)-](?=\s|$)")
BASE = 16


def line_measures(line: str) -> list[float]:
    """BASE numbers about one line, most of them shares between 0 and 1."""
    words = line.split()
    n = len(words)
    if not n:
        return [0.0] * (BASE - 1) + [1.0]
    raw = line.encode("utf-8", "replace")
    kinds = raw.translate(_CLASS)
    size, total = len(raw), max(1, len(raw) - kinds.count(b"s"))
    distinct = len(set(words))
    pairs = len(set(zip(words, words[1:])))
    twins = sum(map(str.__eq__, words, words[1:]))
    odd = len(_ENDS_ODD.findall(line))
    return [
        min(1.0, np.log1p(size) / 10), min(1.0, np.log1p(n) / 8), kinds.count(b"u") / total, kinds.count(b"d") / total,
        kinds.count(b"p") / total, kinds.count(b"y") / total, min(1.0, total / n / 20), distinct / n,
        pairs / max(1, n - 1), twins / max(1, n - 1), odd / n, float(line.isupper()),
        float(line.rstrip()[-1] in ".?!\"'"), line.count("|") / n, float(n <= 3), 0.0,
    ]


def document_features(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """(lines x 3 BASE + 2, line lengths): a line's measures, its neighbours' mean, and their difference in size."""
    lines = (text or "").split("\n")
    own = np.array([line_measures(x) for x in lines], np.float32)
    seen: dict[str, int] = {}
    again = np.zeros((len(lines), 1), np.float32)
    for i, x in enumerate(lines):
        if x and x in seen:
            again[i] = 1.0
        seen[x] = i
    before = np.vstack([own[:1] * 0, own[:-1]])
    after = np.vstack([own[1:], own[:1] * 0])
    near = (before + after) / 2
    square = own * own
    return np.hstack([own, near, square, again, np.ones_like(again)]), np.array([len(x) for x in lines], np.float64)


class Chain:
    """Weights of the good state over features, and the 2 x 2 transition scores; state 1 is good."""

    def __init__(self, weights: np.ndarray, transition: np.ndarray):
        self.weights, self.transition = weights, transition

    def marginals(self, features: np.ndarray, starts: np.ndarray, lengths: np.ndarray, tilt: np.ndarray | float = 0.0):
        """P(good) of every line, and the expected transitions (2 x 2), for documents packed one after another; ``tilt`` is added to the lines' scores."""
        unary = np.stack([np.zeros(len(features)), np.clip(features @ self.weights + tilt, -30, 30)], 1)
        potential = np.exp(unary - unary.max(1, keepdims=True))
        step = np.exp(self.transition - self.transition.max())
        order = np.argsort(-lengths, kind="stable")
        starts, lengths = starts[order], lengths[order]
        longest = int(lengths[0]) if len(lengths) else 0
        alive = np.searchsorted(-lengths, -np.arange(longest), side="left")  # documents with more than t lines
        forward, backward = np.empty_like(potential), np.ones_like(potential)
        for t in range(longest):
            at = starts[: alive[t]] + t
            f = potential[at] if t == 0 else (forward[at - 1] @ step) * potential[at]
            forward[at] = f / f.sum(1, keepdims=True)
        for t in range(longest - 2, -1, -1):
            at = starts[: alive[t + 1]] + t
            b = (backward[at + 1] * potential[at + 1]) @ step.T
            backward[at] = b / b.sum(1, keepdims=True)
        post = forward * backward
        post /= post.sum(1, keepdims=True)
        inner = np.ones(len(features), bool)
        inner[starts + lengths - 1] = False
        left = np.nonzero(inner)[0]
        joint = forward[left][:, :, None] * step[None] * (potential[left + 1] * backward[left + 1])[:, None, :]
        joint /= joint.sum((1, 2), keepdims=True)
        return post[:, 1], joint.sum(0)


def tilted(chain: Chain, x: np.ndarray, starts: np.ndarray, lengths: np.ndarray, sizes: np.ndarray, labels: np.ndarray):
    """Marginals and expected transitions under the chain, each document tilted until its weighted mean is on its label's side."""
    weight = sizes / np.repeat(np.add.reduceat(sizes, starts), lengths)
    sign = np.where(labels == 1, 1.0, -1.0)

    def short(tilt: np.ndarray):
        post, joint = chain.marginals(x, starts, lengths, np.repeat(sign * tilt, lengths))
        mean = np.add.reduceat(post * weight, starts)
        return np.where(labels == 1, mean, 1 - mean) < AGREED, post, joint

    lo, hi = np.zeros(len(starts)), np.full(len(starts), 30.0)
    lacking = short(lo)[0]
    for _ in range(12):
        middle = (lo + hi) / 2
        still = short(middle)[0]
        lo, hi = np.where(still, middle, lo), np.where(still, hi, middle)
    return short(np.where(lacking, hi, 0.0))[1:]


def fit(features: list[np.ndarray], labels: list[int], sizes: list[np.ndarray] | None = None, steps: int = STEPS, rounds: int = ROUNDS) -> Chain:
    """Gradient ascent with momentum and per-weight scaling: lines by themselves first, then rounds with the whole chain."""
    width = 3 * BASE + 2
    chain = Chain(np.zeros(width), np.zeros((2, 2)))
    if len(set(labels)) < 2:
        return chain
    x = np.vstack(features).astype(np.float64)
    lengths = np.array([len(f) for f in features])
    starts = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    weights = np.concatenate(sizes) + 1e-3 if sizes else np.ones(len(x))
    total, own = len(x), np.array(labels)

    def climb(y: np.ndarray, pairs: np.ndarray | None, steps: int) -> None:
        m, v = [np.zeros(width), np.zeros((2, 2))], [np.zeros(width), np.zeros((2, 2))]
        for k in range(1, steps + 1):
            post, joint = chain.marginals(x, starts, lengths)
            grads = [x.T @ (y - post) / total - RIDGE * chain.weights]
            if pairs is not None:
                grads.append((pairs - joint) / total - RIDGE * chain.transition)
            for i, (g, at) in enumerate(zip(grads, (chain.weights, chain.transition))):
                m[i] = 0.9 * m[i] + 0.1 * g
                v[i] = 0.99 * v[i] + 0.01 * g * g
                at += RATE * (m[i] / (1 - 0.9**k)) / (np.sqrt(v[i] / (1 - 0.99**k)) + 1e-8)

    climb(np.repeat(own.astype(np.float64), lengths), None, steps)
    for _ in range(rounds):
        y, pairs = tilted(chain, x, starts, lengths, weights, own)
        climb(y, pairs, MORE_STEPS)
    return chain


def _line_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 1):
        parts = [document_features(t) for t in batch.column(1).to_pylist()]
        blobs = (pa.array([p[i].tobytes() for p in parts], pa.binary()) for i in (0, 1))
        yield pa.RecordBatch.from_arrays([batch.column(0), *blobs], ["label", "features", "sizes"])


def train(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS, most_chars: int = 60_000) -> Chain:
    """Fit on at most ``train_docs`` labelled documents of ``docs`` (none longer than ``most_chars``, which bounds the sample's bytes)."""
    voted = labels.where("doc_id IS NOT NULL AND quality IS NOT NULL").groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("int").alias("label"))
    ship(docs.sparkSession)
    rows = docs.where(F.length("text") <= most_chars).select("doc_id", F.col("text").cast("string"))
    known = voted.join(docs.select("doc_id").distinct().hint("merge"), "doc_id", "left_semi")
    sample = known.orderBy(F.xxhash64("doc_id", F.lit("quality")), "doc_id").limit(train_docs)
    picked = docs.sparkSession.createDataFrame([tuple(r) for r in sample.select("doc_id", "label").collect()], "doc_id long, label int")
    found = rows.join(F.broadcast(picked), "doc_id").select("doc_id", "label", "text")
    got = sorted(map(tuple, found.select("label", "text").mapInArrow(_line_features, "label int, features binary, sizes binary").collect()))
    features = [np.frombuffer(f, np.float32).reshape(-1, 3 * BASE + 2) for _, f, _ in got]
    return fit(features, [y for y, _, _ in got], [np.frombuffer(s, np.float64) for _, _, s in got])


def score_texts(chain: Chain, texts: list[str | None]) -> list[tuple[float, int, int]]:
    """(score, lines, bad lines) of each text."""
    parts = [document_features(t) for t in texts]
    if not parts:
        return []
    lengths = np.array([len(f) for f, _ in parts])
    starts = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    post, _ = chain.marginals(np.vstack([f for f, _ in parts]).astype(np.float64), starts, lengths)
    out = []
    for (_, sizes), s, n in zip(parts, starts, lengths):
        good = post[s : s + n]
        mean = (good * sizes).sum() / sizes.sum() if sizes.sum() else good.mean()
        out.append((float(min(1.0, mean)), int(n), int((good < GOOD).sum())))
    return out


def score(docs: DataFrame, chain: Chain) -> DataFrame:
    """Per row: doc_id, score, predicted, n_lines, n_bad_lines."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = score_texts(chain, batch.column(1).to_pylist())
            cols = [
                pa.array([g[0] for g in got], pa.float64()), pa.array([int(g[0] >= GOOD) for g in got], pa.int32()),
                pa.array([g[1] for g in got], pa.int32()), pa.array([g[2] for g in got], pa.int32()),
            ]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "score", "predicted", "n_lines", "n_bad_lines"])

    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, OUT)


def keep_good(docs: DataFrame, chain: Chain) -> DataFrame:
    """The rows of ``docs`` with a score of GOOD or more, all columns kept and no shuffle: batches are filtered in place."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, at):
            good = [g[0] >= GOOD for g in score_texts(chain, batch.column(at).to_pylist())]
            yield batch.filter(pa.array(good, pa.bool_()))

    ship(docs.sparkSession)
    return docs.mapInArrow(run, docs.schema)
