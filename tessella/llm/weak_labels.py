"""Quality classifier: weak labels, a label model, and a hashed linear scorer.

Heuristic labellers vote good, bad or abstain on each text. Expectation-maximisation
over the counts of all vote patterns (a bounded table, gathered from every row)
estimates the labellers' accuracies and the share of good texts. The posteriors of at
most `sample` rows then train a logistic scorer over hashed byte 4-grams, which scores
every row.

Null and empty texts get the votes of a text without words. Equal texts get equal
scores. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_texts, slices
from .quality_rules import STATS, statistics

DIMS = 1 << 12
GOOD, BAD, ABSTAIN = 1, 0, 2


def _vote(good: np.ndarray, bad: np.ndarray) -> np.ndarray:
    return np.where(bad, BAD, np.where(good, GOOD, ABSTAIN))


#: Labellers: from the columns of statistics to votes.
LABELLERS: dict[str, Callable[[dict[str, np.ndarray]], np.ndarray]] = {
    "length": lambda c: _vote(c["n_words"] >= 50, c["n_words"] < 20),
    "word_size": lambda c: _vote((c["mean"] >= 4) & (c["mean"] <= 6), (c["mean"] < 3.5) | (c["mean"] > 7)),
    "symbols": lambda c: _vote(c["n_symbols"] * 50 <= c["words"], c["n_symbols"] * 10 > c["words"]),
    "repeats": lambda c: _vote(c["n_repeat_words"] * 20 <= c["words"], c["n_repeat_words"] * 5 > c["words"]),
    "capitals": lambda c: _vote(c["n_upper"] * 20 <= c["bytes"], c["n_upper"] * 4 > c["bytes"]),
    "marks": lambda c: _vote((c["n_marks"] * 20 >= c["words"]) & (c["n_marks"] * 2 <= c["words"]), (c["n_marks"] == 0) | (c["n_marks"] > c["words"])),
    "variety": lambda c: _vote(c["n_distinct"] * 4 >= c["words"], c["n_distinct"] * 10 < c["words"]),
}


def votes(s: np.ndarray) -> np.ndarray:
    """A row of votes for each row of statistics."""
    c = {k: s[:, i].astype(float) for i, k in enumerate(STATS)}
    c |= {"words": np.maximum(c["n_words"], 1), "bytes": np.maximum(c["n_bytes"], 1)}
    c["mean"] = c["word_chars"] / c["words"]
    return np.stack([f(c) for f in LABELLERS.values()], axis=1)


def pattern(v: np.ndarray) -> np.ndarray:
    return v @ (3 ** np.arange(v.shape[1]))


@dataclass
class LabelModel:
    """Share of good texts, and by class (bad, good) each labeller's chances of voting bad, good or nothing."""

    good: float
    chances: np.ndarray  # class x labeller x vote

    def posterior(self, v: np.ndarray) -> np.ndarray:
        logs = [np.log(p) + sum(np.log(self.chances[k, j, v[:, j]]) for j in range(v.shape[1])) for k, p in ((0, 1 - self.good), (1, self.good))]
        return 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -60, 60)))

    def accuracies(self) -> dict[str, float]:
        """How often each labeller is right when it votes."""
        right = (1 - self.good) * self.chances[0, :, BAD] + self.good * self.chances[1, :, GOOD]
        said = right + (1 - self.good) * self.chances[0, :, GOOD] + self.good * self.chances[1, :, BAD]
        return dict(zip(LABELLERS, (right / said).tolist(), strict=True))


def estimate(v: np.ndarray, n: np.ndarray, rounds: int = 200, alarm: float = 0.01) -> LabelModel:
    """Expectation-maximisation over vote patterns v that occur n times; a bad vote starts as a grave one.

    Bad texts are of several kinds, and each labeller knows one of them; so a labeller may miss
    most bad texts, but votes bad on at most the share `alarm` of the good ones.
    """
    q = np.array([0.95, 0.3])[np.minimum((v == BAD).sum(axis=1), 1)]
    q[(v == BAD).sum(axis=1) > 1] = 0.05
    model = LabelModel(0.5, np.full((2, v.shape[1], 3), 1 / 3))
    for _ in range(rounds):
        w = np.stack([(1 - q) * n, q * n])
        chances = np.stack([[np.bincount(v[:, j], w[k], 3) + 0.5 for j in range(v.shape[1])] for k in range(2)])
        chances /= chances.sum(axis=2, keepdims=True)
        over = np.minimum(chances[1, :, BAD], alarm)
        chances[1, :, GOOD] += chances[1, :, BAD] - over
        chances[1, :, BAD] = over
        model = LabelModel(float(np.clip((w[1].sum() + 1) / (n.sum() + 2), 0.01, 0.99)), chances)
        new = model.posterior(v)
        if np.abs(new - q).max(initial=0) < 1e-6:
            break
        q = new
    return model


def grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed byte 4-grams of the texts, one after the other, and where each text's begin and end.

    Spaces follow each text, so it has as many grams as bytes; none takes bytes of two texts.
    """
    data = np.frombuffer(b"".join(t + b"   " for t in texts) + b" ", np.uint8).astype(np.uint32)
    h = data[:-3] * np.uint32(0x9E3779B1)
    for k, m in ((1, 0x85EBCA77), (2, 0xC2B2AE3D), (3, 0x27D4EB2F)):
        h += data[k : len(data) - 3 + k] * np.uint32(m)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    own = np.ones(len(data) - 1, bool)
    own[(np.cumsum(sizes + 3)[:, None] - np.arange(1, 4)).ravel()] = False
    return (h >> np.uint32(20)).astype(np.int32)[own[: len(h)]], np.concatenate([[0], np.cumsum(sizes)])


@dataclass
class Scorer:
    weights: np.ndarray
    bias: float

    def score(self, texts: list[bytes]) -> np.ndarray:
        """Each text by itself: its score does not depend on what stands beside it."""
        h, ends = grams(texts)
        sizes = np.diff(ends)
        sums = np.zeros(len(texts))
        if len(h):
            sums[sizes > 0] = np.add.reduceat(self.weights[h], ends[:-1][sizes > 0])
        return 1 / (1 + np.exp(-np.clip(self.bias + sums / np.maximum(sizes, 1), -60, 60)))


def shares(texts: list[bytes]) -> np.ndarray:
    """Each text's share of every gram."""
    h, ends = grams(texts)
    rows = [np.bincount(h[a:b], minlength=DIMS) / max(b - a, 1) for a, b in zip(ends[:-1], ends[1:], strict=True)]
    return np.array(rows, np.float32).reshape(-1, DIMS)


def train(x: np.ndarray, q: np.ndarray, rounds: int = 120, rate: float = 0.5, decay: float = 1e-3) -> Scorer:
    """Logistic regression on soft labels, by full gradients with adaptive steps; the two classes weigh the same."""
    if not len(x):
        return Scorer(np.zeros(DIMS), 0.0)
    scale = 1 / np.sqrt((x**2).mean(axis=0) + np.float32(1e-8))
    z, q = x * scale, q.astype(np.float32)
    w, b = np.zeros(DIMS, np.float32), np.float32(0)
    m, s = np.zeros(DIMS + 1, np.float32), np.zeros(DIMS + 1, np.float32)
    weight = np.where(q > 0.5, 0.5 / max(q.mean(), 1e-3), 0.5 / max(1 - q.mean(), 1e-3)).astype(np.float32)
    for t in range(1, rounds + 1):
        p = 1 / (1 + np.exp(-np.clip(z @ w + b, -60, 60)))
        e = ((p - q) * weight / np.float32(len(q))).astype(np.float32)
        g = np.concatenate([e @ z + np.float32(decay) * w, [e.sum()]]).astype(np.float32)
        m, s = 0.9 * m + 0.1 * g, 0.99 * s + 0.01 * g * g
        step = (rate * 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(s / (1 - 0.99**t)) + 1e-8)).astype(np.float32)
        w, b = w - step[:-1], b - step[-1]
    return Scorer((w * scale).astype(float), float(b))


def _statistics(b: pa.RecordBatch) -> np.ndarray:
    return np.array([statistics(x) for x in byte_texts(b, "text")], np.int64).reshape(-1, len(STATS))


def label_model(docs: DataFrame) -> LabelModel:
    """From the vote patterns of every row; there are at most 3 ** labellers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(3 ** len(LABELLERS), np.int64)
        for b in slices(batches, "text"):
            total += np.bincount(pattern(votes(_statistics(b))), minlength=len(total))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["pattern", "n"])

    rows = docs.select("text").mapInArrow(run, "pattern long, n long").groupBy("pattern").agg(F.sum("n").alias("n")).orderBy("pattern").collect()
    codes, n = np.array([r.pattern for r in rows], np.int64), np.array([r.n for r in rows], float)
    v = codes[:, None] // 3 ** np.arange(len(LABELLERS)) % 3
    return estimate(v, n)


def fit_scorer(docs: DataFrame, model: LabelModel, sample: int = 3000) -> Scorer:
    """Trained on the posteriors of at most `sample` rows, the first by the hash of their id."""
    some = docs.select("doc_id").where("doc_id is not null").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            q = model.posterior(votes(_statistics(b)))
            x = shares(byte_texts(b, "text"))
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(q), pa.array([r.tobytes() for r in x], pa.binary())], names=["doc_id", "q", "x"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id", "left_semi").mapInArrow(run, f"doc_id {kind}, q double, x binary").groupBy("doc_id").agg(F.min(F.struct("q", "x")).alias("r"))
    found = sorted(rows.select("doc_id", "r.*").collect(), key=lambda r: r.doc_id)
    x = np.frombuffer(b"".join(bytes(r.x) for r in found), np.float32).reshape(-1, DIMS)
    return train(x, np.array([r.q for r in found]))


def classify(docs: DataFrame, model: LabelModel | None = None, scorer: Scorer | None = None, threshold: float = 0.15) -> DataFrame:
    """doc_id, n_votes_good, n_votes_bad, posterior, score and kept of every row."""
    model = model or label_model(docs)
    scorer = scorer or fit_scorer(docs, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            v = votes(_statistics(b))
            score = scorer.score(byte_texts(b, "text"))
            out = [b["doc_id"], pa.array((v == GOOD).sum(axis=1)), pa.array((v == BAD).sum(axis=1)), pa.array(model.posterior(v)), pa.array(score), pa.array(score >= threshold)]
            yield pa.RecordBatch.from_arrays(out, names=["doc_id", "n_votes_good", "n_votes_bad", "posterior", "score", "kept"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_votes_good long, n_votes_bad long, posterior double, score double, kept boolean")
