"""Quality rules: statistics of each text, and an isolation forest over them.

Words are runs of anything but space and U+0009..U+000D. A base rule rejects
texts that are too short or repeat too much; the forest rejects texts whose
statistics random splits isolate quickly. Its threshold is calibrated on labelled
rows. At most `sample` labelled rows fit the forest; statistics and verdicts
cover every row.

Null and empty texts have no words and fail the base rule. Equal rows get equal
verdicts. Without labelled rows of both kinds only the base rule decides.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_texts, forget, labelled_ids, slices

WHITE = b" \t\n\r\x0b\x0c"
SYMBOLS = b"#*$%&|<>"
UPPER = bytes(range(65, 91))
DIGITS = bytes(range(48, 58))
MARKS = b".,;:!?\"'()-"
RUN = 8
#: Texts of fewer words fail the base rule.
SHORT = 20
STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_digits", "n_marks", "n_distinct", "n_lines", "n_bytes")
STAT_SCHEMA = ", ".join(f"{s} long" for s in STATS)


def repeated_words(words: list[bytes]) -> int:
    """How many words stand in runs of RUN words that occur twice or more."""
    n = len(words)
    if n <= RUN:
        return 0
    seen: dict[bytes, int] = {}
    ids = np.array(list(map(seen.setdefault, words, range(n))), np.uint64)
    m = n - RUN + 1
    h = np.zeros(m, np.uint64)
    for j in range(RUN):
        h = h * np.uint64(0x9E3779B97F4A7C15) + ids[j : j + m] * np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(31)
    order = np.argsort(h, kind="stable")
    ranked = h[order]
    same = ranked[1:] == ranked[:-1]
    if not same.any():
        return 0
    # equal hashes are compared word by word, in the order of first occurrence
    first: dict[tuple, int] = {}
    repeated = np.zeros(m, bool)
    member = np.zeros(m, bool)
    member[1:] |= same
    member[:-1] |= same
    for p in np.sort(order[member]).tolist():
        q = first.setdefault(tuple(ids[p : p + RUN].tolist()), p)
        if q != p:
            repeated[p] = repeated[q] = True
    delta = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(repeated)
    np.add.at(delta, at, 1)
    np.add.at(delta, at + RUN, -1)
    return int((np.cumsum(delta)[:n] > 0).sum())


def statistics(data: bytes) -> tuple[int, ...]:
    words = data.split()
    full = [x for x in data.split(b"\n") if x.strip(WHITE)]
    size = len(data)
    chars = size - len(data.translate(None, WHITE))
    points = size if data.isascii() else len(data.decode())
    without = lambda marks: size - len(data.translate(None, marks))
    return (
        len(words), points - chars, without(SYMBOLS), len(full) - len(set(full)), repeated_words(words),
        without(UPPER), without(DIGITS), without(MARKS), len(set(words)), len(full), size,
    )


def features(s: np.ndarray) -> np.ndarray:
    """Scale-free features of rows of STATS."""
    c = {k: s[:, i].astype(float) for i, k in enumerate(STATS)}
    words, size = np.maximum(c["n_words"], 1), np.maximum(c["n_bytes"], 1)
    return np.stack(
        [
            c["word_chars"] / words,
            c["n_symbols"] / words,
            c["n_dup_lines"] / np.maximum(c["n_lines"], 1),
            c["n_repeat_words"] / words,
            c["n_upper"] / size,
            c["n_digits"] / size,
            c["n_marks"] / words,
        ],
        axis=1,
    )


def repetitive(s: np.ndarray) -> np.ndarray:
    return 100 * s[:, 4] > 30 * s[:, 0]


def base_failed(s: np.ndarray) -> np.ndarray:
    return (s[:, 0] < SHORT) | repetitive(s)


@dataclass(frozen=True)
class IsolationForest:
    """Trees as arrays of nodes: feature (-1 in a leaf), split, left child, path length in a leaf."""

    feature: np.ndarray
    split: np.ndarray
    left: np.ndarray
    length: np.ndarray
    depth: int
    norm: float

    @staticmethod
    def expected(n: int) -> float:
        """Mean length of an unsuccessful search in a binary tree of n rows."""
        return 0.0 if n < 2 else 2 * (np.log(n - 1) + 0.5772156649) - 2 * (n - 1) / n

    @classmethod
    def fit(cls, x: np.ndarray, trees: int = 100, subsample: int = 256, seed: int = 7) -> IsolationForest:
        rng = np.random.default_rng(seed)
        take = min(subsample, len(x))
        depth = max(1, int(np.ceil(np.log2(max(take, 2)))))
        grown = []
        for _ in range(trees):
            nodes: list[list[float]] = []
            todo = [(x[rng.choice(len(x), take, replace=False)], 0, -1)]
            while todo:  # a node's children stand side by side
                rows, level, slot = todo.pop()
                if slot < 0:
                    slot = len(nodes)
                    nodes.append([])
                low, high = rows.min(axis=0), rows.max(axis=0)
                open_ = np.flatnonzero(high > low)
                if level >= depth or not len(open_):
                    nodes[slot] = [-1, 0.0, 0, level + cls.expected(len(rows))]
                    continue
                f = int(rng.choice(open_))
                at = float(rng.uniform(low[f], high[f]))
                child = len(nodes)
                nodes += [[], []]
                nodes[slot] = [f, at, child, 0.0]
                below = rows[:, f] <= at
                todo += [(rows[below], level + 1, child), (rows[~below], level + 1, child + 1)]
            grown.append(nodes)
        widest = max(map(len, grown))
        filled = np.array([t + [[-1, 0.0, 0, 0.0]] * (widest - len(t)) for t in grown])
        return cls(filled[..., 0].astype(int), filled[..., 1], filled[..., 2].astype(int), filled[..., 3], depth, cls.expected(take))

    def score(self, x: np.ndarray) -> np.ndarray:
        """In (0, 1); higher is more anomalous."""
        total = np.zeros(len(x))
        rows = np.arange(len(x))
        for f, split, left, length in zip(self.feature, self.split, self.left, self.length, strict=True):
            at = np.zeros(len(x), int)
            for _ in range(self.depth):
                k = f[at]
                at = np.where(k < 0, at, left[at] + (x[rows, k] > split[at]))
            total += length[at]
        return 2.0 ** (-total / len(self.feature) / max(self.norm, 1e-9))


@dataclass(frozen=True)
class Rules:
    forest: IsolationForest | None
    threshold: float
    #: The rules of short texts, where these are spared the base rule.
    short: Rules | None = None

    def _judged(self, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if self.forest is None:
            return np.zeros(len(s)), np.ones(len(s), bool)
        score = self.forest.score(features(s))
        return score, score <= self.threshold

    def verdict(self, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        score, kept = self._judged(s)
        if self.short is None:
            return score, kept & ~base_failed(s)
        brief = s[:, 0] < SHORT
        few, spared = self.short._judged(s)
        return np.where(brief, few, score), np.where(brief, spared & (s[:, 0] > 0), kept) & ~repetitive(s)


def calibrate(score: np.ndarray, good: np.ndarray, false_rejects: float = 0.005) -> float:
    """The threshold of largest balanced accuracy among those that reject at most that share of good rows."""
    cuts = np.unique(score)
    lost = np.array([(score[good] > t).mean() for t in cuts])
    hit = np.array([(score[~good] > t).mean() for t in cuts])
    gain = np.where(lost <= false_rejects, hit - lost, -1)
    best = int(np.argmax(gain))
    above = cuts[best + 1] if best + 1 < len(cuts) else cuts[best]
    return float((cuts[best] + above) / 2)


def _stats_of(data: pa.RecordBatch, text: str) -> np.ndarray:
    return np.array([statistics(x) for x in byte_texts(data, text)], np.int64).reshape(-1, len(STATS))


def text_statistics(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The columns of `keep` and STATS of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for b in slices(batches, "_text"):
            s = _stats_of(b, "_text")
            yield pa.RecordBatch.from_arrays([*(b[k] for k in keep), *(pa.array(s[:, i]) for i in range(len(STATS)))], names=[*keep, *STATS])

    rows = docs.select(*keep, F.col(text).alias("_text"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    return rows.mapInArrow(run, f"{kinds}, {STAT_SCHEMA}" if keep else STAT_SCHEMA)


def fit_rules(docs: DataFrame, labels: DataFrame, sample: int = 4096, trees: int = 100, seed: int = 7, contamination: float = 0.02, spare_short: bool = False) -> Rules:
    """Fit on at most `sample` labelled rows; all of them calibrate the threshold.

    With `spare_short`, short texts with a word do not fail as such: a forest and a threshold of their own tell them.

    The forest grows on the good rows and so few bad ones (`contamination`) that splits isolate them.
    """
    some = labelled_ids(labels, ["quality"], sample)
    told = text_statistics(docs.select("doc_id", "text").join(F.broadcast(some), "doc_id"), ["doc_id", "quality"])
    one = told.groupBy("doc_id").agg(F.min(F.struct("quality", *STATS)).alias("r")).select("doc_id", "r.*")  # ids may repeat
    rows = one.toPandas().sort_values("doc_id").reset_index(drop=True)
    s, good = rows[list(STATS)].to_numpy(np.int64), rows["quality"].to_numpy() > 0
    long = Rules(*_grown(s, good, ~base_failed(s) if len(rows) else np.zeros(0, bool), trees, seed, contamination))
    if not spare_short:
        return long
    brief = (s[:, 0] > 0) & (s[:, 0] < SHORT) & ~repetitive(s) if len(rows) else np.zeros(0, bool)
    return Rules(long.forest, long.threshold, Rules(*_grown(s, good, brief, trees, seed, contamination)))


def _grown(s: np.ndarray, good: np.ndarray, passed: np.ndarray, trees: int, seed: int, contamination: float) -> tuple[IsolationForest | None, float]:
    """A forest on the rows that passed the base rule, and its threshold."""
    if not (passed & good).any() or not (passed & ~good).any():
        return None, 1.0
    bad = np.flatnonzero(passed & ~good)[: max(1, int(contamination * (passed & good).sum()))]
    forest = IsolationForest.fit(features(s[np.r_[np.flatnonzero(passed & good), bad]]), trees, seed=seed)
    return forest, calibrate(forest.score(features(s[passed])), good[passed])


def quality_rules(docs: DataFrame, labels: DataFrame, rules: Rules | None = None) -> DataFrame:
    """doc_id, the statistics, base_failed, forest_score and kept of every row."""
    rules = rules or fit_rules(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for b in slices(batches, "text"):
            s = _stats_of(b, "text")
            score, kept = rules.verdict(s)
            yield pa.RecordBatch.from_arrays([b["doc_id"], *(pa.array(s[:, i]) for i in range(len(STATS))), pa.array(base_failed(s)), pa.array(score), pa.array(kept)], names=["doc_id", *STATS, "base_failed", "forest_score", "kept"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {STAT_SCHEMA}, base_failed boolean, forest_score double, kept boolean")


def keep_good(docs: DataFrame, labels: DataFrame, rules: Rules | None = None) -> DataFrame:
    """The rows that pass, with all their columns; clean short texts stay, empty ones go."""
    rules = rules or fit_rules(docs, labels, spare_short=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for b in slices(batches, "text"):
            yield b.filter(pa.array(rules.verdict(_stats_of(b, "text"))[1]))

    return docs.mapInArrow(run, docs.schema)
