"""Secret scans: patterns for known credentials, and inferred grammars for their formats.

Labelled credentials (what the patterns find in at most `sample` labelled rows, and a
seeded set of public formats) form a prefix tree of character classes. States
whose outgoing frequencies are statistically compatible are merged into a
probabilistic automaton; a second automaton is inferred from ordinary words. A
candidate is a secret if the credentials' automaton explains it better by a margin
in bits a character, calibrated on the ordinary words. Bare credentials among the
labelled words are told apart before that, so they neither train the words' automaton nor
raise the margin.

Null and empty texts hold nothing. Spans count code points, ends exclusive.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
import string
from bisect import bisect_left
from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, labelled_ids, slices, str_texts

# The base patterns and their least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
ASSIGN_VALUE = 12
KINDS = ("assign", "access", "hex", "format")
CANDIDATE_LEAST = 16
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
#: Bits a character that a candidate needs in any case.
LEAST_MARGIN = 0.25
PIECES = re.compile(r"[A-Za-z0-9+/_=-]{6,}")
KEYS = re.compile(r"passw|secret|token|api_?key", re.IGNORECASE | re.ASCII)
#: Character classes: symbol, members.
CLASSES = {"a": "abcdef", "l": "ghijklmnopqrstuvwxyz", "A": "ABCDEF", "U": "GHIJKLMNOPQRSTUVWXYZ", "d": string.digits, "-": "-_", "+": "+/", "=": "="}
CLASS_OF = {c: k for k, members in CLASSES.items() for c in members}
BITS = {k: math.log2(len(v)) for k, v in CLASSES.items()}
TO_CLASS = str.maketrans(CLASS_OF)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """start, kind's place in KINDS, end of what the base patterns find."""
    out = [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)] if "AKIA" in text else []
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    if KEYS.search(text):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= ASSIGN_VALUE]
    return sorted(out)


def known_formats(n: int = 60, seed: int = 11) -> list[str]:
    """Random credentials in formats that providers have published."""
    rng = random.Random(seed)
    pick = lambda alphabet, k: "".join(rng.choices(alphabet, k=k))
    lower, upper, letters = string.ascii_lowercase, string.ascii_uppercase, string.ascii_letters
    out = []
    for _ in range(n):
        out += [
            "AKIA" + pick(upper + string.digits, 16),
            "ghp_" + pick(letters + string.digits, 36),
            "glpat-" + pick(letters + string.digits + "-_", 20),
            "sk_live_" + pick(letters + string.digits, 24),
            pick("abcdef" + string.digits, rng.choice([32, 40, 64])),
            pick(letters + string.digits + "+/", 40),
            pick(lower + string.digits, 24),
        ]
    return out


@dataclass
class Automaton:
    """States with, for each class, the next state and its log2 probability; log2 probability of an end."""

    steps: list[dict[str, tuple[int, float]]]
    ends: list[float]
    floor: float = -12.0

    def bits(self, value: str) -> float:
        """Log2 likelihood of the value's characters."""
        state, total = 0, 0.0
        for c in value.translate(TO_CLASS):
            step = self.steps[state].get(c)
            if step is None:
                total += self.floor - BITS[c]
                state = 0
            else:
                state = step[0]
                total += step[1] - BITS[c]
        return total + self.ends[state]


def infer(strings: list[str], alpha: float = 0.05, least: int = 12) -> Automaton:
    """Merge the compatible states of the strings' prefix tree (a red-blue order, Hoeffding bounds)."""
    passed, ended = [0], [0]
    child: list[dict[str, int]] = [{}]
    count: list[dict[str, int]] = [{}]
    for s in strings:
        at = 0
        for c in s.translate(TO_CLASS):
            passed[at] += 1
            count[at][c] = count[at].get(c, 0) + 1
            if c not in child[at]:
                child[at][c] = len(child)
                for grow, new in ((passed, 0), (ended, 0), (child, {}), (count, {})):
                    grow.append(new)
            at = child[at][c]
        passed[at] += 1
        ended[at] += 1
    width = math.sqrt(0.5 * math.log(2 / alpha))

    def differ(f1: int, n1: int, f2: int, n2: int) -> bool:
        return bool(n1 and n2) and abs(f1 / n1 - f2 / n2) > width * (n1**-0.5 + n2**-0.5)

    def compatible(a: int, b: int) -> bool:
        todo = [(a, b)]
        while todo:
            p, q = todo.pop()
            if passed[p] < least or passed[q] < least:
                continue
            if differ(ended[p], passed[p], ended[q], passed[q]) or any(differ(count[p].get(c, 0), passed[p], count[q].get(c, 0), passed[q]) for c in count[p].keys() | count[q].keys()):
                return False
            todo += [(child[p][c], child[q][c]) for c in child[p].keys() & child[q].keys()]
        return True

    def fold(a: int, b: int) -> None:
        """b is the root of a tree that nothing else refers to any more."""
        todo = [(a, b)]
        while todo:
            p, q = todo.pop()
            passed[p] += passed[q]
            ended[p] += ended[q]
            for c, n in count[q].items():
                count[p][c] = count[p].get(c, 0) + n
            for c, t in child[q].items():
                if c in child[p]:
                    todo.append((child[p][c], t))
                else:
                    child[p][c] = t

    red, k = [0], 0
    while k < len(red):
        r = red[k]
        for c in sorted(child[r]):
            blue = child[r][c]
            if blue in red:
                continue
            home = next((x for x in red if compatible(x, blue)), None)
            if home is None:
                red.append(blue)
            else:
                child[r][c] = home
                fold(home, blue)
        k += 1
        if k == len(red):  # folding may have given earlier red states new branches
            open_ = [x for x in red if any(t not in red for t in child[x].values())]
            if open_:
                red.remove(open_[0])
                red.append(open_[0])
                k = len(red) - 1
    number = {s: i for i, s in enumerate(sorted(red))}
    steps, ends = [], []
    for s in sorted(red):
        total = passed[s] + 0.5 * (len(CLASSES) + 1)
        steps.append({c: (number[t], math.log2((count[s].get(c, 0) + 0.5) / total)) for c, t in child[s].items()})
        ends.append(math.log2((ended[s] + 0.5) / total))
    return Automaton(steps, ends)


@dataclass
class Grammars:
    secret: Automaton
    plain: Automaton
    margin: float

    def score(self, value: str) -> float:
        """Bits a character by which the credentials' grammar explains the value better."""
        return (self.secret.bits(value) - self.plain.bits(value)) / len(value)


def learn(values: list[str], words: list[str]) -> Grammars:
    """Grammars of labelled credentials and of ordinary words; the margin lets no more than one in a thousand ordinary words pass.

    The words may hold credentials that no pattern covers. Those too short for a candidate
    tell the language first; of the others, what the credentials' grammar prefers to it as
    clearly as it does nearly all credentials is no ordinary word.
    """
    secret = infer(sorted(values))
    first = Grammars(secret, infer(sorted(w for w in words if len(w) < CANDIDATE_LEAST) or ["ordinary", "language"]), 0.0)
    limit = max(LEAST_MARGIN, sorted(map(first.score, values))[len(values) // 100])
    plain = [w for w in words if len(w) < CANDIDATE_LEAST or first.score(w) < limit]
    both = Grammars(secret, infer(sorted(plain) or ["ordinary", "language"]), 0.0)
    long = sorted(both.score(w) for w in plain if len(w) >= 12)
    both.margin = max(LEAST_MARGIN, long[math.ceil(0.999 * len(long)) - 1] + 0.05) if long else LEAST_MARGIN
    return both


def fit_grammars(docs: DataFrame, labels: DataFrame, sample: int = 2048, most: int = 20_000, credentials: Sequence[str] = ()) -> Grammars:
    """From at most `sample` labelled rows: at most `most` of their credentials and of their other words, the first by hash.

    `credentials` adds known ones of further formats.
    """
    some = labelled_ids(labels, ["quality"], sample).select("doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for b in slices(batches, "text"):
            values, words = set(), set()
            for text in str_texts(b, "text"):
                own = {ASSIGN.match(text[s:e])[2] if kind == 0 else text[s:e] for s, kind, e in base_spans(text)}
                values |= own
                words.update(w for w in PIECES.findall(text) if not any(w in v or v in w for v in own))
            words -= values
            yield pa.RecordBatch.from_arrays([pa.array([*values, *words]), pa.array([True] * len(values) + [False] * len(words))], names=["value", "secret"])

    rows = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id", "left_semi").select("text").mapInArrow(run, "value string, secret boolean")
    told = rows.groupBy("value").agg(F.max("secret").alias("secret"))
    first = lambda which: told.where(which).orderBy(F.xxhash64("value"), "value").limit(most)
    found = first(F.col("secret")).unionByName(first(~F.col("secret"))).collect()
    words = [r.value for r in found if not r.secret] or ["ordinary", "language"]
    values = ["".join(c for c in r.value if c in CLASS_OF) for r in found if r.secret]
    more = ["".join(c for c in v if c in CLASS_OF) for v in credentials]
    return learn([v for v in values + more if v] + known_formats(), words)


def find_secrets(text: str, grammars: Grammars) -> list[tuple[int, int, int]]:
    """Base spans and the candidates beside them that the grammars tell apart, sorted."""
    spans = base_spans(text)
    starts = [a for a, _, _ in spans]
    reach = list(accumulate((z for _, _, z in spans), max))  # the furthest end of the first spans
    extra = []
    for m in CANDIDATE.finditer(text):
        s, e = m.span()
        before = bisect_left(starts, e)
        if before and reach[before - 1] > s:
            continue
        if grammars.score(m[0]) > grammars.margin:
            extra.append((s, 3, e))
    return sorted(spans + extra)


def scan(docs: DataFrame, labels: DataFrame, grammars: Grammars | None = None) -> DataFrame:
    """doc_id, counts by kind, SHA-256 of the base spans, and all spans of every row."""
    grammars = grammars or fit_grammars(docs, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        told = lambda spans: ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)
        for b in slices(batches, "text"):
            found = [find_secrets(t, grammars) for t in str_texts(b, "text")]
            counts = [pa.array([sum(x[1] == k for x in f) for f in found], pa.int64()) for k in range(4)]
            base = [hashlib.sha256(told([x for x in f if x[1] < 3]).encode()).hexdigest() for f in found]
            yield pa.RecordBatch.from_arrays([b["doc_id"], *counts, pa.array(base), pa.array([told(f) for f in found])], names=["doc_id", "n_assign", "n_access", "n_hex", "n_format", "base_sha256", "spans"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_assign long, n_access long, n_hex long, n_format long, base_sha256 string, spans string")


def redact(docs: DataFrame, labels: DataFrame, grammars: Grammars | None = None, mask: str = "[SECRET]") -> DataFrame:
    """All rows and columns, each secret replaced by the mask and n_chars brought up to date."""
    grammars = grammars or fit_grammars(docs, labels)

    def clean(text: str) -> str:
        out, at = [], 0
        for s, _, e in find_secrets(text, grammars):
            if s >= at:
                out += [text[at:s], mask]
            at = max(at, e)
        return "".join([*out, text[at:]]) if at else text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for b in slices(batches, "text"):
            texts = [None if t is None else clean(t) for t in b["text"].to_pylist()]
            column = b.schema.get_field_index("text")
            yield b.set_column(column, b.schema.field(column), pa.array(texts, b.schema.field(column).type))

    out = docs.mapInArrow(run, docs.schema)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(docs.columns)
