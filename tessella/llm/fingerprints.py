"""Document fingerprints: bottom-k sketches of shingle hashes.

A sketch holds the k least distinct hashes of a text's five-word shingles (the whole
sequence where there are fewer words). Sketches of parts merge into the sketch of
the whole; they estimate resemblance, containment and the number of distinct
shingles, exactly while there are at most k.

Null and empty texts have an empty sketch, which is like another empty one only.
Rows without an id come before all others; rows of equal id are ordered by text.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHasher, partitions, slices, str_texts, worker_cache

SKETCH = 128
SHINGLE = 5
#: Bits of a hash that a sketch keeps.
BITS = 48


def sketch(text: bytes, hasher: WordHasher, k: int = SKETCH) -> np.ndarray:
    return np.unique(hasher.runs(text.split(), SHINGLE) >> np.uint64(64 - BITS))[:k]


def merge(*sketches: np.ndarray, k: int = SKETCH) -> np.ndarray:
    return np.unique(np.concatenate(sketches))[:k]


def distinct_count(s: np.ndarray, k: int = SKETCH) -> float:
    """Estimated number of distinct shingles; exact below k."""
    return float(len(s)) if len(s) < k else (k - 1) / ((float(s[k - 1]) + 1) / 2**BITS)


def resemblance(a: np.ndarray, b: np.ndarray, k: int = SKETCH) -> float:
    """Estimated Jaccard similarity of the shingle sets."""
    both = np.sort(np.concatenate([a, b]))
    if not len(both):
        return 1.0
    same = np.zeros(len(both), bool)
    same[1:] = both[1:] == both[:-1]
    places = np.cumsum(~same)
    size = min(k, int(places[-1]))
    return float((same & (places <= size)).sum() / size)


def containment(a: np.ndarray, b: np.ndarray, k: int = SKETCH) -> float:
    """Estimated share of a's shingles that b has."""
    if not len(a):
        return 1.0
    common = resemblance(a, b, k) * distinct_count(merge(a, b, k=k), k)
    return min(1.0, common / distinct_count(a, k))


def dump(s: np.ndarray) -> str:
    """The sketch as base64 of big-endian 48-bit numbers, ascending."""
    return base64.b64encode(s.astype(">u8").view(np.uint8).reshape(-1, 8)[:, 2:].tobytes()).decode()


def load(text: str) -> np.ndarray:
    raw = np.frombuffer(base64.b64decode(text), np.uint8).reshape(-1, 6)
    return np.concatenate([np.zeros((len(raw), 2), np.uint8), raw], axis=1).view(">u8").ravel().astype(np.uint64)


def sketches(docs: DataFrame, keep: list[str], k: int = SKETCH) -> DataFrame:
    """The columns of `keep` and the fingerprint of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = worker_cache("hasher", WordHasher)
        for b in slices(batches, "text"):
            prints = [dump(sketch(t.encode(), hasher, k)) for t in str_texts(b, "text")]
            yield pa.RecordBatch.from_arrays([*(b[c] for c in keep), pa.array(prints, pa.string())], names=[*keep, "fingerprint"])

    kinds = "".join(f"`{c}` {docs.schema[c].dataType.simpleString()}, " for c in keep)
    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(run, f"{kinds}fingerprint string")


def merged(prints: DataFrame, by: str, k: int = SKETCH) -> DataFrame:
    """One fingerprint for each value of `by`: each partition merges what it holds, then the parts are merged."""

    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict = {}
        for b in batches:
            for key, text in zip(b[by].to_pylist(), b["fingerprint"].to_pylist(), strict=True):
                new = load(text)
                held[key] = merge(held[key], new, k=k) if key in held else new
                if len(held) > 10_000:
                    yield rows(held)
                    held = {}
        yield rows(held)

    kind = prints.schema[by].dataType
    names = [by, "fingerprint"]
    arrow = pa.int64() if kind.simpleString() == "bigint" else pa.string()
    rows = lambda held: pa.RecordBatch.from_arrays([pa.array(list(held), arrow), pa.array(map(dump, held.values()), pa.string())], names=names)

    def whole(t: pa.Table) -> pa.Table:
        out = np.empty(0, np.uint64)
        for text in t["fingerprint"].to_pylist():
            out = merge(out, load(text), k=k)
        return pa.table([t[by].slice(0, 1), pa.array([dump(out)], pa.string())], names=names)

    schema = f"`{by}` {kind.simpleString()}, fingerprint string"
    return prints.select(by, "fingerprint").mapInArrow(parts, schema).groupBy(by).applyInArrow(whole, schema)


def in_order(docs: DataFrame, n: int | None = None) -> DataFrame:
    """id, text and `after` (whether a row only follows the partition's last), dealt and sorted by id.

    The limits between partitions are ids of the data; the rows of a limit also go to the
    partition before, so that each row finds the next one beside it. The first id
    follows the last.
    """
    spark = docs.sparkSession
    n = n or partitions(spark)
    rows = docs.select("doc_id", "text", F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("_key"))
    found = rows.agg(F.min("_key").alias("low"), F.percentile_approx("_key", [i / n for i in range(1, n)] or [0.5], 10_000).alias("cuts")).first()
    limits = np.unique(np.array([found.low, *found.cuts] if found.low is not None else [0], np.int64))

    def homes(keys: pd.Series) -> pd.Series:
        """The partition of each key, and -1 - p for each p that it only follows."""
        k = keys.to_numpy(np.int64)
        home = np.searchsorted(limits, k, side="right") - 1
        first = limits[home] == k
        before = np.where(home == 0, len(limits) - 1, home - 1)
        return pd.Series([[h, -1 - p] if f else [h] for h, p, f in zip(home.tolist(), before.tolist(), first.tolist(), strict=True)])

    homes.__annotations__ = {"keys": pd.Series, "return": pd.Series}
    dealt = rows.withColumn("_home", F.explode(F.pandas_udf(homes, "array<int>")("_key"))).withColumn("after", F.col("_home") < 0)
    part = F.when(F.col("after"), -1 - F.col("_home")).otherwise(F.col("_home"))
    return dealt.repartitionById(len(limits), part).sortWithinPartitions("after", "_key", "text").select("doc_id", "text", "after")


def fingerprint_pairs(docs: DataFrame, k: int = SKETCH) -> DataFrame:
    """Each row's fingerprint, that of its edited text, and their likeness; its likeness to the next row's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = worker_cache("hasher", WordHasher)
        last: tuple | None = None
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        for b in slices(batches, "text"):
            out = []
            for doc, text, after in zip(b["doc_id"].to_pylist(), str_texts(b, "text"), b["after"].to_pylist(), strict=True):
                if after and last is None:
                    continue
                own = sketch(text.encode(), hasher, k)
                if last is not None:
                    key, before, mark = last
                    half = len(before) // 2
                    edited = (before[: len(before) - half] + text[:half]).encode()
                    other = sketch(edited, hasher, k)
                    out.append((key, len(before), hashlib.sha256(edited).hexdigest(), dump(mark), dump(other), resemblance(mark, other, k), resemblance(mark, own, k)))
                last = None if after else (doc, text, own)
            if out:
                kinds = [b.schema.field("doc_id").type, pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    kind = docs.schema["doc_id"].dataType.simpleString()
    return in_order(docs).mapInArrow(run, f"doc_id {kind}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
