"""Helpers shared by the text operators."""

from __future__ import annotations

import ctypes
import gc
import sys
import types
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..store import materialise, release, shared_dir

__all__ = ["WordHasher", "byte_texts", "digest", "forget", "labelled_ids", "materialise", "partitions", "release", "shared_dir", "slices", "str_texts", "table", "unused", "worker_cache"]

#: Bytes of text that a Python worker handles at once.
SLICE_BYTES = 4 << 20


def unused(df: DataFrame, *names: str) -> list[str]:
    """Names like these that no column of df has, whatever the case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        i = 0
        while (name := f"_{n}{i or ''}").lower() in taken:
            i += 1
        taken.add(name.lower())
        out.append(name)
    return out


def _held() -> dict:
    """What the Python worker keeps between tasks; functions sent by value have no lasting globals."""
    return sys.modules.setdefault("tessella_worker_cache", types.ModuleType("tessella_worker_cache")).__dict__.setdefault("held", {})


def forget(but: Any = None) -> None:
    """Drop what this worker keeps for other work, and give the memory back: a worker serves one stage after the other, and a tokenizer with its words would stay through all of them."""
    held = _held()
    others = [k for k in held if k != but]
    for k in others:
        del held[k]
    if others:
        gc.collect()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim:
            trim(0)


def worker_cache(key: Any, make: Callable[[], Any]) -> Any:
    """What `make` returns, kept until this worker asks for another key or forgets it."""
    forget(key)
    held = _held()
    if key not in held:
        held[key] = make()
    return held[key]


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of about `limit` bytes of `column`, one row at least."""
    for batch in batches:
        n, at = batch.num_rows, 0
        if not n:
            continue
        sizes = pa.compute.fill_null(pa.compute.binary_length(batch[column]), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(sizes, dtype=np.int64)
        while at < n:
            base = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, base + limit, side="right")))
            yield batch.slice(at, to - at)
            at = to


def byte_texts(batch: pa.RecordBatch, column: str) -> list[bytes]:
    """The column as UTF-8 bytes, null as empty."""
    return [x or b"" for x in batch[column].cast(pa.binary()).to_pylist()]


def str_texts(batch: pa.RecordBatch, column: str) -> list[str]:
    return [x or "" for x in batch[column].to_pylist()]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def digest(text: Column) -> tuple[Column, Column]:
    """128 bits of a text in two longs; a null text has null digests' fixed seeds."""
    return F.xxhash64(text), F.xxhash64(F.lit(1), text)


def labelled_ids(labels: DataFrame, columns: list[str], cap: int) -> DataFrame:
    """At most `cap` labelled ids, the first by hash: a bounded sample that does not depend on row order."""
    rows = labels.select("doc_id", *columns).dropna().groupBy("doc_id").agg(*[F.max(c).alias(c) for c in columns])
    return rows.orderBy(F.xxhash64("doc_id"), "doc_id").limit(cap)


class WordHasher:
    """64-bit hashes of runs of consecutive words, by prefix sums of a polynomial over bytes, then mixed."""

    ROOT = 0x9E3779B97F4A7C15 | 1

    def __init__(self) -> None:
        self.power = np.ones(1, np.uint64)
        self.inverse = np.ones(1, np.uint64)

    def _tables(self, n: int) -> None:
        if len(self.power) < n:
            n = 1 << (n - 1).bit_length()
            for name, r in (("power", self.ROOT), ("inverse", pow(self.ROOT, -1, 1 << 64))):
                out = np.full(n, r, np.uint64)
                out[0] = 1
                setattr(self, name, np.multiply.accumulate(out))

    @staticmethod
    def mix(h: np.ndarray) -> np.ndarray:
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
        return h ^ (h >> np.uint64(32))

    def runs(self, words: list[bytes], width: int, block: int = 1 << 17) -> np.ndarray:
        """Hash of each `width` consecutive words; of the whole sequence where there are fewer; none for no words."""
        n = len(words)
        if not n:
            return np.empty(0, np.uint64)
        if n <= width:
            return self._block(words, n)
        if n <= block:
            return self._block(words, width)
        return np.concatenate([self._block(words[i : i + block + width - 1], width) for i in range(0, n - width + 1, block)])

    def _block(self, words: list[bytes], width: int) -> np.ndarray:
        data = np.frombuffer(b" ".join(words) + b" ", np.uint8)
        self._tables(len(data))
        sums = np.empty(len(data) + 1, np.uint64)
        sums[0] = 0
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * self.power[: len(data)], out=sums[1:])
        ends = np.flatnonzero(data == 32)
        starts = np.empty_like(ends)
        starts[0] = 0
        starts[1:] = ends[:-1] + 1
        count = len(words) - width + 1
        a, b = starts[:count], ends[width - 1 :]
        return self.mix((sums[b] - sums[a]) * self.inverse[a] + (b - a).astype(np.uint64))
