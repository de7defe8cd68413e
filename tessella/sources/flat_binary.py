"""A flat row-major file of 64-bit floats as a Spark data source.

Ranges on the first coordinate reach the reader, which then touches only those bytes; each
input partition is a contiguous range. Options: path, shape (comma-separated), order (C or F), parts.
The path must be readable on every executor.
"""

from __future__ import annotations

import os
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.types import StructType


class _Rows(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        super().__init__((first, last))
        self.first, self.last = first, last


class SlabReader(DataSourceReader):
    """The interface for other array files: rows(first, last) of the leading axis."""

    def __init__(self, options: dict[str, str]) -> None:
        self.path = options["path"]
        self.shape = tuple(int(x) for x in options["shape"].split(","))
        self.order = options.get("order", "C")
        self.parts = int(options.get("parts", "8"))
        self.low, self.high = 0, self.shape[0] - 1

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            on_x = getattr(f, "attribute", None) == ("x0",)
            if on_x and isinstance(f, GreaterThanOrEqual | GreaterThan):
                self.low = max(self.low, f.value + isinstance(f, GreaterThan))
            elif on_x and isinstance(f, LessThanOrEqual | LessThan):
                self.high = min(self.high, f.value - isinstance(f, LessThan))
            elif on_x and isinstance(f, EqualTo):
                self.low, self.high = max(self.low, f.value), min(self.high, f.value)
            else:
                yield f

    def partitions(self) -> Sequence[InputPartition]:
        rows = max(0, self.high - self.low + 1)
        n = max(1, min(self.parts, rows))
        cuts = [self.low + rows * k // n for k in range(n + 1)]
        return [_Rows(a, b - 1) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        first, last = partition.first, partition.last
        if last < first:
            return
        cells = int(np.prod(self.shape[1:]))
        if self.order == "C":
            block = np.fromfile(self.path, "<f8", (last - first + 1) * cells, offset=first * cells * 8).reshape(-1, *self.shape[1:])
        else:
            block = np.memmap(self.path, "<f8", "r", shape=self.shape, order="F")[first : last + 1]
        at = np.indices(block.shape).reshape(len(self.shape), -1)
        at[0] += first
        yield pa.RecordBatch.from_arrays([*(pa.array(a.astype(np.int64)) for a in at), pa.array(np.ascontiguousarray(block).ravel())], names=[*(f"x{k}" for k in range(len(self.shape))), "v"])


class FlatBinary(DataSource):
    @classmethod
    def name(cls) -> str:
        return "flat_binary"

    def schema(self) -> str:
        rank = len(self.options["shape"].split(","))
        return ", ".join([*(f"x{k} long" for k in range(rank)), "v double"])

    def reader(self, schema: StructType) -> SlabReader:
        return SlabReader(dict(self.options))


def write(path: str, array: np.ndarray, order: str = "C") -> None:
    with open(path, "wb") as f:
        f.write(np.asarray(array, "<f8").tobytes(order))
        f.flush()
        os.fsync(f.fileno())
