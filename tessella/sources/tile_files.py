"""Chunked arrays as files: tile-form Parquet, written once and compressed, in the order of the chunks.

Rows are dealt to files by ranges of chunk numbers and sorted, so a slab's chunks stand together
and the bounds in the file footers prune the others.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from ..model import View
from ..operators.chunked import to_tiles


def write_tiles(view: View, chunk: Sequence[int], path: str, value: str = "c", *, order: str = "C", halo: Sequence[int] | None = None, files: int = 8, compression: str = "zstd") -> None:
    tiles = to_tiles(view, chunk, value, order, halo)
    tiles.repartitionByRange(files, "tile_id").sortWithinPartitions("tile_id").write.mode("overwrite").option("compression", compression).parquet(path)


def read_tiles(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)
