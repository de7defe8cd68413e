"""What the methods are compared with: loading an array into a store before it can be queried."""

from __future__ import annotations

import time
from collections.abc import Sequence

from pyspark.sql import DataFrame

from .functions.aggs import AggSpec
from .model import View
from .operators.chunked import chunked_grid_agg
from .operators.grid import grid_agg
from .sources.tile_files import read_tiles, write_tiles
from .store import fresh_path


def ingest(view: View, chunk: Sequence[int], value: str = "c") -> DataFrame:
    """The load path of a store: cells as CSV text, a one-dimensional table from it, then chunks of the array."""
    spark = view.df.sparkSession
    text, flat, tiles = (fresh_path(spark, name) for name in ("csv", "flat", "tiles"))
    rows = view.cut().df.select(*view.dims, value)
    rows.write.csv(text)
    spark.read.schema(rows.schema).csv(text).write.parquet(flat)
    write_tiles(View(spark.read.parquet(flat), view.dims, view.slab), chunk, tiles, value)
    return read_tiles(spark, tiles)


def load_first(view: View, chunk: Sequence[int], size: Sequence[int], aggs: Sequence[AggSpec], value: str = "c") -> DataFrame:
    """Grid aggregation that has to ingest the array first."""
    return chunked_grid_agg(ingest(view, chunk, value), view.slab, size, aggs)


def ingest_ratio(view: View, chunk: Sequence[int], size: Sequence[int], aggs: Sequence[AggSpec], value: str = "c") -> tuple[float, float, float]:
    """Seconds of the ingestion, seconds of the query over the files as they are, and their ratio."""
    t = time.perf_counter()
    ingest(view, chunk, value)
    loading = time.perf_counter() - t
    t = time.perf_counter()
    grid_agg(view, size, aggs, value).write.format("noop").mode("overwrite").save()
    query = time.perf_counter() - t
    return loading, query, loading / query
