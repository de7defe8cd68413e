"""Chunked (tile-form) arrays: one row a chunk, its cells in one payload.

A chunk has its number, its corner `origin`, its `shape` (with the halo, if any), the shape it has
without one (`own`), its bounds lo0, hi0, ... as plain columns, by which scans of stored
chunks are pruned, and the payload, in which absent cells are null.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from ..functions.aggs import FIVE, AggSpec, StrategyNotSupported, block_schema, need_mergeable
from ..model import Slab, View, div
from ..plans.measures import chunk_id
from ..plans.partition import idiv
from .blocks import PORTION, batch, numbers, reduced


def chunk_count(slab: Slab, chunk: Sequence[int]) -> int:
    """How many chunks a slab is cut into."""
    return int(np.prod([-(-n // c) for n, c in zip(slab.extent, chunk, strict=True)]))


def to_tiles(view: View, chunk: Sequence[int], value: str = "c", order: str = "C", halo: Sequence[int] | None = None) -> DataFrame:
    """The chunks of a view, payloads row- or column-major. With a halo, cells near a chunk's far ends are stored in it too.

    One shuffle of the cells; a chunk is put together by addresses, in time linear in its cells.
    """
    v = view.cut()
    rank, dims, lo, extent = v.rank, v.dims, v.slab.lo, v.slab.extent
    chunk, halo = tuple(chunk), tuple(halo or (0,) * rank)
    rows = v.df.select(*dims, F.col(value).alias("_v")).where(F.col("_v").isNotNull())
    for k, (d, l, c, h) in enumerate(zip(dims, lo, chunk, halo, strict=True)):
        at = F.col(d) - l
        home = div(at, c)
        rows = rows.withColumn(f"_t{k}", F.explode(F.sequence(div(F.greatest(F.lit(0).cast("long"), at - h), c), home)) if h else home)
    counts = [-(-n // c) for n, c in zip(extent, chunk, strict=True)]
    whole = isinstance(rows.schema["_v"].dataType, IntegralType)
    number = "long" if whole else "double"

    def build(t: pa.Table) -> pa.Table:
        place = [t[f"_t{k}"][0].as_py() for k in range(rank)]
        origin = [l + p * c for l, p, c in zip(lo, place, chunk, strict=True)]
        own = [min(c, l + n - o) for c, l, n, o in zip(chunk, lo, extent, origin, strict=True)]
        shape = [min(c + h, l + n - o) for c, h, l, n, o in zip(chunk, halo, lo, extent, origin, strict=True)]
        at = np.ravel_multi_index([t[d].to_numpy() - o for d, o in zip(dims, origin, strict=True)], shape, order=order)
        cells = np.zeros(int(np.prod(shape)), np.int64 if whole else np.float64)
        absent = np.ones(len(cells), bool)
        cells[at], absent[at] = numbers(t["_v"]), False
        payload = pa.ListArray.from_arrays(pa.array([0, len(cells)], pa.int32()), pa.array(cells, mask=absent))
        number_ = int(np.ravel_multi_index(place, counts))
        ends = [o + n - 1 for o, n in zip(origin, shape, strict=True)]
        bounds = {f"{x}{k}": pa.array([y[k]], pa.int64()) for k in range(rank) for x, y in (("lo", origin), ("hi", ends))}
        return pa.table({"tile_id": pa.array([number_], pa.int64())} | bounds | {"origin": pa.array([origin], pa.list_(pa.int64())), "shape": pa.array([shape], pa.list_(pa.int32())), "own": pa.array([own], pa.list_(pa.int32())), "payload": payload})

    bounds = ", ".join(f"lo{k} long, hi{k} long" for k in range(rank))
    schema = f"tile_id long, {bounds}, origin array<long>, shape array<int>, own array<int>, payload array<{number}>"
    return rows.groupBy(*[f"_t{k}" for k in range(rank)]).applyInArrow(build, schema)


def blocks(b: pa.RecordBatch, slab: Slab | None = None) -> Iterator[tuple[list[int], np.ndarray, np.ndarray]]:
    """Corner, cells and presence of each chunk of a batch, row-major; cells outside the slab count as absent."""
    for origin, shape, payload in zip(b["origin"].to_pylist(), b["shape"].to_pylist(), b["payload"], strict=True):
        values = payload.values
        there = np.asarray(values.is_valid()).reshape(shape)
        cells = numbers(values.fill_null(0)).reshape(shape)
        if slab is not None:
            for k, (o, n, l, h) in enumerate(zip(origin, shape, slab.lo, slab.hi, strict=True)):
                if o < l or o + n - 1 > h:
                    at = np.arange(o, o + n)
                    inside = ((at >= l) & (at <= h)).reshape([-1 if i == k else 1 for i in range(len(shape))])
                    there = there & inside
        yield origin, cells, there


def to_cells(tiles: DataFrame, dims: Sequence[str], value: str = "c", order: str = "C") -> DataFrame:
    """Back to one row a cell; absent cells stay absent."""
    df = tiles.select("origin", "shape", F.posexplode("payload").alias("_p", value)).where(F.col(value).isNotNull())
    rest = F.col("_p").cast("long")
    for k in range(len(dims)) if order == "F" else reversed(range(len(dims))):
        n = F.get("shape", k).cast("long")
        df = df.withColumn(dims[k], F.get("origin", k) + rest % n)
        rest = idiv(rest, n)
    return df.select(*dims, value)


def chunks_for(tiles: DataFrame, slab: Slab) -> DataFrame:
    """The chunks that meet a slab: ranges on their bounds, which reach the scan."""
    for k, (l, h) in enumerate(zip(slab.lo, slab.hi, strict=True)):
        tiles = tiles.where((F.col(f"lo{k}") <= h) & (F.col(f"hi{k}") >= l))
    return tiles


def _no_fine(strategy: str) -> None:
    if strategy == "fine":
        raise StrategyNotSupported("each worker would load every chunk: fine is not for chunked files")


def chunk_part(count: int, n: int, strategy: str = "coarse") -> Column:
    """The part of a chunk: contiguous runs of chunks, or chunks in turn."""
    _no_fine(strategy)
    return idiv(F.col("tile_id") * n, count) if strategy == "coarse" else F.col("tile_id") % n


def assign_chunks(tiles: DataFrame, count: int, n: int, strategy: str = "coarse") -> DataFrame:
    """Adds `part`. Splitting every tile is refused."""
    return tiles.withColumn("part", chunk_part(count, n, strategy))


def batches(tiles: DataFrame, buffer_cells: int, chunk_cells: int, count: int, n: int, strategy: str = "coarse") -> DataFrame:
    """part, tile_id and the number of the buffer load that brings the chunk; by arithmetic, so that no part is one task."""
    per = max(1, buffer_cells // chunk_cells)
    part = chunk_part(count, n, strategy)
    first = idiv(part * count + (n - 1), n)
    row = F.col("tile_id") - first if strategy == "coarse" else idiv(F.col("tile_id"), n)
    return tiles.select(part.alias("part"), "tile_id", idiv(row, per).alias("batch"))


def chunked_grid_agg(tiles: DataFrame, slab: Slab, size: Sequence[int], aggs: Sequence[AggSpec] = FIVE, *, count: int | None = None, n: int | None = None, strategy: str = "coarse", buffer_cells: int = PORTION) -> DataFrame:
    """g0.. and the aggregates: each chunk is loaded once and all its cells are used; only partial rows move.

    Chunks are taken `buffer_cells` at a time, and the boxes that chunks of one load share are merged
    before anything moves. With `n`, chunks are placed on parts first; without, the file's own splits serve.
    """
    _no_fine(strategy)
    need_mergeable(tuple(aggs), "a chunk-based grid")
    parts = block_schema(tuple(aggs), tiles.schema["payload"].dataType.elementType, "a chunk-based grid")
    names, kinds, types = zip(*parts, strict=True)
    rank = len(slab.lo)
    lo, size, extent = slab.lo, tuple(size), slab.extent
    keys = [f"g{k}" for k in range(rank)]
    spans = [-(-e // g) for e, g in zip(extent, size, strict=True)]

    def merged(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        at, cells = (np.concatenate(x) for x in zip(*held, strict=True))
        order = np.argsort(at, kind="stable")
        at, cells = at[order], cells[order]
        starts = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if len(at) else np.empty(0, int)
        ids = np.unravel_index(at[starts], spans)
        made = reduced(cells, starts, kinds) if len(at) else [np.empty(0)] * len(kinds)
        return batch([*ids, *made], [*keys, *names], ["long"] * rank + list(types))

    def partials(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, loaded = [], 0
        for b in rows:
            for origin, cells, there in blocks(b, slab):
                boxes = [np.clip((np.arange(o, o + c) - l) // g, 0, m - 1) for o, c, l, g, m in zip(origin, cells.shape, lo, size, spans, strict=True)]
                at = np.zeros(cells.shape, np.int64)
                for k, (box, m) in enumerate(zip(boxes, spans, strict=True)):
                    at = at * m + box.reshape([-1 if i == k else 1 for i in range(rank)])
                held.append((at[there], cells[there]))
                loaded += cells.size
                if loaded >= buffer_cells:
                    yield merged(held)
                    held, loaded = [], 0
        if held:
            yield merged(held)

    rows = chunks_for(tiles, slab)
    if n is not None:
        rows = assign_chunks(rows, count or 1, n, strategy)
        rows = rows.repartitionById(n, F.col("part").cast("int"))
    schema = ", ".join([*(f"{k} long" for k in keys), *(f"{x} {t}" for x, t in zip(names, types, strict=True))])
    local = rows.select("origin", "shape", "payload").mapInArrow(partials, schema)
    return local.groupBy(*keys).agg(*[c for a in aggs for c in a.merge()]).select(*keys, *[a.finish() for a in aggs])


def shuffled_chunks(tiles: DataFrame, n: int) -> DataFrame:
    """Chunks in an order that hashing decides, as a store without positional order keeps them."""
    return tiles.withColumn("part", F.pmod(F.xxhash64("tile_id"), F.lit(n)).cast("long"))


__all__ = ["assign_chunks", "batches", "blocks", "chunk_count", "chunk_id", "chunked_grid_agg", "chunks_for", "shuffled_chunks", "to_cells", "to_tiles"]
