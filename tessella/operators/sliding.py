"""Sliding aggregation: a box of fixed size, moved by a stride.

Methods: naive (each box loads its own cells); all_reuse (cells are streamed once, and each
updates the boxes that cover it); data_reuse (portions are loaded once, and the cells of each
box in it visited again); frame and prefix (as all_reuse, with a pass for each dimension or with
running sums inside a portion); halo (overlapping chunks, each on its own) and stitch (chunks
without overlap, joined with their neighbours at query time). Of all but naive, halo and
stitch only rows of boxes that several portions hold cells of move, to be merged; but of an array
whose cells come in no order the cells move, each to the regions whose boxes hold it.
Groups without a present cell have no row; sparse arrays need no filling.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import AggSpec, StrategyNotSupported, block_schema, need_mergeable
from ..model import Slab, View, div, spread
from . import chunked
from .blocks import Boxes, batch, numbers, portions

Sizes = int | Sequence[int]
#: Cells that a region of a scattered array should have, the fewest, and the most positions it may have.
REGION, FEWEST, WIDEST = 1 << 16, 64, 1 << 22


def anchor_counts(slab: Slab, size: Sequence[int], stride: Sequence[int], edge: str = "valid") -> tuple[int, ...]:
    """Boxes along each dimension."""
    return tuple(max(0, (n - (g if edge == "valid" else 1)) // s + 1) for n, g, s in zip(slab.extent, size, stride, strict=True))


def _naive(v: View, size: Sequence[int], stride: Sequence[int], edge: str, aggs: Sequence[AggSpec], value: str) -> DataFrame:
    """Boxes joined with cells: buckets of box size give an equality, bounds the rest."""
    counts = anchor_counts(v.slab, size, stride, edge)
    spark = v.df.sparkSession
    total = int(np.prod(counts))
    boxes = spark.range(total)
    step = total
    for k, (l, s, n) in enumerate(zip(v.slab.lo, stride, counts, strict=True)):
        step //= max(n, 1)
        boxes = boxes.withColumn(f"a{k}", div(F.col("id"), max(step, 1)) % max(n, 1) * s + l)
    boxes = boxes.drop("id")
    cells = v.df.where(F.col(value).isNotNull()).select(*v.dims, value)
    for k, (d, l, g) in enumerate(zip(v.dims, v.slab.lo, size, strict=True)):
        cells = cells.withColumn(f"b{k}", div(F.col(d) - l, g))
        boxes = boxes.withColumn(f"b{k}", F.explode(F.sequence(div(F.col(f"a{k}") - l, g), div(F.col(f"a{k}") - l + (g - 1), g))))
    joined = boxes.join(cells, [f"b{k}" for k in range(v.rank)])
    for k, (d, g) in enumerate(zip(v.dims, size, strict=True)):
        joined = joined.where(F.col(d).between(F.col(f"a{k}"), F.col(f"a{k}") + (g - 1)))
    keys = [f"a{k}" for k in range(v.rank)]
    return joined.groupBy(*keys).agg(*[a.whole(F.col(value)).alias(a.name) for a in aggs])


#: Method to kernel, for those that stream the cells as they are stored.
STREAMED = {"all_reuse": "update", "data_reuse": "visit", "frame": "frame", "prefix": "prefix"}


def boxes_of(slab: Slab, size: Sequence[int], stride: Sequence[int], edge: str) -> Boxes:
    return Boxes(slab.lo, size, stride, anchor_counts(slab, size, stride, edge), slab.hi)


def _two_kinds(rows: DataFrame, made: Callable[[bool], Callable], keys: Sequence[str], schema: str, aggs: Sequence[AggSpec]) -> DataFrame:
    """Boxes whose cells stand together are finished where they are; only those that portions share are shuffled and merged.

    The rows are read for each of the two kinds, which is far less than moving a row for every box.
    """
    alone = rows.mapInArrow(made(True), schema).select(*keys, *[a.finish() for a in aggs])
    return alone.unionByName(_merged(rows.mapInArrow(made(False), schema), keys, aggs))


def _merged(parts: DataFrame, keys: Sequence[str], aggs: Sequence[AggSpec]) -> DataFrame:
    return parts.groupBy(*keys).agg(*[c for a in aggs for c in a.merge()]).select(*keys, *[a.finish() for a in aggs])


def _streamed(v: View, boxes: Boxes, aggs: Sequence[AggSpec], value: str, method: str) -> DataFrame:
    """Portions of cells in the order in which they are stored; a cell stands in one row.

    Cells in no order go to regions, or, too thin for these, are read once and all boxes merged: other portions
    at a second read would give other boxes as whole.
    """
    parts = block_schema(tuple(aggs), v.df.schema[value].dataType, method)
    names, kinds, types = zip(*parts, strict=True)
    keys = [f"a{k}" for k in range(v.rank)]
    kernel = STREAMED[method]
    columns, out, kept = [*v.dims, value], [*keys, *names], ["long"] * v.rank + list(types)
    schema = ", ".join(f"{n} {t}" for n, t in zip(out, kept, strict=True))
    side = None if v.scattered is None else _regions(v.slab, boxes, v.scattered)
    if side is not None:
        return _by_region(v, boxes, value, kernel, side, kinds, out, kept, schema).select(*keys, *[a.finish() for a in aggs])

    def made(whole: bool | None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for at, values in portions(batches, columns):
                for rows in boxes.of_cells(at, values, kinds, kernel if whole else "frame", whole):
                    yield batch(rows, out, kept)

        return run

    if v.scattered is not None:
        return _merged(v.df.select(*columns).mapInArrow(made(None), schema), keys, aggs)
    return _two_kinds(v.df.select(*columns), made, keys, schema, aggs)


def _regions(slab: Slab, boxes: Boxes, cells: int) -> list[int] | None:
    """Sides of regions with enough cells at the mean density, or None if such regions, with what their boxes hold beyond them, were too wide."""
    share = min(1.0, cells / max(1, slab.cells))
    side = list(slab.extent)
    while np.prod([float(n) for n in side]) * share > REGION or np.prod([float(n + g - 1) for n, g in zip(side, boxes.size, strict=True)]) > WIDEST:
        k = max(range(len(side)), key=lambda i: side[i] / boxes.size[i])
        if side[k] < 2 * boxes.size[k]:
            break
        side[k] = -(-side[k] // 2)
    wide = np.prod([float(n + g - 1) for n, g in zip(side, boxes.size, strict=True)])
    thin = side != list(slab.extent) and np.prod([float(n) for n in side]) * share < FEWEST
    return None if thin or wide > WIDEST else side


def _by_region(v: View, boxes: Boxes, value: str, kernel: str, side: Sequence[int], kinds: Sequence[str], out: Sequence[str], kept: Sequence[str], schema: str) -> DataFrame:
    """Each cell goes to the regions in which boxes that hold it are anchored, so that these are whole there."""
    dims, homes, corner = v.dims, [f"t{k}" for k in range(v.rank)], v.slab.lo
    sent = v.df.where(F.col(value).isNotNull() & v.slab.predicate(dims)).select(*dims, value)
    for h, d, l, g, n in zip(homes, dims, corner, boxes.size, side, strict=True):
        far = F.col(d) - l
        sent = sent.withColumn(h, F.explode(F.sequence(div(F.greatest(F.lit(0).cast("long"), far - (g - 1)), n), div(far, n))))

    def run(t: pa.Table) -> pa.Table:
        lo = [t[h][0].as_py() * n + l for h, n, l in zip(homes, side, corner, strict=True)]
        rows = boxes.of_region([numbers(t[d]) for d in dims], numbers(t[value]), kinds, kernel, lo, side)
        return pa.Table.from_batches([batch(rows if rows is not None else [np.empty(0)] * len(out), out, kept)])

    return sent.groupBy(*homes).applyInArrow(run, schema)


def sliding_agg(view: View, size: Sizes, aggs: Sequence[AggSpec], value: str = "c", *, stride: Sizes = 1, method: str = "auto", edge: str = "valid", chunk: Sizes = 64, where: Column | None = None, slab: Slab | None = None) -> DataFrame:
    """One row for each box with a present cell: its anchor a0.. and the aggregates.

    `auto` takes naive for aggregates that do not merge, all_reuse for small boxes and frame for large ones.
    """
    v = view.cut(slab, where)
    size, stride, chunk = spread(size, v.rank), spread(stride, v.rank), spread(chunk, v.rank)
    if method == "auto":
        method = "naive" if not all(a.kinds for a in aggs) else "all_reuse" if np.prod(size) <= 64 else "frame"
    if method == "naive":
        return _naive(v, size, stride, edge, aggs, value)
    need_mergeable(tuple(aggs), method)
    if method == "prefix" and not all(a.invertible for a in aggs):
        raise StrategyNotSupported("prefix needs aggregates that can be subtracted")
    boxes = boxes_of(v.slab, size, stride, edge)
    if 0 in boxes.count:
        return _naive(v, size, stride, edge, aggs, value).where("false")
    if method in STREAMED:
        return _streamed(v, boxes, aggs, value, method)
    if method == "halo":
        return slide_halo(chunked.to_tiles(v, chunk, value, halo=[g - 1 for g in size]), boxes, aggs)
    if method == "stitch":
        return slide_stitch(chunked.to_tiles(v, chunk, value), chunk, v.slab, boxes, aggs)
    raise StrategyNotSupported(method)


def _tile_types(tiles: DataFrame, aggs: Sequence[AggSpec], method: str) -> list[tuple[str, str, str]]:
    return block_schema(tuple(aggs), tiles.schema["payload"].dataType.elementType, method)


def slide_tiles(tiles: DataFrame, boxes: Boxes, aggs: Sequence[AggSpec], slab: Slab | None = None, kernel: str = "update") -> DataFrame:
    """Sliding over stored chunks: each is loaded once, whatever the order, and updates the boxes it holds cells of."""
    parts = _tile_types(tiles, aggs, "all_reuse")
    names, kinds, types = zip(*parts, strict=True)
    rank = len(boxes.lo)
    keys = [f"a{k}" for k in range(rank)]
    out, kept = [*keys, *names], ["long"] * rank + list(types)

    def made(whole: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for origin, cells, there in chunked.blocks(b, slab):
                    rows = boxes.of_block(cells, there, origin, kinds, kernel if whole else "frame", whole=whole)
                    if rows is not None:
                        yield batch(rows, out, kept)

        return run

    schema = ", ".join(f"{n} {t}" for n, t in zip(out, kept, strict=True))
    rows = tiles if slab is None else chunked.chunks_for(tiles, slab)
    return _two_kinds(rows.select("origin", "shape", "payload"), made, keys, schema, aggs)


def slide_halo(tiles: DataFrame, boxes: Boxes, aggs: Sequence[AggSpec], slab: Slab | None = None) -> DataFrame:
    """Sliding over chunks stored with their halo: each chunk's boxes are whole, so nothing moves or merges."""
    parts = _tile_types(tiles, aggs, "halo")
    names, kinds, types = zip(*parts, strict=True)
    rank = len(boxes.lo)
    keys = [f"a{k}" for k in range(rank)]
    out, kept = [*keys, *names], ["long"] * rank + list(types)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = b["own"].to_pylist()
            for (origin, cells, there), reach in zip(chunked.blocks(b, slab), own, strict=True):
                rows = boxes.of_block(cells, there, origin, kinds, "visit", reach)
                if rows is not None:
                    yield batch(rows, out, kept)

    schema = ", ".join(f"{n} {t}" for n, t in zip(out, kept, strict=True))
    rows = tiles if slab is None else chunked.chunks_for(tiles, slab)
    local = rows.select("origin", "shape", "own", "payload").mapInArrow(run, schema)
    return local.select(*keys, *[a.finish() for a in aggs])


def slide_stitch(tiles: DataFrame, chunk: Sequence[int], stored: Slab, boxes: Boxes, aggs: Sequence[AggSpec], slab: Slab | None = None) -> DataFrame:
    """Sliding over chunks without overlap: each goes to the chunks before it whose boxes reach into it, which then see whole boxes.

    `stored` is the slab that was cut into chunks, `slab` the part of it that is asked for.
    """
    slab = slab or stored
    parts = _tile_types(tiles, aggs, "stitch")
    names, kinds, types = zip(*parts, strict=True)
    rank = len(boxes.lo)
    keys = [f"a{k}" for k in range(rank)]
    homes = [f"t{k}" for k in range(rank)]
    chunk, corner = tuple(chunk), stored.lo
    out, kept = [*keys, *names], ["long"] * rank + list(types)
    sent = chunked.chunks_for(tiles, slab).select("origin", "shape", "payload")
    for k, (c, g) in enumerate(zip(chunk, boxes.size, strict=True)):
        place = div(F.get("origin", k) - corner[k], c)
        sent = sent.withColumn(f"t{k}", F.explode(F.sequence(F.greatest(F.lit(0).cast("long"), place - -(-(g - 1) // c)), place)))

    def run(t: pa.Table) -> pa.Table:
        base = [t[h][0].as_py() * c + l for h, c, l in zip(homes, chunk, corner, strict=True)]
        full = [c + g - 1 for c, g in zip(chunk, boxes.size, strict=True)]
        block, there = None, np.zeros(full, bool)
        for b in t.combine_chunks().to_batches():
            for origin, cells, seen in chunked.blocks(b, slab):
                if block is None:
                    block = np.zeros(full, cells.dtype)
                to = [max(0, o - x) for o, x in zip(origin, base, strict=True)]
                ends = [min(f, o - x + n) for f, o, x, n in zip(full, origin, base, cells.shape, strict=True)]
                if any(e <= a for a, e in zip(to, ends, strict=True)):
                    continue
                spot = tuple(slice(a, e) for a, e in zip(to, ends, strict=True))
                part = tuple(slice(a - (o - x), e - (o - x)) for a, e, o, x in zip(to, ends, origin, base, strict=True))
                block[spot], there[spot] = cells[part], seen[part]
        rows = None if block is None else boxes.of_block(block, there, base, kinds, "visit", chunk)
        return pa.Table.from_batches([batch(rows if rows is not None else [np.empty(0)] * len(out), out, kept)])

    schema = ", ".join(f"{n} {t}" for n, t in zip(out, kept, strict=True))
    return sent.groupBy(*homes).applyInArrow(run, schema).select(*keys, *[a.finish() for a in aggs])


def moving_average(view: View, g: int, aggs: Sequence[AggSpec], value: str = "c", method: str = "frame") -> DataFrame:
    return sliding_agg(view, g, aggs, value, method=method, edge="clip")


def sliding_weighted(view: View, kernel: Sequence[Sequence[int]], value: str = "c", norm: bool = True) -> DataFrame:
    """Sum of weighted values of each box that lies inside a 2-D slab; the kernel is a small constant."""
    rows, cols = len(kernel), len(kernel[0])
    kind = "long" if all(isinstance(w, int) for r in kernel for w in r) else "double"
    cells = view.cut().df.select(*view.dims, value)
    flat = F.array(*[F.struct(F.lit(i).cast("long").alias("i"), F.lit(j).cast("long").alias("j"), F.lit(w).cast(kind).alias("w")) for i, r in enumerate(kernel) for j, w in enumerate(r)])
    x, y = view.dims
    moved = cells.withColumn("k", F.explode(flat)).select((F.col(x) - F.col("k.i")).alias("a0"), (F.col(y) - F.col("k.j")).alias("a1"), (F.col(value) * F.col("k.w")).alias("wv"), F.col("k.w").alias("w"))
    (x0, y0), (x1, y1) = view.slab.lo, view.slab.hi
    inside = moved.where(F.col("a0").between(x0, x1 - rows + 1) & F.col("a1").between(y0, y1 - cols + 1))
    out = inside.groupBy("a0", "a1").agg(F.sum("wv").alias("weighted"), F.sum("w").alias("weight"))
    return out.withColumn("smooth", F.col("weighted") / F.col("weight")) if norm else out
