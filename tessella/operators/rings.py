"""Nested concentric boxes and the disjoint rings between them.

Coordinates are doubled, so that the centroid of any side is a whole number. A cell's level is
the number of the smallest box that holds it.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.aggs import AggSpec, StrategyNotSupported, block_schema, need_mergeable
from ..model import Slab, View, div, spread
from .blocks import batch, portions, reduced

Sizes = int | Sequence[int]


def _doubled(d: str, lo: int, hi: int) -> Column:
    return F.abs(F.col(d) * 2 - (lo + hi)).cast("long")


def last_level(slab: Slab, radius: Sequence[int], step: Sequence[int], most: int | None = None) -> int:
    """The last box that lies inside the slab; -1 if none does."""
    room = [(n + n % 2 - 2 * r) // (2 * s) if n + n % 2 >= 2 * r else -1 for n, r, s in zip(slab.extent, radius, step, strict=True)]
    return min([*room, *([most - 1] if most else [])])


def level(v: View, radius: Sequence[int], step: Sequence[int], metric: str = "box") -> Column:
    if metric == "box":
        each = [F.when(_doubled(d, l, h) < 2 * r, F.lit(0).cast("long")).otherwise(div(_doubled(d, l, h) - 2 * r, 2 * s) + 1) for d, l, h, r, s in zip(v.dims, v.slab.lo, v.slab.hi, radius, step, strict=True)]
        return F.greatest(*each) if len(each) > 1 else each[0]
    r, s = radius[0], step[0]
    far = sum((_doubled(d, l, h) * _doubled(d, l, h) for d, l, h in zip(v.dims, v.slab.lo, v.slab.hi, strict=True)), F.lit(0).cast("long"))
    inside = lambda n: far < 4 * (r + n * s) * (r + n * s)
    seed = F.greatest(F.lit(0).cast("long"), F.floor((F.sqrt(far.cast("double")) / 2 - r) / s).cast("long"))
    return F.when(inside(F.greatest(F.lit(0).cast("long"), seed - 1)), F.greatest(F.lit(0).cast("long"), seed - 1)).when(inside(seed), seed).when(inside(seed + 1), seed + 1).otherwise(seed + 2)


def _leveled(view: View, radius: Sizes, step: Sizes, metric: str, boundary: str, max_levels: int | None, where: Column | None, slab: Slab | None) -> tuple[DataFrame, View, int]:
    v = view.cut(slab, where)
    radius, step = spread(radius, v.rank), spread(step, v.rank)
    if metric == "euclid" and len({*radius}) + len({*step}) > 2:
        raise StrategyNotSupported("round rings take one radius and one step")
    top = last_level(v.slab, radius, step, max_levels)
    df = v.df.withColumn("level", level(v, radius, step, metric))
    df = df.where(F.col("level") <= top) if boundary == "stop" else df.withColumn("level", F.least("level", F.lit(top + 1).cast("long")))
    return df, v, top if boundary == "stop" else top + 1


def level_bounds(slab: Slab, radius: Sequence[int], step: Sequence[int], n: int) -> Slab:
    """The box of a level, clipped to the slab."""
    low, high = [], []
    for l, h, r, s in zip(slab.lo, slab.hi, radius, step, strict=True):
        reach = 2 * (r + n * s)  # of doubled coordinates: cells with |2x - (lo + hi)| below it
        low.append(max(l, (l + h - reach) // 2 + 1))
        high.append(min(h, -((-(l + h) - reach) // 2) - 1))
    return Slab(tuple(low), tuple(high))


def _naive(view: View, radius: Sizes, step: Sizes, aggs: Sequence[AggSpec], value: str, metric: str, boundary: str, most: int | None, where: Column | None, slab: Slab | None, ring: bool) -> DataFrame:
    """Each aggregate loads its own box by ranges that reach the scan; a ring then drops what is not its own."""
    whole = slab or view.slab
    each, steps = spread(radius, view.rank), spread(step, view.rank)
    last = last_level(whole, each, steps, most)
    out = None
    for n in range(last + 1 + (boundary == "clip")):
        box = whole if n > last else level_bounds(whole, each, steps, n)
        cells = view.cut(box, where).df
        if ring:
            cells = cells.where(F.least(level(replace(view, slab=whole), each, steps, metric), F.lit(last + 1).cast("long")) == n)
        one = cells.groupBy(F.lit(n).cast("long").alias("level")).agg(*[a.whole(F.col(value)).alias(a.name) for a in aggs])
        out = one if out is None else out.unionByName(one)
    if out is None:
        return view.cut(whole, where).df.where("false").groupBy(F.lit(0).cast("long").alias("level")).agg(*[a.whole(F.col(value)).alias(a.name) for a in aggs])
    return out


def _revisited(df: DataFrame, v: View, radius: Sizes, step: Sizes, aggs: Sequence[AggSpec], value: str, top: int, ring: bool, metric: str, boundary: str) -> DataFrame:
    """Portions of the outer box are loaded once and kept; each aggregate visits the portion's cells again."""
    parts = block_schema(tuple(aggs), df.schema[value].dataType, "data_reuse")
    names, kinds, types = zip(*parts, strict=True)
    each, steps = spread(radius, v.rank), spread(step, v.rank)
    last = top - (boundary == "clip")
    boxes = [v.slab if n > last else level_bounds(v.slab, each, steps, n) for n in range(top + 1)]
    columns, out, kept = [*v.dims, "level", value], ["level", *names], ["long", *types]
    rings = ring

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (*at, home), values in portions(batches, columns):
            rows = []
            for n, box in enumerate(boxes):
                inside = np.ones(len(values), bool)
                for a, l, h in zip(at, box.lo, box.hi, strict=True):
                    inside &= (a >= l) & (a <= h)
                if rings:
                    inside &= home == n
                cells = values[inside]
                if len(cells):
                    rows.append([np.array([n]), *reduced(cells, np.array([0]), kinds)])
            if rows:
                yield batch([np.concatenate(c) for c in zip(*rows, strict=True)], out, kept)

    schema = ", ".join(f"{n} {t}" for n, t in zip(out, kept, strict=True))
    local = df.select(*columns).mapInArrow(run, schema)
    return local.groupBy("level").agg(*[c for a in aggs for c in a.merge()]).select("level", *[a.finish() for a in aggs])


def circular_agg(view: View, radius: Sizes, step: Sizes, aggs: Sequence[AggSpec], value: str = "c", *, include_core: bool = True, metric: str = "box", boundary: str = "stop", max_levels: int | None = None, method: str = "all_reuse", bounds: bool = False, where: Column | None = None, slab: Slab | None = None) -> DataFrame:
    """One row for each ring with a cell, on demand with the bounds of its outer box.

    all_reuse reads and updates once a cell; naive loads each ring's outer box; data_reuse loads
    the outermost box once and visits it for each ring.
    """
    df, v, top = _leveled(view, radius, step, metric, boundary, max_levels, where, slab)
    if method == "naive":
        out = _naive(view, radius, step, aggs, value, metric, boundary, max_levels, where, slab, True)
    elif method == "data_reuse":
        out = _revisited(df, v, radius, step, aggs, value, top, True, metric, boundary)
    elif method == "all_reuse":
        out = df.groupBy("level").agg(*[a.whole(F.col(value)).alias(a.name) for a in aggs])
    else:
        raise StrategyNotSupported(method)
    out = out if include_core else out.where("level > 0")
    return box_bounds(out, v.slab, radius, step) if bounds else out


def hierarchical_agg(view: View, radius: Sizes, step: Sizes, aggs: Sequence[AggSpec], value: str = "c", *, boundary: str = "stop", max_levels: int | None = None, method: str = "all_reuse", bounds: bool = False, where: Column | None = None, slab: Slab | None = None) -> DataFrame:
    """One row for each nested box, on demand with its bounds.

    all_reuse aggregates by ring and merges outwards over the few levels; naive loads each box;
    data_reuse loads the outermost box once and visits it for each level.
    """
    df, v, top = _leveled(view, radius, step, "box", boundary, max_levels, where, slab)
    if method == "all_reuse":
        need_mergeable(tuple(aggs), "all_reuse")
        rings = df.groupBy("level").agg(*[c for a in aggs for c in a.partial(F.col(value))])
        wide = rings.withColumn("level", F.explode(F.sequence(F.col("level"), F.lit(top).cast("long"))))
        nested = wide.groupBy("level").agg(*[c for a in aggs for c in a.merge()]).select("level", *[a.finish() for a in aggs])
        out = df.sparkSession.range(top + 1).withColumnRenamed("id", "level").join(nested, "level", "left")
    elif method == "naive":
        out = _naive(view, radius, step, aggs, value, "box", boundary, max_levels, where, slab, False)
    elif method == "data_reuse":
        out = _revisited(df, v, radius, step, aggs, value, top, False, "box", boundary)
    else:
        raise StrategyNotSupported(method)
    return box_bounds(out, v.slab, radius, step) if bounds else out


def box_bounds(df: DataFrame, slab: Slab, radius: Sizes, step: Sizes) -> DataFrame:
    """Adds lo*, hi* of the box of each level, clipped to the slab."""
    rank = len(slab.lo)
    for k, (l, h, r, s) in enumerate(zip(slab.lo, slab.hi, spread(radius, rank), spread(step, rank), strict=True)):
        reach = (F.col("level") * s + r) * 2
        low = F.floor((F.lit(l + h) - reach) / 2).cast("long") + 1
        high = F.ceil((F.lit(l + h) + reach) / 2).cast("long") - 1
        df = df.withColumns({f"lo{k}": F.greatest(F.lit(l).cast("long"), low), f"hi{k}": F.least(F.lit(h).cast("long"), high)})
    return df


def rings_by_difference(nested: DataFrame, names: Sequence[str] = ("cnt", "total")) -> DataFrame:
    """Rings from consecutive nested boxes; for counts and sums only."""
    w = Window.orderBy("level")
    return nested.select("level", *[(F.col(n) - F.coalesce(F.lag(n).over(w), F.lit(0))).alias(n) for n in names])
