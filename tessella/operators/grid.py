"""Grid aggregation: disjoint boxes anchored at the slab's corner."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import AggSpec, need_mergeable
from ..model import Slab, View, div, spread, sum_of


def tiles(slab: Slab, size: Sequence[int]) -> tuple[int, ...]:
    """Boxes along each dimension."""
    return tuple(-(-n // g) for n, g in zip(slab.extent, size, strict=True))


def box_keys(view: View, size: Sequence[int]) -> list[Column]:
    return [div(F.col(d) - l, g).alias(f"g{i}") for i, (d, l, g) in enumerate(zip(view.dims, view.slab.lo, size, strict=True))]


def box_ordinal(view: View, size: Sequence[int]) -> Column:
    """Row-major number of a cell's box."""
    out, step = [], 1
    for k, n in zip(reversed(box_keys(view, size)), reversed(tiles(view.slab, size)), strict=True):
        out.append(k * step)
        step *= n
    return sum_of(out)


def with_bounds(df: DataFrame, view: View, size: Sequence[int], edge: str = "clip") -> DataFrame:
    """Adds each box's bounds; edge='drop' leaves out boxes that the slab cuts."""
    out = df
    for i, (l, h, g) in enumerate(zip(view.slab.lo, view.slab.hi, size, strict=True)):
        out = out.withColumns({f"lo{i}": F.col(f"g{i}") * g + l, f"hi{i}": F.least(F.lit(h).cast("long"), F.col(f"g{i}") * g + (l + g - 1))})
        if edge == "drop":
            out = out.where(F.col(f"hi{i}") - F.col(f"lo{i}") + 1 == g)
    return out


def grid_agg(view: View, size: int | Sequence[int], aggs: Sequence[AggSpec], value: str = "c", *, slab: Slab | None = None, where: Column | None = None, edge: str = "clip", bounds: bool = False, strategy: str | None = None, n_parts: int | None = None, **how) -> DataFrame:
    """One row for each box with a cell: its place g0.., on demand its bounds, and the aggregates.

    Spark's partial aggregation is the local phase and its exchange of one row for each box and
    task the merge, so no raw cell moves. With a `strategy` (coarse, fine, hybrid, auto, or decide for
    the cheapest by the cost model) the work is split into `n_parts` that way: see plans.run.
    """
    if strategy is not None:
        from ..plans import run

        return run.grid_by(view, size, aggs, value, strategy=strategy, n_parts=n_parts, slab=slab, where=where, edge=edge, bounds=bounds, **how)
    v = view.cut(slab, where)
    size = spread(size, v.rank)
    keys = box_keys(v, size)
    out = v.df.groupBy(*keys).agg(*[a.whole(F.col(value)).alias(a.name) for a in aggs])
    return with_bounds(out, v, size, edge) if bounds or edge == "drop" else out


def two_phase(labelled: DataFrame, keys: Sequence[str], aggs: Sequence[AggSpec], value: str = "c", reduce_on: str = "all") -> DataFrame:
    """Local aggregates by (part, box), then a merge of the boxes that parts share.

    reduce_on='one' merges on a single task, 'all' on all of them.
    """
    need_mergeable(tuple(aggs), "a two-phase plan")
    local = labelled.groupBy("part", *keys).agg(*[c for a in aggs for c in a.partial(F.col(value))])
    local = local.repartition(1) if reduce_on == "one" else local
    return local.groupBy(*keys).agg(*[c for a in aggs for c in a.merge()]).select(*keys, *[a.finish() for a in aggs])


def placed(labelled: DataFrame, n: int) -> DataFrame:
    """Cells moved so that task i holds part i: for measurements and holistic functions only."""
    return labelled.repartitionById(n, F.col("part").cast("int"))


def grid_udaf(view: View, size: int | Sequence[int], fn: Callable[[np.ndarray], float], name: str, value: str = "c", *, where: Column | None = None) -> DataFrame:
    """A holistic function of each box's values, in NumPy; a box must fit in one task."""
    v = view.cut(None, where)
    size = spread(size, v.rank)
    keys = [f"g{i}" for i in range(v.rank)]

    def run(t: pa.Table) -> pa.Table:
        values = t[value].drop_null().to_numpy()
        return pa.table({k: t[k].slice(0, 1) for k in keys} | {name: pa.array([float(fn(values)) if len(values) else None], pa.float64())})

    schema = ", ".join(f"{k} long" for k in keys) + f", {name} double"
    return v.df.select(*box_keys(v, size), value).groupBy(*keys).applyInArrow(run, schema)


def trimmed_mean(values: np.ndarray, share: float = 0.1) -> float:
    cut = int(len(values) * share)
    kept = np.sort(values)[cut : len(values) - cut]
    return float(kept.sum()) / len(kept)


def pairwise_difference(values: np.ndarray, block: int = 2048) -> float:
    """Sum of absolute differences of all pairs, pair by pair: a load that is quadratic in the box."""
    total = 0.0
    for i in range(0, len(values), block):
        total += float(np.abs(values[i : i + block, None] - values).sum())
    return total / 2


def serial_grid(rows: Iterator[Sequence[int]], slab: Slab, size: Sequence[int]) -> dict[tuple[int, ...], list[int]]:
    """The sequential baseline: one pass over (coordinates..., value), count, sum, least and greatest by box."""
    out: dict[tuple[int, ...], list[int]] = {}
    for *at, v in rows:
        key = tuple((a - l) // g for a, l, g in zip(at, slab.lo, size, strict=True))
        e = out.get(key)
        if e is None:
            out[key] = [1, v, v, v]
        else:
            e[0] += 1
            e[1] += v
            e[2] = min(e[2], v)
            e[3] = max(e[3], v)
    return out
