"""Grid aggregation under a partitioning, chosen by the cost model from sampled data.

Aggregates that merge stay where they are read: parts are labels, each part's local aggregates merge by
box. Holistic ones need whole boxes: cells move once, to the task of their box's part.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.aggs import AggSpec
from ..model import Slab, View, spread
from ..operators import kmeans
from ..operators.grid import grid_agg, placed, tiles, two_phase, with_bounds
from . import cost, partition

Sizes = int | Sequence[int]


@dataclass(frozen=True)
class Choice:
    """What the decider chose, the model's totals, and what it was told."""

    strategy: str
    costs: dict[str, float]
    params: cost.CostParams


def survey(view: View, size: Sizes, n: int, where: Column | None, *, every: int = 100, work: float = 1.0, **environment) -> cost.CostParams:
    """Passing shares, whole and of each coarse part, from every so-manieth cell; n rows reach the driver."""
    size = spread(size, view.rank)
    ok = F.lit(True) if where is None else F.coalesce(where, F.lit(False))
    sample = view.cut().df.where(view.linear() % every == 0)
    rows = sample.groupBy(partition.coarse(view, size, n).cast("long").alias("part")).agg(F.count("*").alias("cells"), F.count_if(ok).alias("passing")).collect()
    cells, passing = sum(r.cells for r in rows), sum(r.passing for r in rows)
    shares = tuple(r.passing / r.cells for r in sorted(rows, key=lambda r: r.part)) or (1.0,)
    return cost.CostParams(n_glb=float(view.slab.cells), n_glb_grids=float(np.prod(tiles(view.slab, size))), n_procs=n, p_elem=work, f_glb=passing / cells if cells else 1.0, f_loc=shares, **environment)


def decide_grid(view: View, size: Sizes, n: int, where: Column | None, *, every: int = 100, work: float = 1.0, allow: Sequence[str] = cost.STRATEGIES, chunked: bool = False, **environment) -> Choice:
    """The cheapest strategy for this array, predicate and work a cell."""
    params = survey(view, size, n, where, every=every, work=work, **environment)
    best, costs = cost.decide(params, allow, chunked)
    return Choice(best, costs, params)


def _resolved(v: View, size: Sizes, n: int, strategy: str, where: Column | None, work: float, every: int, how: dict) -> tuple[str, dict]:
    if strategy == "decide":
        strategy = decide_grid(v, size, n, where, every=every, work=work).strategy
    if strategy == "auto" and "separators" not in how:
        how = how | {"separators": partition.auto(v, size, n, F.lit(True) if where is None else where, every=every, work=work)}
    return strategy, how


def parts_for(view: View, n_parts: int | None) -> int:
    return n_parts or view.df.sparkSession.sparkContext.defaultParallelism


def grid_by(view: View, size: Sizes, aggs: Sequence[AggSpec], value: str = "c", *, strategy: str = "decide", n_parts: int | None = None, slab: Slab | None = None, where: Column | None = None, edge: str = "clip", bounds: bool = False, every: int = 100, **how) -> DataFrame:
    """grid_agg under a strategy; `decide` samples the array first. Results don't depend on it."""
    v = view.cut(slab)
    size = spread(size, v.rank)
    n = parts_for(v, n_parts)
    strategy, how = _resolved(v, size, n, strategy, where, max(a.p_elem for a in aggs), every, how)
    keys = [f"g{i}" for i in range(v.rank)]
    labelled = partition.label(v, size, n, strategy, **how)
    labelled = labelled if where is None else labelled.where(where)
    if all(a.mergeable for a in aggs):
        out = two_phase(labelled, keys, aggs, value)
    else:
        out = grid_agg(View(labelled, v.dims, v.slab), size, aggs, value)
    return with_bounds(out, v, size, edge) if bounds or edge == "drop" else out


def grid_udaf_by(view: View, size: Sizes, fn: Callable[[np.ndarray], float], name: str, value: str = "c", *, strategy: str = "decide", n_parts: int | None = None, work: float = 8.0, where: Column | None = None, every: int = 100, **how) -> DataFrame:
    """A holistic function of each box's values under a strategy of whole boxes.

    A box that coarse or hybrid would cut goes to the part of its first cell; fine cannot
    serve. Task i computes the boxes of part i, one after the other.
    """
    v = view.cut()
    size = spread(size, v.rank)
    n = parts_for(v, n_parts)
    if strategy == "decide":
        strategy = decide_grid(v, size, n, where, every=every, work=work, allow=("coarse", "hybrid", "auto")).strategy
    if strategy == "fine":
        raise kmeans.StrategyNotSupported("a holistic function needs whole boxes")
    strategy, how = _resolved(v, size, n, strategy, where, work, every, how)
    labelled = partition.label(v, size, n, strategy, **how).where(F.col(value).isNotNull())
    labelled = labelled if where is None else labelled.where(where)
    if strategy != "auto":
        labelled = labelled.withColumn("part", partition.first_part(v, size, n, strategy).cast("long"))
    counts = tiles(v.slab, size)
    keys = [f"g{i}" for i in range(v.rank)]
    # the function alone: a module travels by value with all it holds, the store's sessions too
    whole_boxes = kmeans.whole_boxes

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g, values in whole_boxes(batches):
            at = np.unravel_index(g, counts)
            yield pa.RecordBatch.from_arrays([*(pa.array([int(a)], pa.int64()) for a in at), pa.array([float(fn(values))], pa.float64())], names=[*keys, name])

    cells = placed(labelled.select("part", "g_ord", F.col(value).alias("_v")), n).sortWithinPartitions("g_ord")
    return cells.select("g_ord", "_v").mapInArrow(run, ", ".join(f"{k} long" for k in keys) + f", {name} double")


def kmeans_by(view: View, size: Sizes, k: int, iterations: int, value: str = "c", *, strategy: str = "decide", n_parts: int | None = None, where: Column | None = None, every: int = 100, **how) -> DataFrame:
    """k-means inside each box under a strategy; the work a cell is k times the iterations."""
    v = view.cut()
    n = parts_for(v, n_parts)
    strategy, how = _resolved(v, size, n, strategy, where, float(k * iterations), every, how)
    return kmeans.kmeans_placed(v, size, k, iterations, strategy, n, value, where, **how)
