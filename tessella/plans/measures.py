"""What the methods are measured by: balance, contiguity, loads, accesses, merges, times."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from statistics import median

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Slab, View, spread
from .partition import idiv


def load_balance(labelled: DataFrame, where: Column) -> DataFrame:
    """part, cells, passing."""
    return labelled.groupBy("part").agg(F.count("*").alias("cells"), F.count_if(where).alias("passing"))


def imbalance(labelled: DataFrame, where: Column) -> DataFrame:
    """Greatest and mean number of passing cells of the parts, and their ratio."""
    b = load_balance(labelled, where)
    return b.agg(F.max("passing").alias("most"), F.sum("passing").alias("passing"), F.count("*").alias("parts")).withColumn("imbalance", F.col("most") * F.col("parts") / F.col("passing"))


def filter_factors(labelled: DataFrame, where: Column) -> DataFrame:
    """f_loc by part; part -1 is the whole, f_glb."""
    b = load_balance(labelled, where)
    every = b.agg(F.lit(-1).cast("long").alias("part"), F.sum("cells").alias("cells"), F.sum("passing").alias("passing"))
    return b.unionByName(every).withColumn("share", F.col("passing") / F.col("cells"))


def cut_tiles(labelled: DataFrame) -> DataFrame:
    """How many tiles several parts share, and how many partial rows merge."""
    per = labelled.groupBy("g_ord").agg(F.count_distinct("part").alias("p"))
    return per.agg(F.count_if(F.col("p") > 1).alias("cut_tiles"), F.sum("p").alias("partials"), F.count("*").alias("tiles"))


def contiguous_runs(view: View, labelled: DataFrame) -> DataFrame:
    """part and the number of runs of adjacent addresses it reads: cells whose predecessor the part does not hold."""
    at = labelled.select("part", view.linear().alias("at"))
    after = at.select("part", (F.col("at") + 1).alias("at"), F.lit(0).alias("_follows"))
    return at.join(after, ["part", "at"], "left").groupBy("part").agg(F.count_if(F.col("_follows").isNull()).alias("runs"))


def chunk_id(view: View, chunk: Sequence[int]) -> Column:
    out, step = F.lit(0).cast("long"), 1
    for d, l, n, c in reversed(list(zip(view.dims, view.slab.lo, view.slab.extent, chunk, strict=True))):
        out = out + idiv(F.col(d) - l, c) * step
        step *= -(-n // c)
    return out


def chunk_loads(view: View, readers: DataFrame, reader: str, chunk: Sequence[int]) -> DataFrame:
    """Chunks, (reader, chunk) pairs, and pairs beyond one for each chunk."""
    pairs = readers.select(F.col(reader).alias("_r"), chunk_id(view, chunk).alias("_c")).distinct()
    return pairs.agg(F.count_distinct("_c").alias("chunks"), F.count("*").alias("loads")).withColumn("redundant", F.col("loads") - F.col("chunks"))


def io_counts(view: View, size: int | Sequence[int], stride: int | Sequence[int] = 1) -> dict[str, tuple[int, int, int]]:
    """Loads, accesses and updates of naive, data-reuse and all-reuse sliding over a dense slab."""
    from ..operators.sliding import anchor_counts

    size, stride = spread(size, view.rank), spread(stride, view.rank)
    boxes = 1
    for n, g in zip(anchor_counts(view.slab, size, stride), size, strict=True):
        boxes *= n * g
    s = view.slab.cells
    return {"naive": (boxes, boxes, boxes), "data_reuse": (s, boxes, boxes), "all_reuse": (s, s, boxes)}


def ring_io_counts(slab: Slab, radius: Sequence[int], step: Sequence[int], most: int | None = None) -> dict[str, tuple[int, int, int]]:
    """Loads, accesses and updates of nested boxes, by method, over a dense slab."""
    from ..operators.rings import last_level, level_bounds

    boxes = [level_bounds(slab, radius, step, n).cells for n in range(last_level(slab, radius, step, most) + 1)]
    if not boxes:
        return {}
    return {"naive": (sum(boxes),) * 3, "data_reuse": (boxes[-1], sum(boxes), sum(boxes)), "all_reuse": (boxes[-1], boxes[-1], boxes[-1])}


def counted_io(view: View, size: int | Sequence[int], method: str, value: str = "c") -> DataFrame:
    """Updates of the boxes, counted from the rows that a sliding method makes rather than from a formula."""
    from ..functions.aggs import COUNT
    from ..operators.sliding import sliding_agg

    return sliding_agg(view, size, (COUNT,), value, method=method).agg(F.sum("cnt").alias("updates"), F.count("*").alias("boxes"))


def time_plan(make: Callable[[], DataFrame], runs: int = 3) -> float:
    """Median seconds to make a plan, with the jobs that this takes, and to compute all its rows."""
    out = []
    for _ in range(runs):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - t)
    return median(out)


def time_query(df: DataFrame, runs: int = 3) -> float:
    """Median seconds to compute all rows."""
    return time_plan(lambda: df, runs)


def relative_gain(slow: float, fast: float) -> float:
    return 100 * (slow - fast) / slow


def speedup_table(seconds: dict[int, float]) -> list[tuple[int, float, float]]:
    """(workers, speedup, efficiency) against the fewest workers."""
    base = min(seconds)
    return [(n, seconds[base] / s, seconds[base] * base / (n * s)) for n, s in sorted(seconds.items())]
