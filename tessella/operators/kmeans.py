"""k-means of the values inside each box: in rounds over all boxes, or box by box inside a part.

Boxes that a partitioning leaves whole are clustered where their cells lie, without rounds; the
sums of boxes that it cuts are merged once an iteration.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from ..functions.aggs import StrategyNotSupported
from ..model import View, spread
from ..plans import partition
from ..store import discard, materialise
from .blocks import numbers
from .grid import box_keys, placed, tiles

#: Centroids of cut boxes that the driver holds between iterations.
MOST_CENTROIDS = 4_000_000


def _start(low: Column, high: Column, k: int) -> Column:
    step = (high - low).cast("double") / (2 * k)
    return F.array(*[low.cast("double") + step * (2 * j + 1) for j in range(k)])


def starts(low: float, high: float, k: int) -> np.ndarray:
    return float(low) + float(high - low) / (2 * k) * (2 * np.arange(k) + 1)


def nearest(values: np.ndarray, c: np.ndarray, block: int = 1 << 16) -> np.ndarray:
    """The nearest centroid of each value, the first of equally near ones."""
    out = np.empty(len(values), np.int64)
    for i in range(0, len(values), block):
        out[i : i + block] = np.argmin((values[i : i + block, None] - c) ** 2, axis=1)
    return out


def kmeans_grid(view: View, size: int | Sequence[int], k: int, iterations: int, value: str = "c", where: Column | None = None) -> DataFrame:
    """g0.., cluster, centroid, n. Sums merge, so boxes may be cut; centroids travel as one array a box.

    Each iteration is a job that reads the cells once, shuffles k sums a box and writes the
    centroids to the shared folder; an empty cluster keeps its centroid.
    """
    v = view.cut(None, where)
    size = spread(size, v.rank)
    keys = [f"g{i}" for i in range(v.rank)]
    cells = v.df.where(F.col(value).isNotNull()).select(*box_keys(v, size), F.col(value).alias("_v"))
    now = cells.groupBy(*keys).agg(F.min("_v").alias("_l"), F.max("_v").alias("_h")).select(*keys, _start(F.col("_l"), F.col("_h"), k).alias("_c"))
    now = materialise(now.withColumn("_n", F.array_repeat(F.lit(0).cast("long"), k)))
    spots = F.sequence(F.lit(0), F.lit(k - 1))
    for _ in range(iterations):
        far = F.transform("_c", lambda c: (F.col("_v") - c) * (F.col("_v") - c))
        at = cells.join(now, keys).select(*keys, "_v", far.alias("_d")).select(*keys, "_v", (F.array_position("_d", F.array_min("_d")) - 1).cast("int").alias("_j"))
        sums = at.groupBy(*keys, "_j").agg(F.sum("_v").alias("s"), F.count("*").alias("n"))
        found = sums.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("_j", F.struct((F.col("s") / F.col("n")).alias("c"), "n")))).alias("_m"))
        mean = F.transform(spots, lambda j: F.coalesce(F.try_element_at("_m", j)["c"], F.get("_c", j)))
        size_ = F.transform(spots, lambda j: F.coalesce(F.try_element_at("_m", j)["n"], F.lit(0).cast("long")))
        before, now = now, materialise(now.join(found, keys).select(*keys, mean.alias("_c"), size_.alias("_n")))
        discard(before)
    return _listed(now, keys)


def _listed(now: DataFrame, keys: Sequence[str]) -> DataFrame:
    pairs = F.arrays_zip(F.col("_c").alias("centroid"), F.col("_n").alias("n"))
    return now.select(*keys, F.posexplode(pairs).alias("cluster", "p")).select(*keys, F.col("cluster").cast("long").alias("cluster"), F.col("p.centroid").alias("centroid"), F.col("p.n").alias("n"))


def lloyd(values: np.ndarray, k: int, iterations: int) -> tuple[np.ndarray, np.ndarray]:
    """Centroids and sizes of the last assignment; sums keep the type of the values."""
    c = starts(values.min(), values.max(), k)
    n = np.zeros(k, np.int64)
    for _ in range(iterations):
        j = nearest(values, c)
        n = np.bincount(j, minlength=k)
        sums = np.zeros(k, values.dtype)
        np.add.at(sums, j, values)
        c = np.where(n > 0, sums / np.maximum(n, 1), c)
    return c, n


def kmeans_local(view: View, size: int | Sequence[int], k: int, iterations: int, value: str = "c", where: Column | None = None) -> DataFrame:
    """The same with each box's cells in one task, without rounds across the cluster: for boxes that fit."""
    v = view.cut(None, where)
    size = spread(size, v.rank)
    keys = [f"g{i}" for i in range(v.rank)]

    def run(t: pa.Table) -> pa.Table:
        values = numbers(t["_v"].drop_null())
        c, n = lloyd(values, k, iterations) if len(values) else (np.zeros(0), np.zeros(0, np.int64))
        m = len(c)
        return pa.table({g: pa.array([t[g][0].as_py()] * m, pa.int64()) for g in keys} | {"cluster": pa.array(range(m), pa.int64()), "centroid": pa.array(c, pa.float64()), "n": pa.array(n, pa.int64())})

    schema = ", ".join(f"{g} long" for g in keys) + ", cluster long, centroid double, n long"
    return v.df.select(*box_keys(v, size), F.col(value).alias("_v")).groupBy(*keys).applyInArrow(run, schema)


def whole_boxes(rows: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray]]:
    """Each box (g_ord) of a partition that is sorted by it, with its values _v; one box is held at a time."""
    held, parts = None, []
    for b in rows:
        g, values = b["g_ord"].to_numpy(zero_copy_only=False), numbers(b["_v"])
        cuts = np.flatnonzero(np.r_[True, g[1:] != g[:-1]]) if len(g) else []
        for a, e in zip(cuts, [*cuts[1:], len(g)], strict=True):
            if held is not None and g[a] != held:
                yield held, np.concatenate(parts)
                parts = []
            held = int(g[a])
            parts.append(values[a:e])
    if held is not None:
        yield held, np.concatenate(parts)


def kmeans_placed(view: View, size: int | Sequence[int], k: int, iterations: int, strategy: str, n: int, value: str = "c", where: Column | None = None, **how) -> DataFrame:
    """g0.., cluster, centroid, n under a partitioning: task i holds the cells of part i.

    Whole boxes are clustered inside their task. For boxes that parts share, each iteration
    sends k sums a part and box to the driver, which holds `MOST_CENTROIDS` at most, and their
    centroids back.
    """
    v = view.cut()
    size = spread(size, v.rank)
    passing = partition.label(v, size, n, strategy, **how).where(F.col(value).isNotNull())
    passing = passing if where is None else passing.where(where)
    cells = placed(passing.select("part", "g_ord", F.col(value).alias("_v"), partition.is_cut(v, size, n, strategy, **how).alias("_cut")), n)
    counts = tiles(v.slab, size)
    keys = [f"g{i}" for i in range(v.rank)]
    names = [*keys, "cluster", "centroid", "n"]
    schema = ", ".join(f"{g} long" for g in keys) + ", cluster long, centroid double, n long"

    def rows(found: list[tuple[int, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        ids = np.unravel_index(np.repeat(np.array([g for g, _, _ in found], np.int64), k), counts)
        return pa.RecordBatch.from_arrays([*(pa.array(i.astype(np.int64)) for i in ids), pa.array(np.tile(np.arange(k), len(found))), pa.array(np.concatenate([c for _, c, _ in found])), pa.array(np.concatenate([m for _, _, m in found]).astype(np.int64))], names=names)

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g, values in whole_boxes(batches):
            yield rows([(g, *lloyd(values, k, iterations))])

    out = cells.where(~F.col("_cut")).sortWithinPartitions("g_ord").select("g_ord", "_v").mapInArrow(local, schema)
    if strategy == "auto":
        return out
    shared = _rounds(cells.where("_cut").select("part", "g_ord", "_v"), k, iterations)
    if not shared:
        return out
    made = rows([(g, *cn) for g, cn in sorted(shared.items())])
    return out.unionByName(view.df.sparkSession.createDataFrame(pa.Table.from_batches([made]).to_pandas(), schema))


def _rounds(cells: DataFrame, k: int, iterations: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Centroids and sizes of the boxes that parts share, by one job an iteration over the cells as they are placed."""
    held = cells.persist()
    try:
        ends = held.groupBy("g_ord").agg(F.min("_v").alias("l"), F.max("_v").alias("h"))
        if ends.count() * k > MOST_CENTROIDS:
            raise StrategyNotSupported("so many boxes are cut: kmeans_grid keeps centroids in the shared folder")
        now = {r.g_ord: starts(r.l, r.h, k) for r in ends.collect()}
        size = {g: np.zeros(k, np.int64) for g in now}
        number = "long" if isinstance(cells.schema["_v"].dataType, IntegralType) else "double"
        for _ in range(iterations if now else 0):
            order = sorted(now)
            table = np.stack([now[g] for g in order])

            def sums(batches: Iterator[pa.RecordBatch], order=np.array(order), table=table) -> Iterator[pa.RecordBatch]:
                n, total = np.zeros(table.shape, np.int64), None
                for b in batches:
                    values, g = numbers(b["_v"]), np.searchsorted(order, b["g_ord"].to_numpy(zero_copy_only=False))
                    total = np.zeros(table.shape, values.dtype) if total is None else total
                    for i in range(0, len(g), 1 << 15):
                        box, x = g[i : i + (1 << 15)], values[i : i + (1 << 15)]
                        j = np.argmin((x[:, None] - table[box]) ** 2, axis=1)
                        np.add.at(n, (box, j), 1)
                        np.add.at(total, (box, j), x)
                if total is not None:
                    at = np.nonzero(n)
                    yield pa.RecordBatch.from_arrays([pa.array(at[0].astype(np.int64)), pa.array(at[1].astype(np.int64)), pa.array(total[at]), pa.array(n[at])], names=["i", "j", "s", "n"])

            merged = held.select("g_ord", "_v").mapInArrow(sums, f"i long, j long, s {number}, n long").groupBy("i", "j").agg(F.sum("s").alias("s"), F.sum("n").alias("n"))
            size = {g: np.zeros(k, np.int64) for g in now}
            for r in merged.collect():
                g = order[r.i]
                now[g][r.j], size[g][r.j] = r.s / r.n, r.n
        return {g: (c, size[g]) for g, c in now.items()}
    finally:
        held.unpersist()

