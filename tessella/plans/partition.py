"""Grid partitionings: contiguous, within every tile, round-robin, and balanced by sampled cost.

Each labels cells with `part`; results never depend on it. Labels are arithmetic on the
coordinates, so none of them moves a cell.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import View, spread, sum_of
from ..operators.grid import box_keys, box_ordinal, tiles

Sizes = int | Sequence[int]


def idiv(a: Column, b: Column | int) -> Column:
    return F.call_function("div", a.cast("long"), (F.lit(b) if isinstance(b, int) else b).cast("long"))


def _inside(v: View, size: Sequence[int]) -> tuple[list[Column], list[Column]]:
    """For each dimension the offset in its tile and the tile's actual extent."""
    at, width = [], []
    for d, l, n, g in zip(v.dims, v.slab.lo, v.slab.extent, size, strict=True):
        i = F.col(d) - l
        at.append(i % g)
        width.append(F.least(F.lit(g).cast("long"), F.lit(n).cast("long") - idiv(i, g) * g))
    return at, width


def _product(cols: Sequence[Column]) -> Column:
    out = cols[0]
    for c in cols[1:]:
        out = out * c
    return out


def _even(ordinal: Column, m: int, v: View, size: Sequence[int], n: int) -> Column:
    """The even split of a sequence of m tiles; a tile on a border is cut in proportion."""
    counts = tiles(v.slab, size)
    axis = max([k for k, t in enumerate(counts) if t > 1], default=0)
    at, width = _inside(v, size)
    return idiv((ordinal * width[axis] + at[axis]) * n, width[axis] * m)


def coarse(v: View, size: Sizes, n: int, cut: str = "tiles") -> Column:
    size = spread(size, v.rank)
    if cut == "rows":
        return idiv((F.col(v.dims[0]) - v.slab.lo[0]) * n, v.slab.extent[0])
    return _even(box_ordinal(v, size), int(np.prod(tiles(v.slab, size))), v, size, n)


def fine(v: View, size: Sizes, n: int) -> Column:
    size = spread(size, v.rank)
    at, width = _inside(v, size)
    place, step = [], F.lit(1).cast("long")
    for a, w in zip(reversed(at), reversed(width), strict=True):
        place.append(a * step)
        step = step * w
    return F.when(width[0] >= n, idiv(at[0] * n, width[0])).otherwise(idiv(sum_of(place) * n, _product(width)))


def hybrid(v: View, size: Sizes, n: int, leftover: str = "coarse") -> Column:
    size = spread(size, v.rank)
    m = int(np.prod(tiles(v.slab, size)))
    whole = n * (m // n)
    ordinal = box_ordinal(v, size)
    rest = fine(v, size, n) if leftover == "fine" else _even(ordinal - whole, max(1, m - whole), v, size, n)
    return F.when(ordinal < whole, ordinal % n).otherwise(rest)


def is_cut(view: View, size: Sizes, n: int, strategy: str, leftover: str = "coarse", cut: str = "tiles", **_) -> Column:
    """Whether parts share a cell's tile: whether its first and its last cell lie in different ones."""
    size = spread(size, view.rank)
    counts = tiles(view.slab, size)
    m = int(np.prod(counts))
    axis = max([k for k, t in enumerate(counts) if t > 1], default=0)
    ordinal, width = box_ordinal(view, size), _inside(view, size)[1]

    def even(o: Column, of: int) -> Column:
        w = width[axis]
        return idiv(o * w * n, w * of) != idiv((o * w + w - 1) * n, w * of)

    split = _product(width) > 1 if n > 1 else F.lit(False)
    if strategy == "coarse" and cut == "rows":
        d, l = F.col(view.dims[0]) - view.slab.lo[0], view.slab.extent[0]
        first = d - d % size[0]
        return idiv(first * n, l) != idiv((first + width[0] - 1) * n, l)
    if strategy == "coarse":
        return even(ordinal, m)
    if strategy == "fine":
        return split
    if strategy == "hybrid":
        whole = n * (m // n)
        return F.when(ordinal < whole, F.lit(False)).otherwise(split if leftover == "fine" else even(ordinal - whole, max(1, m - whole)))
    return F.lit(False)


def first_part(view: View, size: Sizes, n: int, strategy: str) -> Column:
    """The part of the first cell of a cell's tile, under coarse or hybrid."""
    size = spread(size, view.rank)
    m = int(np.prod(tiles(view.slab, size)))
    ordinal = box_ordinal(view, size)
    if strategy == "coarse":
        return idiv(ordinal * n, m)
    whole = n * (m // n)
    return F.when(ordinal < whole, ordinal % n).otherwise(idiv((ordinal - whole) * n, max(1, m - whole)))


def by_separators(v: View, size: Sizes, separators: Sequence[int]) -> Column:
    """Whole tiles: the number of separators (first tile of each later part) up to a cell's tile."""
    ordinal = box_ordinal(v, spread(size, v.rank))
    return sum_of([F.lit(0).cast("long"), *[F.when(ordinal >= s, 1).otherwise(0) for s in separators]]).cast("long")


def label(view: View, size: Sizes, n: int, strategy: str, **how) -> DataFrame:
    """The cells with their box g0.., its ordinal `g_ord`, and `part`."""
    size = spread(size, view.rank)
    part = {"coarse": coarse, "fine": fine, "hybrid": hybrid}[strategy](view, size, n, **how) if strategy != "auto" else by_separators(view, size, how["separators"])
    return view.cut().df.withColumn("part", part.cast("long")).withColumns({f"g{k}": c for k, c in enumerate(box_keys(view, size))}).withColumn("g_ord", box_ordinal(view, size).cast("long"))


def tile_density(view: View, size: Sizes, where: Column, every: int = 100, sampler: str = "systematic", seed: int = 3) -> DataFrame:
    """g_ord, n_samp, n_pass of the sampled cells of each tile; systematic samples take every so-manieth address."""
    df = view.cut().df
    df = df.where(view.linear() % every == 0) if sampler == "systematic" else df.sample(1.0 / every, seed=seed)
    return df.groupBy(box_ordinal(view, spread(size, view.rank)).cast("long").alias("g_ord")).agg(F.count("*").alias("n_samp"), F.count_if(where).alias("n_pass"))


def tile_costs(view: View, size: Sizes, density: DataFrame, f_coarse: float = 12.2, work: float = 1.0) -> DataFrame:
    """g_ord, cost_milli of every tile: loading, and computing in proportion to the passing cells.

    A tile without a sampled cell has the density of the whole sample. Costs are whole thousandths.
    """
    m = int(np.prod(tiles(view.slab, spread(size, view.rank))))
    cells = view.slab.cells / max(m, 1)
    total = density.agg(F.sum("n_pass").alias("p"), F.sum("n_samp").alias("s"))
    frame = density.sparkSession.range(m).withColumnRenamed("id", "g_ord")
    share = F.coalesce(F.col("n_pass") / F.col("n_samp"), F.col("p") / F.col("s"), F.lit(1.0))
    cost = F.round((share * work + f_coarse) * cells * 1000).cast("long")
    return frame.join(density, "g_ord", "left").join(F.broadcast(total), how="left").select("g_ord", cost.alias("cost_milli"))


def split_dp(costs: Sequence[float], n: int) -> tuple[list[int], float]:
    """Separators of the contiguous split into n nonempty parts with the least greatest sum, and that sum; of equally good cuts the first.

    Costs are not negative. The best split before a cut grows with the cut and the part after it shrinks,
    so the optimum is where they cross: n searches in sorted sums for each tile, whatever their number.
    """
    m = len(costs)
    n = max(1, min(n, m))
    s = np.concatenate([[0], np.cumsum(costs)])
    best, back = s.astype(float), []  # best[e]: of the first e tiles, for e >= k
    for k in range(2, n + 1):
        ends = np.arange(k, m + 1)
        low = k - 1  # the first cut that leaves each earlier part a tile
        cross = np.minimum(low + np.searchsorted(best[low:m] + s[low:m], s[ends]), ends - 1)
        before = np.maximum(cross - 1, low)
        worst = np.minimum(np.maximum(best[cross], s[ends] - s[cross]), np.maximum(best[before], s[ends] - s[before]))
        # the first cut whose last part is no greater: sums of fractions are rounded, so the place before is tried too
        at = np.maximum(low, np.searchsorted(s, s[ends] - worst) - 1)
        for _ in range(2):
            at += np.maximum(best[at], s[ends] - s[at]) > worst
        from_ = np.zeros(m + 1, int)
        from_[ends] = at
        back.append(from_)
        best = np.concatenate([np.full(k, np.inf), worst])
    out, e = [], m
    for from_ in reversed(back):
        e = int(from_[e])
        out.append(e)
    return out[::-1], float(best[m]) if m else 0.0


def split_greedy(costs: Sequence[float], n: int) -> list[int]:
    """Two passes: the mean part, then cuts where the running part is nearest to it."""
    m = len(costs)
    n = max(1, min(n, m))
    mean, out, run = sum(costs) / n, [], 0.0
    for i, c in enumerate(costs):
        left, parts = m - i, n - len(out)
        if parts > 1 and run > 0 and (left < parts or abs(run - mean) <= abs(run + c - mean) or left == parts - 1):
            out.append(i)
            run = 0.0
        run += c
    return out


def split_bisect(costs: Sequence[float], n: int, steps: int = 60) -> float:
    """The least greatest part, by bisection on it."""
    low, high = float(max(costs)), float(sum(costs))

    def parts(limit: float) -> int:
        k, run = 1, 0.0
        for c in costs:
            if run + c > limit:
                k, run = k + 1, 0.0
            run += c
        return k

    for _ in range(steps):
        mid = (low + high) / 2
        low, high = (low, mid) if parts(mid) <= n else (mid, high)
    return high


def split_greedy_rows(costs: DataFrame, n: int, blocks: int | None = None) -> DataFrame:
    """g_ord and part for more tiles than a driver holds: prefix sums by blocks, then inside each block.

    Blocks are as many as the session's shuffle partitions, 64 at least, so each stays one small task's.
    """
    blocks = blocks or max(64, int(costs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    size = F.greatest(F.lit(1).cast("long"), idiv(costs.select(F.max("g_ord")).first()[0] * F.lit(1) + blocks, blocks))
    cut = costs.withColumn("_b", idiv(F.col("g_ord"), size))
    sums = cut.groupBy("_b").agg(F.sum("cost_milli").alias("_s"))
    before = sums.select("_b", (F.sum("_s").over(Window.orderBy("_b")) - F.col("_s")).alias("_before"), F.sum("_s").over(Window.partitionBy(F.lit(0))).alias("_total"))
    run = F.sum("cost_milli").over(Window.partitionBy("_b").orderBy("g_ord")) - F.col("cost_milli")
    middle = (F.col("_before") + run) * 2 + F.col("cost_milli")
    return cut.join(F.broadcast(before), "_b").select("g_ord", "cost_milli", F.least(F.lit(n - 1).cast("long"), idiv(middle * n, F.col("_total") * 2)).alias("part"))


def choose_solver(m: int, n: int, budget: float = 5e7) -> str:
    return "dp" if n * m * m <= budget else "greedy"


def auto(view: View, size: Sizes, n: int, where: Column, *, every: int = 100, work: float = 1.0, budget: float | None = None, most: int = 1_000_000) -> list[int]:
    """Separators from sampled costs. Costs of up to `most` tiles are split on the driver, by the optimum unless a `budget` is given that `choose_solver` finds too small; of more, only the n separators get there."""
    m = int(np.prod(tiles(view.slab, spread(size, view.rank))))
    costs = tile_costs(view, size, tile_density(view, size, where, every), work=work)
    if m > most:
        firsts = split_greedy_rows(costs, n).groupBy("part").agg(F.min("g_ord").alias("g")).orderBy("part").collect()
        return [r.g for r in firsts[1:]]
    listed = [r.cost_milli for r in costs.orderBy("g_ord").collect()]
    return split_dp(listed, n)[0] if budget is None or choose_solver(m, n, budget) == "dp" else split_greedy(listed, n)
