"""Partitionings of the grid, what they are measured by, and work that runs under them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracles as O
from .. import views as V
from ..functions.aggs import COUNT, FIVE
from ..model import View
from ..operators.grid import grid_agg, placed, trimmed_mean, two_phase
from ..plans import measures, partition, run
from .registry import TWO, add

SIZE, PARTS, EVERY = (12, 20), 4, 7
WAYS = {
    "coarse": dict(strategy="coarse"),
    "rows": dict(strategy="coarse", cut="rows"),
    "fine": dict(strategy="fine"),
    "hybrid_coarse": dict(strategy="hybrid"),
    "hybrid_fine": dict(strategy="hybrid", leftover="fine"),
}


def way_sql(way: str, size: tuple[int, int] = SIZE, n: int = PARTS) -> str:
    return O.parts(size, n, "hybrid" if way.startswith("hybrid") else way, "fine" if way.endswith("fine") else "coarse")


def labelled(s: SparkSession, d: str, way: str, view: View | None = None) -> DataFrame:
    return partition.label(view or V.orders2d(s, d), SIZE, PARTS, **WAYS[way])


def auto_labelled(v: View, size: tuple[int, int] = SIZE, n: int = PARTS) -> DataFrame:
    return partition.label(v, size, n, "auto", separators=partition.auto(v, size, n, F.col("keep"), every=EVERY))


def _maps() -> None:
    cut = ", per AS (SELECT g_ord, count(DISTINCT part) AS p FROM {0} GROUP BY 1) SELECT count(*) FILTER (WHERE p > 1) AS cut_tiles, CAST(sum(p) AS BIGINT) AS partials, count(*) AS tiles FROM per"
    runs = ", gaps AS (SELECT part, o_orderkey - lag(o_orderkey) OVER (PARTITION BY part ORDER BY o_orderkey) AS gap FROM {0}) SELECT part, count(*) FILTER (WHERE gap IS NULL OR gap <> 1) AS runs FROM gaps GROUP BY 1"
    places = " SELECT part, g_ord, count(*) AS cells FROM {0} GROUP BY ALL"

    def runs_of(s: SparkSession, d: str, way: str) -> DataFrame:
        v = V.orders2d(s, d)
        return measures.contiguous_runs(v, labelled(s, d, way, v))

    for way in WAYS:
        sql = way_sql(way)
        add(f"part_{way}_map", lambda s, d, w=way: labelled(s, d, w).groupBy("part", "g_ord").agg(F.count("*").alias("cells")), sql + places.format("p"))
        add(f"grid_{way}", lambda s, d, w=way: two_phase(labelled(s, d, w), ["g0", "g1"], FIVE), O.grid("orders2d", SIZE))
        add(f"cut_tiles_{way}", lambda s, d, w=way: measures.cut_tiles(labelled(s, d, w)), sql + cut.format("p"))
        add(f"contiguous_runs_{way}", lambda s, d, w=way: runs_of(s, d, w), sql + runs.format("p"))
    add("two_phase_grid", lambda s, d: two_phase(placed(labelled(s, d, "fine"), PARTS), ["g0", "g1"], FIVE, reduce_on="one"), O.grid("orders2d", SIZE))

    auto = O.auto_parts(SIZE, PARTS, "high")
    add("part_auto_map", lambda s, d: auto_labelled(V.skewed(s, d, "high")).groupBy("part", "g_ord").agg(F.count("*").alias("cells")), auto + places.format("pa"))
    add("cut_tiles_auto", lambda s, d: measures.cut_tiles(auto_labelled(V.skewed(s, d, "high"))), auto + cut.format("pa"))

    def auto_runs(s: SparkSession, d: str) -> DataFrame:
        v = V.skewed(s, d, "high")
        return measures.contiguous_runs(v, auto_labelled(v))

    add("contiguous_runs_auto", auto_runs, auto + runs.format("pa"))
    add("filter_factors_auto", lambda s, d: measures.filter_factors(auto_labelled(V.skewed(s, d, "high")), F.col("keep")), auto + factors_sql("high", "pa"))


def factors_sql(level: str, cells: str) -> str:
    return (
        f", f AS (SELECT part, count(*) AS cells, count(*) FILTER (WHERE {O.keep(level)}) AS passing FROM {cells} GROUP BY 1)"
        ", f2 AS (FROM f UNION ALL SELECT -1, CAST(sum(cells) AS BIGINT), CAST(sum(passing) AS BIGINT) FROM f) SELECT part, cells, passing, passing / cells AS share FROM f2"
    )


def _placed() -> None:
    """Work that runs under a strategy, and the decider in the loop."""
    kept = O.grid("orders2d", SIZE, where=O.keep("high"))
    for strategy in ("coarse", "fine", "hybrid", "auto", "decide"):
        name = "grid_auto" if strategy == "auto" else "grid_decide" if strategy == "decide" else f"grid_by_{strategy}"
        add(name, lambda s, d, k=strategy: grid_agg(V.skewed(s, d, "high"), SIZE, FIVE, where=F.col("keep"), strategy=k, n_parts=PARTS, every=EVERY), kept)
    for strategy in ("coarse", "hybrid", "auto", "decide"):
        add(f"udaf_by_{strategy}", lambda s, d, k=strategy: run.grid_udaf_by(V.skewed(s, d, "high"), (10, 20), trimmed_mean, "trimmed", strategy=k, n_parts=PARTS, every=EVERY), O.trimmed("orders2d", (10, 20)))

    def tasks(s: SparkSession, d: str) -> DataFrame:
        """Rows of each task against the map."""
        v = V.skewed(s, d, "high")
        rows = placed(auto_labelled(v), PARTS)
        return rows.groupBy(F.spark_partition_id().cast("long").alias("task"), "part").agg(F.count("*").alias("cells"))

    add("placed_rows_auto", tasks, O.auto_parts(SIZE, PARTS, "high") + " SELECT part AS task, part, count(*) AS cells FROM pa GROUP BY ALL")


def _splits() -> None:
    dens = O.sampled(SIZE, PARTS, "high", EVERY)
    density = lambda s, d: partition.tile_density(V.skewed(s, d, "high"), SIZE, F.col("keep"), EVERY)
    add("sample_density", density, dens + " SELECT * FROM q")

    def cost_of(s: SparkSession, d: str) -> DataFrame:
        v = V.skewed(s, d, "high")
        return partition.tile_costs(v, SIZE, partition.tile_density(v, SIZE, F.col("keep"), EVERY))

    add("tile_cost", cost_of, dens + " SELECT g_ord, cost_milli FROM w")
    prefix = dens + ", y AS (SELECT *, sum(cost_milli) OVER (ORDER BY g_ord) - cost_milli AS pre, sum(cost_milli) OVER () AS t FROM w)"
    add("split_greedy_prefix", lambda s, d: partition.split_greedy_rows(cost_of(s, d), PARTS), prefix + f" SELECT g_ord, cost_milli, CAST(least({PARTS - 1}, ((pre * 2 + cost_milli) * {PARTS}) // (t * 2)) AS BIGINT) AS part FROM y")

    def error(s: SparkSession, d: str) -> DataFrame:
        v = V.skewed(s, d, "high")
        full = partition.label(v, SIZE, PARTS, "fine").groupBy("g_ord").agg(F.count("*").alias("cells"), F.count_if("keep").alias("passing"))
        off = F.abs(F.col("n_pass") / F.col("n_samp") - F.col("passing") / F.col("cells"))
        return density(s, d).join(full, "g_ord").select("g_ord", F.round(off, 9).alias("err"))

    exact = f", e AS (SELECT g_ord, count(*) AS cells, count(*) FILTER (WHERE {O.keep('high')}) AS passing FROM p GROUP BY 1)"
    add("density_error", error, dens + exact + " SELECT g_ord, round(abs(n_pass / n_samp - passing / cells), 9) AS err FROM e JOIN q USING (g_ord)")

    def dp(s: SparkSession, d: str) -> DataFrame:
        rows = grid_agg(V.skewed(s, d, "high"), (10, 100), (COUNT,), where=F.col("keep")).orderBy("g0").collect()
        full = {r.g0: r.cnt for r in rows}
        costs = [full.get(i, 0) for i in range(max(full) + 1)]
        return s.createDataFrame([(len(costs), int(partition.split_dp(costs, 4)[1]))], "tiles int, bottleneck long")

    few = (
        O.cells("orders2d")
        + f", g AS (SELECT (x - lo0) // 10 AS i, count(*) AS w FROM cells, s WHERE {O.keep('high')} GROUP BY 1), m AS (SELECT max(i) + 1 AS m FROM g),"
        + " r AS (SELECT CAST(i AS BIGINT) AS i, coalesce(w, 0) AS w FROM (SELECT unnest(range((SELECT m FROM m))) AS i) LEFT JOIN g USING (i)),"
        + " pre AS (SELECT i + 1 AS i, sum(w) OVER (ORDER BY i) AS t FROM r UNION ALL SELECT 0, 0)"
        + " SELECT CAST(any_value(m) AS INT) AS tiles, CAST(min(greatest(a.t, b.t - a.t, c.t - b.t, e.t - c.t)) AS BIGINT) AS bottleneck"
        + " FROM pre a, pre b, pre c, pre e, m WHERE a.i > 0 AND a.i < b.i AND b.i < c.i AND c.i < m AND e.i = m"
    )
    add("split_dp", dp, few)

    def quality(s: SparkSession, d: str) -> DataFrame:
        costs = [r.cost_milli for r in cost_of(s, d).orderBy("g_ord").collect()]
        seps, best = partition.split_dp(costs, PARTS)
        cut = [0, *partition.split_greedy(costs, PARTS), len(costs)]
        greedy = max(sum(costs[a:b]) for a, b in zip(cut, cut[1:], strict=False))
        return s.createDataFrame([(len(seps) + 1, float(best), float(greedy), greedy / best, best * PARTS / sum(costs))], "parts int, dp double, greedy double, greedy_over_dp double, dp_over_mean double")

    # the greedy pass has no SQL of its own: tests hold it against the optimum
    add("split_quality", quality)
    add("split_greedy", lambda s, d: s.createDataFrame([(i,) for i in partition.split_greedy([r.cost_milli for r in cost_of(s, d).orderBy("g_ord").collect()], PARTS)], "first_tile int"))


def paper_workload(level: str) -> tuple[str, int]:
    """The workload that a skew level belongs to, and its number of parts."""
    n = len(V.SKEW[level][1])
    return ("w1" if n == 2 else "w2" if level.startswith("c") else "w3"), n


def _skews() -> None:
    size = (6, 10)
    table = ", held AS (SELECT part, count(*) FILTER (WHERE {0}) AS passing FROM {1} GROUP BY 1) SELECT max(passing) AS most, CAST(sum(passing) AS BIGINT) AS passing, count(*) AS parts, max(passing) * count(*) / CAST(sum(passing) AS BIGINT) AS imbalance FROM held"
    for level in V.SKEW:
        workload, n = paper_workload(level)
        for way in ("coarse", "fine", "hybrid_coarse"):
            add(
                f"{workload}_{level}_imbalance_{way}",
                lambda s, d, l=level, w=way, n=n: measures.imbalance(partition.label(V.skewed(s, d, l), size, n, **WAYS[w]), F.col("keep")),
                way_sql(way.split("_")[0], size, n) + table.format(O.keep(level), "p"),
            )
        add(
            f"{workload}_{level}_imbalance_auto",
            lambda s, d, l=level, n=n: measures.imbalance(auto_labelled(V.skewed(s, d, l), size, n), F.col("keep")),
            O.auto_parts(size, n, level) + table.format(O.keep(level), "pa"),
        )
        add(
            f"filter_factors_{level}",
            lambda s, d, l=level, n=n: measures.filter_factors(partition.label(V.skewed(s, d, l), size, n, "coarse", cut="rows"), F.col("keep")),
            O.parts(size, n, "rows") + factors_sql(level, "p"),
        )
        for tile in ((6, 10), (12, 10), (18, 10)) if n == 2 else ((10, 20),):
            add(f"w_{level}_grid_{tile[0] * tile[1]}", lambda s, d, l=level, z=tile: grid_agg(V.skewed(s, d, l), z, FIVE, where=F.col("keep")), O.grid("orders2d", tile, where=O.keep(level)))
    for way in ("coarse", "fine", "hybrid_coarse"):
        add("w6_grid" if way == "coarse" else f"w6_grid_{way}", lambda s, d, w=way: two_phase(labelled(s, d, w), ["g0", "g1"], TWO), O.grid("orders2d", SIZE, O.SIMPLE))


def register() -> None:
    _maps()
    _placed()
    _splits()
    _skews()
