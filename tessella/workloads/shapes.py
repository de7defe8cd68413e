"""The four shapes: grid, sliding, nested and ring groups, by every method."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .. import oracles as O
from .. import views as V
from ..functions.aggs import APPROX_DISTINCT, AVG, COUNT, DISTINCT, FIVE, MAX, MEDIAN, MIN, STDDEV, SUM, VALUES, VARIANCE, approx_percentile, histogram, percentile
from ..model import Slab, View
from ..operators import rings
from ..operators.grid import grid_agg, grid_udaf, pairwise_difference, trimmed_mean
from ..operators.sliding import moving_average, sliding_agg, sliding_weighted
from .registry import TILE, TWO, add


def _grids() -> None:
    for name, view, size in (
        ("grid_all_orders2d", "orders2d", TILE), ("grid_part1d", "part1d", (64,)), ("grid_cust1d", "cust1d", (37,)), ("grid_orders3d", "orders3d", (4, 10, 7)), ("grid_hist_ship2d", "ship2d", (30, 10)),
        ("grid_lines2d", "lines2d", (50, 3)), ("grid_ev2d", "ev2d", (24, 10)), ("grid_conv2d", "conv2d", (10, 2)), ("grid_pages1d", "pages1d", (16,)), ("grid_embed2d", "embed2d", (50, 16)), ("w2_missing_docs", "docs1d_masked", (40,)),
    ):
        add(name, lambda s, d, v=view, z=size: grid_agg(getattr(V, v)(s, d), z, FIVE), O.grid(view, size))
    o = V.orders2d
    add("grid_sum_orders2d", lambda s, d: grid_agg(o(s, d), TILE, TWO, bounds=True), O.grid("orders2d", TILE, O.SIMPLE, bounds=True))
    add("grid_edge_clip", lambda s, d: grid_agg(o(s, d), (7, 13), TWO, bounds=True), O.grid("orders2d", (7, 13), O.SIMPLE, bounds=True))
    add("grid_edge_drop", lambda s, d: grid_agg(o(s, d), (7, 13), TWO, edge="drop"), O.grid("orders2d", (7, 13), O.SIMPLE, edge="drop"))
    for share in (0.125, 0.25, 0.5, 1.0):
        for size in ((2, 5), (5, 10), (10, 20)):
            name = f"w4_grid_{size[0] * size[1]}_{str(share).replace('.', '_')}"
            add(name, lambda s, d, h=share, z=size: (lambda v: grid_agg(v, z, FIVE, slab=v.slab.head(h)))(o(s, d)), O.grid("orders2d", size, head=share))
    add("grid_slab_orders2d", lambda s, d: grid_agg(o(s, d), (5, 5), TWO, slab=Slab((3, 11), (12, 77))), "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT (x - 3) // 5 AS g0, (y - 11) // 5 AS g1, count(c) AS cnt, CAST(sum(c) AS BIGINT) AS total FROM cells WHERE x BETWEEN 3 AND 12 AND y BETWEEN 11 AND 77 GROUP BY ALL")
    add("grid_filtered_orders2d", lambda s, d: grid_agg(o(s, d), TILE, FIVE, where=F.col("v") >= 250000), O.grid("orders2d", TILE, where="v >= 250000"))
    add("w3_threshold", lambda s, d: grid_agg(o(s, d), (12, 10), FIVE, where=F.col("v") >= 250000), O.grid("orders2d", (12, 10), where="v >= 250000"))
    add("grid_median", lambda s, d: grid_agg(o(s, d), TILE, (COUNT, MEDIAN)), O.grid("orders2d", TILE, ("cnt", "med")))
    add("grid_distinct", lambda s, d: grid_agg(V.ev2d(s, d), (24, 10), (COUNT, DISTINCT), "n"), O.grid("ev2d", (24, 10), ("cnt", "distinct_values")).replace("(c)", "(n)").replace("DISTINCT c", "DISTINCT n"))
    dev = lambda: F.round(F.stddev_samp("c") / 1e4, 4).alias("dev")
    add("grid_stddev", lambda s, d: (lambda v: v.df.groupBy((F.col("x") - v.slab.lo[0]).cast("long").alias("g0")).agg(dev()))(o(s, d)), O.cells("orders2d") + " SELECT x - lo0 AS g0, round(stddev_samp(c) / 1e4, 4) AS dev FROM cells, s GROUP BY 1")
    add("grid_agg_filter", lambda s, d: o(s, d).df.groupBy((F.col("x") / 10).cast("long").alias("g0")).agg(F.count_if(F.col("v") > 200000).alias("n_high"), F.sum(F.when(F.col("y") < 50, F.col("c"))).alias("left_total")), "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT x // 10 AS g0, count(*) FILTER (WHERE v > 200000) AS n_high, CAST(sum(c) FILTER (WHERE y < 50) AS BIGINT) AS left_total FROM cells GROUP BY 1")
    add("grid_having", lambda s, d: grid_agg(o(s, d), TILE, TWO).where("total > 5000000000"), O.grid("orders2d", TILE, O.SIMPLE, having=" HAVING sum(c) > 5000000000"))
    add("grid_udaf_trimmed_mean", lambda s, d: grid_udaf(o(s, d), TILE, trimmed_mean, "trimmed"), O.trimmed("orders2d", TILE))
    few = O.cells("orders2d") + " SELECT (x - lo0) // 10 AS g0, (y - lo1) // 20 AS g1, "
    add("grid_variance", lambda s, d: grid_agg(o(s, d), TILE, (VARIANCE, STDDEV)).select("g0", "g1", *[F.round(F.col(n) / 1e6, 3).alias(n) for n in ("var", "dev")]), few + "round(var_samp(c) / 1e6, 3) AS var, round(stddev_samp(c) / 1e6, 3) AS dev FROM cells, s GROUP BY ALL")
    add("grid_variance_merged", lambda s, d: grid_agg(o(s, d), TILE, (VARIANCE, STDDEV), strategy="fine", n_parts=3).select("g0", "g1", *[F.round(F.col(n) / 1e6, 3).alias(n) for n in ("var", "dev")]), few + "round(var_samp(c) / 1e6, 3) AS var, round(stddev_samp(c) / 1e6, 3) AS dev FROM cells, s GROUP BY ALL")
    add("grid_percentile", lambda s, d: grid_agg(o(s, d), TILE, (percentile(0.9, "p90"), percentile(0.25, "p25"))), few + "quantile_cont(c, 0.9) AS p90, quantile_cont(c, 0.25) AS p25 FROM cells, s GROUP BY ALL")
    add("grid_histogram", lambda s, d: grid_agg(o(s, d), TILE, histogram(0, 50_000_000, 5)), few + ", ".join(f"count(*) FILTER (WHERE c >= {b * 10_000_000} AND c < {(b + 1) * 10_000_000}) AS bin{b}" for b in range(5)) + " FROM cells, s GROUP BY ALL")
    add("grid_values", lambda s, d: grid_agg(o(s, d), (2, 5), (VALUES,)).select("g0", "g1", F.array_join("cells", ",").alias("cells")), O.cells("orders2d") + " SELECT (x - lo0) // 2 AS g0, (y - lo1) // 5 AS g1, string_agg(CAST(c AS VARCHAR), ',' ORDER BY c) AS cells FROM cells, s GROUP BY ALL")
    # approximate by definition: tests hold them against their stated errors
    add("grid_approx", lambda s, d: grid_agg(o(s, d), TILE, (APPROX_DISTINCT, approx_percentile(0.5, "about_median"))))
    doubles = O.cells("orders2d") + " SELECT (x - lo0) // 10 AS g0, (y - lo1) // 20 AS g1, count(v) AS cnt, min(v) AS low, max(v) AS high, round(sum(v), 3) AS total FROM cells, s GROUP BY ALL"
    add("grid_double", lambda s, d: grid_agg(o(s, d), TILE, (COUNT, MIN, MAX, SUM), "v").withColumn("total", F.round("total", 3)), doubles)
    pairs = O.cells("orders2d") + ", b AS (SELECT (x - lo0) // 2 AS g0, (y - lo1) // 10 AS g1, c FROM cells, s), r AS (SELECT *, row_number() OVER (PARTITION BY g0, g1 ORDER BY c) AS i FROM b) SELECT a.g0, a.g1, CAST(sum(abs(a.c - b.c)) AS DOUBLE) AS spread FROM r a JOIN r b ON a.g0 = b.g0 AND a.g1 = b.g1 AND a.i < b.i GROUP BY ALL"
    add("grid_pairwise_quadratic", lambda s, d: grid_udaf(o(s, d), (2, 10), pairwise_difference, "spread"), pairs)
    add("value_grouping", lambda s, d: V.read(s, d, "orders").groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(V.cents("o_totalprice")).alias("total")), "SELECT o_orderpriority, count(*) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS total FROM orders GROUP BY 1")


def _halves(s: SparkSession, d: str) -> View:
    """orders2d with a double value h."""
    v = V.orders2d(s, d)
    return View(v.df.withColumn("h", F.col("o_orderkey") % 1000 / 2), v.dims, v.slab, v.stored)


def _slides() -> None:
    o = V.orders2d
    for method in ("all_reuse", "naive", "data_reuse", "frame"):
        add(f"slide_{method}", lambda s, d, m=method: sliding_agg(o(s, d), 3, FIVE, method=m, chunk=25), O.slide("orders2d", (3, 3)))
    three = (COUNT, SUM, AVG)
    add("slide_prefix", lambda s, d: sliding_agg(o(s, d), 3, three, method="prefix"), O.slide("orders2d", (3, 3), ("cnt", "total", "mean")))
    halves = O.cells("orders2d").replace("AS c,", "AS cents, o_totalprice > 0 AS some,").replace("WITH cells AS (SELECT", "WITH cells AS (SELECT o_orderkey % 1000 / 2 AS c,")
    for method in ("all_reuse", "data_reuse", "frame", "prefix", "halo", "stitch", "naive"):  # halves are exact in binary
        names = ("cnt", "total", "mean") if method == "prefix" else O.FIVE
        add(f"slide_double_{method}", lambda s, d, m=method: sliding_agg(_halves(s, d), 3, three if m == "prefix" else FIVE, "h", method=m, chunk=25), O.slide("orders2d", (3, 3), names).replace(O.cells("orders2d"), halves).replace("CAST(sum(c) AS BIGINT)", "sum(c)"))
    add("slide3x3_sum_orders2d", lambda s, d: sliding_agg(o(s, d), 3, TWO), O.slide("orders2d", (3, 3), O.SIMPLE))
    add("slide_clip", lambda s, d: sliding_agg(o(s, d), 3, FIVE, edge="clip"), O.slide("orders2d", (3, 3), edge="clip"))
    add("slide_stride2", lambda s, d: sliding_agg(o(s, d), (4, 3), FIVE, stride=2), O.slide("orders2d", (4, 3), stride=2))
    add("slide_stride_dims", lambda s, d: sliding_agg(o(s, d), (4, 3), FIVE, stride=(3, 1)), O.slide("orders2d", (4, 3), stride=(3, 1)))
    add("slide_stride_eq_size", lambda s, d: sliding_agg(o(s, d), (5, 10), FIVE, stride=(5, 10)), O.slide("orders2d", (5, 10), stride=(5, 10)))
    add("slide_gap", lambda s, d: sliding_agg(o(s, d), (2, 3), FIVE, stride=(5, 7)), O.slide("orders2d", (2, 3), stride=(5, 7)))
    add("slide_avg_part1d", lambda s, d: moving_average(V.part1d(s, d), 7, FIVE), O.slide("part1d", (7,), edge="clip"))
    add("slide_avg_ev1d", lambda s, d: sliding_agg(V.ev1d(s, d), 24, FIVE, edge="valid"), O.slide("ev1d", (24,)))
    add("slide_orders3d", lambda s, d: sliding_agg(V.orders3d(s, d), (2, 3, 4), FIVE, stride=(1, 2, 2)), O.slide("orders3d", (2, 3, 4), stride=(1, 2, 2)))
    add("slide_median_naive", lambda s, d: sliding_agg(o(s, d), 3, (MEDIAN,), stride=3, method="naive"), O.slide("orders2d", (3, 3), ("med",), stride=3))
    kernel = ((1, 2, 1), (2, 4, 2), (1, 2, 1))
    weights = ", ".join(f"({i}, {j}, {w})" for i, r in enumerate(kernel) for j, w in enumerate(r))
    add("slide_gauss3x3", lambda s, d: sliding_weighted(o(s, d), kernel), O.cells("orders2d", extra=f", k(i, j, w) AS (VALUES {weights})") + " SELECT x - i AS a0, y - j AS a1, CAST(sum(c * w) AS BIGINT) AS weighted, CAST(sum(w) AS BIGINT) AS weight, CAST(sum(c * w) AS BIGINT) / CAST(sum(w) AS BIGINT) AS smooth FROM cells, s, k WHERE x - i BETWEEN lo0 AND lo0 + n0 - 3 AND y - j BETWEEN lo1 AND lo1 + n1 - 3 GROUP BY ALL")
    for g in (3, 5, 7):
        for share in (0.125, 0.25, 0.5, 1.0):
            add(f"w5_slide_{g}_{str(share).replace('.', '_')}", lambda s, d, g=g, h=share: (lambda v: sliding_agg(v, g, TWO, slab=v.slab.head(h)))(o(s, d)), O.slide("orders2d", (g, g), O.SIMPLE, head=share))
    for method in ("naive", "data_reuse", "all_reuse"):
        for g in (3, 5, 7):
            add(f"w9_slide_{method}" + ("" if g == 5 else f"_{g}"), lambda s, d, m=method, g=g: sliding_agg(V.embed2d(s, d), g, TWO, method=m), O.slide("embed2d", (g, g), O.SIMPLE))
            add(f"w9_orders_{method}_{g}", lambda s, d, m=method, g=g: sliding_agg(o(s, d), g, TWO, method=m), O.slide("orders2d", (g, g), O.SIMPLE))
    for name, view, size, edge in (("ship2d", "ship2d", (7, 4), "valid"), ("ev2d", "ev2d", (6, 5), "clip"), ("lines2d", "lines2d", (3, 3), "valid")):
        for method in ("frame", "prefix", "all_reuse"):
            names = ("cnt", "total", "mean") if method == "prefix" else O.FIVE
            add(f"slide_sparse_{name}_{method}", lambda s, d, v=view, z=size, e=edge, m=method: sliding_agg(getattr(V, v)(s, d), z, three if m == "prefix" else FIVE, method=m, edge=e), O.slide(view, size, names, edge=edge))


def _rings() -> None:
    o, r = V.orders2d, (15, 10)
    for method in ("all_reuse", "data_reuse", "naive"):
        add(f"hier_{method}", lambda s, d, m=method: rings.hierarchical_agg(o(s, d), r, r, FIVE, method=m), O.nested("orders2d", r, r))
        add(f"circ_{method}", lambda s, d, m=method: rings.circular_agg(o(s, d), r, r, FIVE, method=m), O.circular("orders2d", r, r))
        big = dict(radius=(38, 26), step=(2, 1), max_levels=16)
        add(f"w10_hier_{method}", lambda s, d, m=method: rings.hierarchical_agg(o(s, d), aggs=FIVE, method=m, **big), O.nested("orders2d", (38, 26), (2, 1), most=16))
        add(f"w11_circ_{method}", lambda s, d, m=method: rings.circular_agg(o(s, d), aggs=FIVE, method=m, **big), O.circular("orders2d", (38, 26), (2, 1), most=16))
    for shape, sql in (("hier", O.nested), ("circ", O.circular)):
        agg = rings.hierarchical_agg if shape == "hier" else rings.circular_agg
        add(f"{shape}_bounds", lambda s, d, f=agg: f(o(s, d), (7, 4), (5, 3), TWO, bounds=True), O.ring_bounds(sql("orders2d", (7, 4), (5, 3), O.SIMPLE), (7, 4), (5, 3)))
    for method in ("all_reuse", "data_reuse", "naive"):
        add(f"circ_euclid_{method}", lambda s, d, m=method: rings.circular_agg(V.orders2d(s, d), 4, 6, FIVE, metric="euclid", boundary="clip", method=m), O.circular("orders2d", (4, 4), (6, 6), metric="euclid", boundary="clip"))
    add("hier_sum_orders2d", lambda s, d: rings.hierarchical_agg(o(s, d), r, r, TWO), O.nested("orders2d", r, r, O.SIMPLE))
    add("hier_minmax_embed2d", lambda s, d: rings.hierarchical_agg(V.embed2d(s, d), 4, 4, (MIN, MAX)), O.nested("embed2d", (4, 4), (4, 4), ("low", "high")))
    add("hier_part1d", lambda s, d: rings.hierarchical_agg(V.part1d(s, d), 50, 50, FIVE), O.nested("part1d", (50,), (50,)))
    add("circ_sum_orders2d", lambda s, d: rings.circular_agg(o(s, d), r, r, TWO), O.circular("orders2d", r, r, O.SIMPLE))
    add("circ_table1_literal", lambda s, d: rings.circular_agg(o(s, d), r, r, TWO, include_core=False), O.circular("orders2d", r, r, O.SIMPLE, core=False))
    add("circ_clip", lambda s, d: rings.circular_agg(o(s, d), (7, 9), (11, 6), FIVE, boundary="clip"), O.circular("orders2d", (7, 9), (11, 6), boundary="clip"))
    add("circ_euclid_embed2d", lambda s, d: rings.circular_agg(V.embed2d(s, d), 3, 5, FIVE, metric="euclid"), O.circular("embed2d", (3, 3), (5, 5), metric="euclid"))
    add("circ_orders3d", lambda s, d: rings.circular_agg(V.orders3d(s, d), (1, 4, 2), (1, 4, 2), FIVE), O.circular("orders3d", (1, 4, 2), (1, 4, 2)))
    add("circ_by_difference", lambda s, d: rings.rings_by_difference(rings.hierarchical_agg(o(s, d), r, r, TWO)), O.circular("orders2d", r, r, O.SIMPLE))


def register() -> None:
    _grids()
    _slides()
    _rings()
