"""Doubles, sparse arrays, strides and edges by every method, against plain loops."""

import contextlib
import io
import itertools
import random

import numpy as np
import pytest

from tessella.functions.aggs import APPROX_DISTINCT, AVG, COUNT, FIVE, STDDEV, SUM, VARIANCE, approx_percentile, histogram
from tessella.model import Slab, View
from tessella.operators import chunked, kmeans, rings
from tessella.operators.blocks import KERNELS, Boxes
from tessella.operators.grid import grid_agg, pairwise_difference
from tessella.operators.sliding import boxes_of, slide_halo, slide_stitch, slide_tiles, sliding_agg
from tessella.plans import run
from tessella.sources.tile_files import read_tiles, write_tiles


def array(spark, extent, kind, share, seed):
    """A view with a corner off zero, and its cells by coordinates."""
    rng = random.Random(seed)
    lo = tuple(3 + i for i in range(len(extent)))
    dims = ("x", "y", "z")[: len(extent)]
    cells = {tuple(a + l for a, l in zip(p, lo)): rng.randint(-50, 50) if kind == "long" else rng.uniform(-1, 1) for p in itertools.product(*map(range, extent)) if rng.random() < share}
    df = spark.createDataFrame([(*p, v) for p, v in cells.items()], ", ".join(f"{d} long" for d in dims) + f", c {kind}").repartition(3)
    return View(df, dims, Slab(lo, tuple(l + e - 1 for l, e in zip(lo, extent)))), cells


def five(values):
    return (len(values), sum(values), sum(values) / len(values), min(values), max(values))


def same(df, want, keys, n=5):
    got = {tuple(r[:keys]): tuple(r[keys : keys + n]) for r in df.collect()}
    assert set(got) == set(want)
    assert all(np.allclose(got[k], want[k][:n], atol=1e-9) for k in want)


def boxes(cells, slab, size, stride, edge):
    out = {}
    for a in itertools.product(*[range(l, h + 1 - (g - 1 if edge == "valid" else 0), s) for l, h, g, s in zip(slab.lo, slab.hi, size, stride)]):
        inside = [cells[p] for p in itertools.product(*[range(x, x + g) for x, g in zip(a, size)]) if p in cells]
        if inside:
            out[a] = five(inside)
    return out


@pytest.mark.parametrize("extent,size,stride,edge,share,kind", [((30,), (4,), (1,), "valid", 0.3, "double"), ((11, 13), (4, 3), (3, 2), "clip", 0.4, "double"), ((11, 13), (3, 3), (1, 1), "valid", 1.0, "double"), ((4, 5, 6), (2, 3, 2), (1, 2, 1), "clip", 0.5, "long")])
def test_sliding(spark, extent, size, stride, edge, share, kind):
    v, cells = array(spark, extent, kind, share, 7)
    want = boxes(cells, v.slab, size, stride, edge)
    for method in ("all_reuse", "data_reuse", "frame", "prefix", "halo", "stitch", "naive"):
        aggs = (COUNT, SUM, AVG) if method == "prefix" else FIVE
        same(sliding_agg(v, size, aggs, stride=stride, edge=edge, method=method, chunk=4), want, len(extent), len(aggs))


def test_sparse_line(spark):
    v = View(spark.createDataFrame([(0, 10), (1, 20), (5, 30), (6, 40)], "x long, c long"), ("x",), Slab((0,), (6,)))
    for method in ("all_reuse", "frame", "prefix", "data_reuse", "halo", "stitch", "naive"):
        assert {r.a0: r.total for r in sliding_agg(v, 3, (SUM,), method=method).collect() if r.a0 < 5} == {0: 30, 1: 20, 3: 30, 4: 70}


def test_sliding_far_apart_and_repeated_cells(spark):
    """Cells too far apart for a dense block, and several rows of one cell."""
    rows = [(0, 0, 1), (0, 0, 5), (10**7, 10**7, 3), (10**7 + 1, 10**7, 4)]
    v = View(spark.createDataFrame(rows, "x long, y long, c long"), ("x", "y"), Slab((0, 0), (2 * 10**7, 2 * 10**7)))
    got = {(r.a0, r.a1): (r.cnt, r.total) for r in sliding_agg(v, 2, (COUNT, SUM), method="all_reuse").collect()}
    assert got[0, 0] == (2, 6) and got[10**7, 10**7] == (2, 7) and got[10**7 - 1, 10**7 - 1] == (1, 3) and len(got) == 7


def test_nothing_to_slide_over(spark):
    v, _ = array(spark, (3, 3), "long", 1.0, 1)
    for method in ("all_reuse", "halo", "stitch", "naive"):
        assert sliding_agg(v, 5, FIVE, method=method).count() == 0
        assert sliding_agg(View(v.df.where("false"), v.dims, Slab((0, 0), (-1, -1))), 2, FIVE, method=method).count() == 0


def test_kernels_agree():
    rng = np.random.default_rng(0)
    block, there = rng.integers(-9, 9, (9, 12)), rng.random((9, 12)) < 0.6
    b = Boxes((0, 0), (5, 3), (2, 1), (3, 10))
    made = {k: b.of_block(block, there, (0, 0), ("count", "sum"), k) for k in KERNELS}
    assert all(all((x == y).all() for x, y in zip(made["visit"], made[k], strict=True)) for k in KERNELS)


def test_rings(spark):
    for extent, metric in (((9, 12), "box"), ((10, 7), "box"), ((11, 11), "euclid")):
        v, cells = array(spark, extent, "double", 0.8, 5)
        mid = [l + h for l, h in zip(v.slab.lo, v.slab.hi)]

        def level(p, mid=mid, metric=metric):
            far = [abs(2 * x - m) for x, m in zip(p, mid)]
            n = 0
            while (max(far) >= 2 * (1 + 2 * n)) if metric == "box" else (sum(f * f for f in far) >= 4 * (1 + 2 * n) ** 2):
                n += 1
            return n

        top = rings.last_level(v.slab, (1, 1), (2, 2))
        ring = {(n,): five([c for p, c in cells.items() if level(p) == n]) for n in range(top + 1)}
        for method in ("all_reuse", "data_reuse", "naive"):
            same(rings.circular_agg(v, 1, 2, FIVE, metric=metric, method=method), ring, 1)
            if metric == "box":
                same(rings.hierarchical_agg(v, 1, 2, FIVE, method=method), {(n,): five([c for p, c in cells.items() if level(p) <= n]) for n in range(top + 1)}, 1)
        for r in rings.hierarchical_agg(v, 1, 2, (COUNT,), bounds=True).collect():
            inside = [p for p in itertools.product(*[range(l, h + 1) for l, h in zip(v.slab.lo, v.slab.hi)]) if level(p) <= r.level]
            if metric == "box":
                assert (r.lo0, r.hi0, r.lo1, r.hi1) == (min(p[0] for p in inside), max(p[0] for p in inside), min(p[1] for p in inside), max(p[1] for p in inside))


def test_chunks_of_doubles(spark, tmp_path):
    v, cells = array(spark, (17, 11), "double", 0.7, 3)
    paths = {}
    for name, halo in (("plain", None), ("halo", (2, 2))):
        paths[name] = str(tmp_path / name)
        write_tiles(v, (4, 5), paths[name], halo=halo, files=3)
    tiles = read_tiles(spark, paths["plain"])
    assert {(r.x, r.y): r.c for r in chunked.to_cells(tiles, v.dims).collect()} == cells
    part = Slab((5, 6), (14, 13))
    for slab in (v.slab, part):
        want = {}
        for (x, y), c in cells.items():
            if slab.lo[0] <= x <= slab.hi[0] and slab.lo[1] <= y <= slab.hi[1]:
                want.setdefault(((x - slab.lo[0]) // 3, (y - slab.lo[1]) // 4), []).append(c)
        for buffer in (1, 50, 10**6):
            same(chunked.chunked_grid_agg(tiles, slab, (3, 4), FIVE, buffer_cells=buffer), {k: five(c) for k, c in want.items()}, 2)
        inside = {p: c for p, c in cells.items() if all(l <= a <= h for a, l, h in zip(p, slab.lo, slab.hi))}
        told = boxes(inside, slab, (3, 3), (1, 1), "valid")
        b = boxes_of(slab, (3, 3), (1, 1), "valid")
        same(slide_tiles(tiles, b, FIVE, slab), told, 2)
        same(slide_halo(read_tiles(spark, paths["halo"]), b, FIVE, slab), told, 2)
        same(slide_stitch(tiles, (4, 5), v.slab, b, FIVE, slab), told, 2)
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        chunked.chunks_for(tiles, part).explain("formatted")
    assert "GreaterThanOrEqual(hi0" in out.getvalue()


def test_a_large_chunk_takes_linear_time(spark):
    import time

    def seconds(n):
        v = View(spark.range(n).selectExpr("id div 100 AS x", "id % 100 AS y", "id AS c"), ("x", "y"), Slab((0, 0), (n // 100 - 1, 99)))
        t = time.perf_counter()
        assert chunked.to_tiles(v, (n // 100, 100)).count() == 1
        return time.perf_counter() - t

    seconds(1000)
    assert seconds(64_000) < 5


def test_lloyd_keeps_doubles(spark):
    c, n = kmeans.lloyd(np.array([0.1, 0.2, 0.8, 0.9]), 2, 4)
    assert np.allclose(c, [0.15, 0.85]) and n.tolist() == [2, 2]
    v, cells = array(spark, (12, 10), "double", 0.9, 9)
    want = {}
    for (x, y), value in cells.items():
        want.setdefault(((x - 3) // 5, (y - 4) // 4), []).append(value)
    want = {(*g, j): (c[j], n[j]) for g, values in want.items() for c, n in [kmeans.lloyd(np.array(values), 3, 5)] for j in range(3)}
    forms = [kmeans.kmeans_grid(v, (5, 4), 3, 5), kmeans.kmeans_local(v, (5, 4), 3, 5)]
    forms += [run.kmeans_by(v, (5, 4), 3, 5, strategy=s, n_parts=4, every=3) for s in ("coarse", "fine", "hybrid", "auto", "decide")]
    for df in forms:
        same(df, want, 3, 2)


def test_kmeans_plan_does_not_grow(spark):
    v, _ = array(spark, (12, 10), "long", 1.0, 9)
    plan = kmeans.kmeans_grid(v, (6, 5), 2, 8)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("FileScan") == 1 and "Exchange" not in plan


def test_spread_merges(spark):
    v, cells = array(spark, (20, 10), "double", 0.9, 4)
    want = {}
    for (x, y), c in cells.items():
        want.setdefault(((x - 3) // 7, (y - 4) // 10), []).append(1e6 + c)
    shifted = View(v.df.selectExpr("x", "y", "c + 1e6 AS c"), v.dims, v.slab)
    for strategy in (None, "fine", "coarse"):
        same(grid_agg(shifted, (7, 10), (VARIANCE, STDDEV), strategy=strategy, n_parts=3), {k: (np.var(c, ddof=1), np.std(c, ddof=1)) for k, c in want.items()}, 2, 2)


def test_approximate_aggregates(spark):
    v = View(spark.range(20_000).selectExpr("id AS x", "id % 5000 AS c"), ("x",), Slab((0,), (19_999,)))
    r = grid_agg(v, 20_000, (APPROX_DISTINCT, approx_percentile(0.5, "mid"), *histogram(0, 5000, 2))).first()
    assert abs(r.about_distinct - 5000) < 250 and abs(r.mid - 2500) < 10 and r.bin0 == r.bin1 == 10_000


def test_pairs():
    values = np.array([3, 1, 4, 1, 5])
    assert pairwise_difference(values, 2) == sum(abs(a - b) for a, b in itertools.combinations(values.tolist(), 2))
