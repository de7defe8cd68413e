"""Sliding over cells that come in no order, as a shuffle leaves them."""

import itertools
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from tessella import views as V
from tessella.functions.aggs import AVG, COUNT, FIVE, SUM
from tessella.model import Slab, View
from tessella.operators import sliding
from tessella.operators.blocks import FEW, Boxes
from tessella.operators.sliding import sliding_agg


def test_many_gaps_are_not_visited_one_by_one():
    """A fifth of the rows of a long thin array, in no order: before, each of some 3,000 runs of rows was a block of its own."""
    rng = np.random.default_rng(2)
    spots = rng.permutation(140_000)[:5_000]
    at, values = [spots // 7, spots % 7], rng.integers(0, 99, len(spots))
    b = Boxes((0, 0), (3, 3), (1, 1), (19_998, 5))
    assert len(list(b._apart(at))) <= FEW + 1
    got = {}
    for whole in (True, False):
        for x, y, n, t in b.of_cells(at, values, ("count", "sum"), "update", whole):
            for i, j, k, v in zip(x.tolist(), y.tolist(), n.tolist(), t.tolist()):
                a, c = got.get((i, j), (0, 0))
                got[i, j] = (a + k, c + v)
    want = {}
    for x, y, v in zip(at[0].tolist(), at[1].tolist(), values.tolist()):
        for i, j in itertools.product(range(x - 2, x + 1), range(y - 2, y + 1)):
            if 0 <= i < 19_998 and 0 <= j < 5:
                a, c = want.get((i, j), (0, 0))
                want[i, j] = (a + 1, c + v)
    assert got == want


def test_large_groups_beside_small_ones():
    """A dense piece still finishes its boxes where many single cells stand around it."""
    x = np.r_[np.arange(200), 300 + 5 * np.arange(500)]
    b = Boxes((0,), (3,), (1,), (3000,))
    alone = list(b.of_cells([x], np.ones(len(x), int), ("count",), "update", True))
    assert [r[0].tolist() for r in alone] == [list(range(198))]


@pytest.mark.parametrize("region,fewest", [(1 << 16, 64), (40, 1), (40, 10**9)])
def test_scattered_views(spark, monkeypatch, region, fewest):
    """One region, several, and cells too thin for regions; all against the method that joins boxes and cells."""
    monkeypatch.setattr(sliding, "REGION", region)
    monkeypatch.setattr(sliding, "FEWEST", fewest)
    for extent, size, stride, edge, kind in (((60, 7), (3, 3), (1, 1), "valid", "long"), ((23, 31), (4, 3), (3, 2), "clip", "double"), ((90,), (7,), (5,), "clip", "long"), ((9, 8, 7), (2, 3, 2), (1, 2, 1), "valid", "long")):
        n = int(np.prod(extent))
        step, cols = n, []
        for k, e in enumerate(extent):
            step //= e
            cols.append(f"(id div {step}) % {e} + {k + 2} AS {'xyz'[k]}")
        df = spark.range(n).where("id * 37 % 11 < 5").selectExpr(*cols, f"CASE WHEN id % 9 > 0 THEN CAST(id * 31 % 101 AS {kind}) END AS c").orderBy(F.rand(3))
        v = View(df, tuple("xyz"[: len(extent)]), Slab(tuple(k + 2 for k in range(len(extent))), tuple(k + 1 + e for k, e in enumerate(extent))), scattered=n // 2)
        assert (sliding._regions(v.slab, sliding.boxes_of(v.slab, size, stride, edge), n // 2) is None) == (fewest > n)
        rows = lambda method, aggs: sorted(map(tuple, sliding_agg(v, size, aggs, stride=stride, edge=edge, method=method).collect()))  # noqa: B023, E731
        want = {aggs: rows("naive", aggs) for aggs in (FIVE, (COUNT, SUM, AVG))}
        for method in ("all_reuse", "data_reuse", "frame", "prefix"):
            aggs = (COUNT, SUM, AVG) if method == "prefix" else FIVE
            assert rows(method, aggs) == want[aggs], (extent, method)


def test_collapsed_views_are_scattered(spark, sf):
    for view in (V.ship2d, V.lines2d, V.ev2d, V.ev1d):
        v = view(spark, sf)
        assert v.scattered and v.slab == View.infer(v.df, v.dims).slab
        assert v.cut(replace(v.slab, hi=v.slab.lo)).scattered == v.scattered
