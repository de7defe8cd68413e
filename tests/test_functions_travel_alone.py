"""Functions for Python workers take no session with them."""

import pytest

from tessella import store
from tessella import views as V
from tessella.operators.grid import grid_udaf, trimmed_mean
from tessella.plans import run


@pytest.mark.parametrize("strategy", ["coarse", "hybrid", "auto", "decide"])
def test_boxes_under_a_strategy_after_a_table_was_written(spark, sf, strategy):
    store.materialise(spark.range(3))
    v = V.orders2d(spark, sf)
    plain = sorted(map(tuple, grid_udaf(v, (3, 30), trimmed_mean, "t").collect()))
    assert sorted(map(tuple, run.grid_udaf_by(v, (3, 30), trimmed_mean, "t", strategy=strategy, n_parts=3, every=5).collect())) == plain
