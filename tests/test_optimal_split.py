"""The optimal split, whatever the number of tiles."""

import random

from pyspark.sql import functions as F

from tessella import views as V
from tessella.plans import partition


def first_best(costs, n):
    """By trying every last cut, the first of equally good ones."""
    if n == 1:
        return [], sum(costs)
    tried = [(max(first_best(costs[:c], n - 1)[1], sum(costs[c:])), c) for c in range(n - 1, len(costs))]
    best, c = min(tried)
    return [*first_best(costs[:c], n - 1)[0], c], best


def test_ties_are_cut_first():
    rng = random.Random(4)
    for k in range(200):
        costs = [rng.randint(0, 3 if k % 2 else 50) for _ in range(rng.randint(1, 9))]
        n = rng.randint(1, min(4, len(costs)))
        assert partition.split_dp(costs, n) == first_best(costs, n)


def test_auto_is_optimal_over_many_tiles(spark, sf):
    """So many tiles and parts that the quadratic search was given up for the greedy one."""
    v, n = V.skewed(spark, sf, "terrainlike"), 53
    costs = [r.cost_milli for r in partition.tile_costs(v, (1, 1), partition.tile_density(v, (1, 1), F.col("keep"), 7)).orderBy("g_ord").collect()]
    cut = [0, *partition.auto(v, (1, 1), n, F.col("keep"), every=7), len(costs)]
    assert partition.choose_solver(len(costs), n) == "greedy"
    assert abs(max(sum(costs[a:b]) for a, b in zip(cut, cut[1:])) - partition.split_bisect(costs, n)) < 1e-3
