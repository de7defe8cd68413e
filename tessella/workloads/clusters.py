"""k-means inside boxes: forms, strategies, skew levels and series of iterations."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import oracles as O
from .. import views as V
from ..operators import kmeans
from ..plans import run
from .partitions import paper_workload
from .registry import TILE, add

STRATEGIES = ("coarse", "fine", "hybrid", "auto")
#: Series of iterations of the two measured data sets, fixed values.
SERIES = {"cloudlike": (2, 4, 6, 8, 10, 12), "terrainlike": (2, 6, 10, 14, 18, 22)}
BOX = (12, 10)


def _under(name: str, level: str, strategy: str, k: int, rounds: int, size: tuple[int, int] = BOX) -> None:
    n = paper_workload(level)[1]
    add(
        name,
        lambda s, d: run.kmeans_by(V.skewed(s, d, level), size, k, rounds, strategy=strategy, n_parts=n, where=F.col("keep"), every=7),
        O.kmeans("orders2d", size, k, rounds, O.keep(level)),
    )


def register() -> None:
    three = O.kmeans("orders2d", TILE, 3, 3)
    add("kmeans_grid_orders2d", lambda s, d: kmeans.kmeans_grid(V.orders2d(s, d), TILE, 3, 3), three)
    add("kmeans_local", lambda s, d: kmeans.kmeans_local(V.orders2d(s, d), TILE, 3, 3), three)
    add("w1_kmeans", lambda s, d: kmeans.kmeans_grid(V.skewed(s, d, "low"), TILE, 3, 4, where=F.col("keep")), O.kmeans("orders2d", TILE, 3, 4, O.keep("low")))
    add("kmeans_grid_22", lambda s, d: kmeans.kmeans_grid(V.skewed(s, d, "terrainlike"), (30, 50), 20, 22, where=F.col("keep")), O.kmeans("orders2d", (30, 50), 20, 22, O.keep("terrainlike")))
    for level in ("vlow", "low", "high", "extreme"):
        for strategy in STRATEGIES:
            _under(f"w1_kmeans_{level}_{strategy}", level, strategy, 30, 4)
    for level, series in SERIES.items():
        workload = paper_workload(level)[0]
        for rounds in series:
            for strategy in STRATEGIES if rounds in (series[0], series[-1]) else ("auto",):
                _under(f"{workload}_kmeans_{rounds}_{strategy}", level, strategy, 20, rounds)
        _under(f"{workload}_kmeans_decide", level, "decide", 20, series[-1])
    for strategy in STRATEGIES:
        add(f"w7_kmeans_{strategy}", lambda s, d, k=strategy: run.kmeans_by(V.orders2d(s, d), (30, 50), 20, 20, strategy=k, n_parts=4, every=7), O.kmeans("orders2d", (30, 50), 20, 20))
