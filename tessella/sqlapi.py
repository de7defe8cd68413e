"""The methods in SQL: text for a request, and a table function."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .functions.aggs import AggSpec
from .model import View

#: The SQL of each aggregate by name.
TEXT = {"cnt": "count({c})", "total": "sum({c})", "mean": "sum({c}) / nullif(count({c}), 0)", "low": "min({c})", "high": "max({c})", "med": "median({c})", "var": "var_samp({c})", "dev": "stddev_samp({c})"}


def explain_sql(table: str, view: View, size: Sequence[int], aggs: Sequence[AggSpec], value: str = "c", where: str | None = None) -> str:
    """A grid aggregation of the cells in a table or view, as a SQL statement."""
    keys = ", ".join(f"(`{d}` - {l}) div {g} AS g{k}" for k, (d, l, g) in enumerate(zip(view.dims, view.slab.lo, size, strict=True)))
    told = ", ".join(TEXT[a.name].format(c=f"`{value}`") + f" AS {a.name}" for a in aggs)
    inside = " AND ".join(f"`{d}` BETWEEN {l} AND {h}" for d, l, h in zip(view.dims, view.slab.lo, view.slab.hi, strict=True))
    return f"SELECT {keys}, {told} FROM {table} WHERE {inside}{f' AND ({where})' if where else ''} GROUP BY {', '.join(f'g{k}' for k in range(view.rank))}"


class GridOf:
    """grid_of(TABLE(cells), g0, g1): partial counts and sums of the boxes of cells (x, y, c), a row for each run of cells in a box.

    Rows of a box are added up by the query around it.
    """

    def __init__(self) -> None:
        self.sums: dict[tuple[int, int], list[int]] = {}

    def eval(self, row, height: int, width: int):
        if row["c"] is not None:
            held = self.sums.setdefault((row["x"] // height, row["y"] // width), [0, 0])
            held[0] += 1
            held[1] += row["c"]
        if len(self.sums) > 10_000:
            yield from self._told()

    def _told(self):
        for (a, b), (n, s) in self.sums.items():
            yield a, b, n, s
        self.sums = {}

    def terminate(self):
        yield from self._told()


def register_functions(spark: SparkSession) -> None:
    spark.udtf.register("grid_of", F.udtf(GridOf, returnType="g0 long, g1 long, cnt long, total long"))

