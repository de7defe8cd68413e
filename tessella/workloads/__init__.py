"""Every method, baseline, measure and workload as a query over the given tables, with its SQL where there is any."""

from . import around, chunks, clusters, costs, partitions, shapes, times
from .registry import QUERIES, SQL

for _module in (shapes, partitions, clusters, chunks, costs, around, times):
    _module.register()

__all__ = ["QUERIES", "SQL"]
