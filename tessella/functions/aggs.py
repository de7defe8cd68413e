"""Aggregates with a local, a merging and a final form."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DataType, IntegralType


@dataclass(frozen=True)
class AggSpec:
    """`parts`, `merges` and `kinds` are equally long; holistic aggregates have no merging form.

    `kinds` names what blocks of cells compute for each part: count, sum, low or high.
    Without them an aggregate merges in the JVM only.
    """

    name: str
    whole: Callable[[Column], Column]
    parts: tuple[Callable[[Column], Column], ...] = ()
    merges: tuple[Callable[[Column], Column], ...] = ()
    final: Callable[..., Column] | None = None
    p_elem: float = 1.0
    invertible: bool = False
    kinds: tuple[str, ...] = ()

    @property
    def mergeable(self) -> bool:
        return bool(self.parts)

    def columns(self) -> list[str]:
        return [f"_{self.name}{i}" for i in range(len(self.parts))]

    def partial(self, c: Column) -> list[Column]:
        return [f(c).alias(n) for f, n in zip(self.parts, self.columns(), strict=True)]

    def merge(self) -> list[Column]:
        return [f(F.col(n)).alias(n) for f, n in zip(self.merges, self.columns(), strict=True)]

    def finish(self) -> Column:
        cols = [F.col(n) for n in self.columns()]
        return (self.final(*cols) if self.final else cols[0]).alias(self.name)


def _divided(s: Column, n: Column) -> Column:
    return F.when(n > 0, s / n)


def _moments(c: Column) -> Column:
    """Count, mean and squares around the mean."""
    return F.struct(F.count(c).cast("double").alias("n"), F.coalesce(F.avg(c.cast("double")), F.lit(0.0)).alias("mean"), F.coalesce(F.var_pop(c.cast("double")) * F.count(c), F.lit(0.0)).alias("inner"))


def _merged_moments(c: Column) -> Column:
    """One after the other, so that large means don't cancel; there is one row for each part of a box."""

    def join(a: Column, b: Column) -> Column:
        n, far = a["n"] + b["n"], b["mean"] - a["mean"]
        some = F.greatest(n, F.lit(1.0))
        return F.struct(n.alias("n"), (a["mean"] + far * b["n"] / some).alias("mean"), (a["inner"] + b["inner"] + far * far * a["n"] * b["n"] / some).alias("inner"))

    zero = F.struct(F.lit(0.0).alias("n"), F.lit(0.0).alias("mean"), F.lit(0.0).alias("inner"))
    return F.aggregate(F.collect_list(c), zero, join)


def _variance(c: Column) -> Column:
    return F.when(c["n"] > 1, c["inner"] / (c["n"] - 1))


COUNT = AggSpec("cnt", F.count, (F.count,), (F.sum,), invertible=True, kinds=("count",))
SUM = AggSpec("total", F.sum, (F.sum,), (F.sum,), invertible=True, kinds=("sum",))
AVG = AggSpec("mean", lambda c: _divided(F.sum(c), F.count(c)), (F.sum, F.count), (F.sum, F.sum), _divided, invertible=True, kinds=("sum", "count"))
MIN = AggSpec("low", F.min, (F.min,), (F.min,), kinds=("low",))
MAX = AggSpec("high", F.max, (F.max,), (F.max,), kinds=("high",))
VARIANCE = AggSpec("var", F.var_samp, (_moments,), (_merged_moments,), _variance, p_elem=2.0)
STDDEV = AggSpec("dev", F.stddev_samp, (_moments,), (_merged_moments,), lambda c: F.sqrt(_variance(c)), p_elem=2.0)
MEDIAN = AggSpec("med", lambda c: F.median(c), p_elem=8.0)
DISTINCT = AggSpec("distinct_values", F.count_distinct, p_elem=4.0)
APPROX_DISTINCT = AggSpec("about_distinct", lambda c: F.approx_count_distinct(c, 0.01), p_elem=4.0)
VALUES = AggSpec("cells", lambda c: F.array_sort(F.collect_list(c)), p_elem=8.0)
FIVE = (COUNT, SUM, AVG, MIN, MAX)


def percentile(share: float, name: str) -> AggSpec:
    """The exact percentile, interpolated."""
    return AggSpec(name, lambda c: F.percentile(c, F.lit(share)), p_elem=8.0)


def approx_percentile(share: float, name: str, accuracy: int = 10_000) -> AggSpec:
    """A value whose rank is off by one part in `accuracy` at most."""
    return AggSpec(name, lambda c: F.percentile_approx(c, share, accuracy), p_elem=4.0)


def histogram(low: int, high: int, bins: int) -> tuple[AggSpec, ...]:
    """Counts of the values in equal bins of [low, high); all of them merge."""
    width = (high - low) / bins

    def inside(b: int) -> Callable[[Column], Column]:
        return lambda c: F.count_if((c >= low + b * width) & (c < low + (b + 1) * width))

    return tuple(AggSpec(f"bin{b}", inside(b), (inside(b),), (F.sum,), invertible=True) for b in range(bins))


class StrategyNotSupported(ValueError):
    """The method cannot be used with these groups, files or aggregates."""


def need_mergeable(aggs: tuple[AggSpec, ...], method: str) -> None:
    bad = [a.name for a in aggs if not a.mergeable]
    if bad:
        raise StrategyNotSupported(f"{method} needs aggregates that merge; these do not: {', '.join(bad)}")


def block_schema(aggs: tuple[AggSpec, ...], value: DataType, method: str) -> list[tuple[str, str, str]]:
    """(column, kind, type) of the parts that blocks compute: whole numbers stay whole, others are doubles."""
    if not all(a.kinds for a in aggs):
        raise StrategyNotSupported(f"{method} offers counts, sums, means, least and greatest values")
    number = "long" if isinstance(value, IntegralType) else "double"
    return [(n, k, "long" if k == "count" else number) for a in aggs for n, k in zip(a.columns(), a.kinds, strict=True)]
