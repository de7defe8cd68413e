"""Arrays as DataFrames: slabs, views and group shapes."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Slab:
    """A box of positions, both ends included."""

    lo: tuple[int, ...]
    hi: tuple[int, ...]

    @property
    def extent(self) -> tuple[int, ...]:
        return tuple(max(0, h - l + 1) for l, h in zip(self.lo, self.hi, strict=True))

    @property
    def cells(self) -> int:
        return math.prod(self.extent)

    def predicate(self, dims: Sequence[str]) -> Column:
        """Ranges on the coordinates; empty slabs pass nothing."""
        return reduce(lambda a, b: a & b, [F.col(d).between(l, h) for d, l, h in zip(dims, self.lo, self.hi, strict=True)])

    def head(self, share: float) -> Slab:
        """The first part of the slab along its highest dimension."""
        rows = max(1, int(self.extent[0] * share))
        return replace(self, hi=(self.lo[0] + rows - 1, *self.hi[1:]))


@dataclass(frozen=True)
class View:
    """An array in cell form: one row a cell, a column for each dimension.

    `stored` gives the range of the stored key for a slab, so that a restriction of
    computed coordinates also reaches the scan. `scattered` tells about how many cells there are
    if they come in no order, out of a shuffle, say: two reads may then give them differently.
    """

    df: DataFrame
    dims: tuple[str, ...]
    slab: Slab
    stored: Callable[[Slab], Column] | None = None
    scattered: int | None = None

    @property
    def rank(self) -> int:
        return len(self.dims)

    @classmethod
    def infer(cls, df: DataFrame, dims: Sequence[str]) -> View:
        """Bounds from one aggregate; an empty array has an empty slab."""
        r = df.agg(*[F.min(d) for d in dims], *[F.max(d) for d in dims]).first()
        n = len(dims)
        lo = tuple(0 if v is None else int(v) for v in r[:n])
        hi = tuple(-1 if v is None else int(v) for v in r[n:])
        return cls(df, tuple(dims), Slab(lo, hi))

    def cut(self, slab: Slab | None = None, where: Column | None = None) -> View:
        """The cells of a slab that meet a predicate; filters come before anything else."""
        slab = slab or self.slab
        df = self.df
        if self.stored is not None:
            df = df.where(self.stored(slab))
        if slab != self.slab:
            df = df.where(slab.predicate(self.dims))
        return replace(self, df=df if where is None else df.where(where), slab=slab)

    def linear(self, order: str = "C") -> Column:
        """Address of a cell in row-major (C) or column-major (F) order."""
        strides, step = [0] * self.rank, 1
        axes = range(self.rank) if order == "F" else reversed(range(self.rank))
        for d in axes:
            strides[d] = step
            step *= self.slab.extent[d]
        return sum_of([(F.col(c) - l) * s for c, l, s in zip(self.dims, self.slab.lo, strides, strict=True)])


@dataclass(frozen=True)
class Shape:
    """A kind of group; overlapping ones share cells, or are loaded by boxes that do."""

    name: str
    overlapping: bool


SHAPES = {s.name: s for s in (Shape("grid", False), Shape("sliding", True), Shape("hierarchical", True), Shape("circular", True))}


def sum_of(columns: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a + b, columns)


def div(a: Column, b: int) -> Column:
    """Integer division of numbers that are not negative."""
    return F.call_function("div", a.cast("long"), F.lit(b).cast("long"))


def spread(value: int | Sequence[int], rank: int) -> tuple[int, ...]:
    return (value,) * rank if isinstance(value, int) else tuple(value)
