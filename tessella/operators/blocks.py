"""Dense blocks of cells in NumPy, and ways to aggregate all boxes inside a block.

`visit` looks at every cell of each box, one box after the other; `update` lets each cell update
the boxes that cover it; `frame` makes a pass for each dimension over frames that double in
width; `prefix` takes differences of running sums. Values keep their type, whole or double.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from itertools import product

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Cells of a portion that is aggregated at once.
PORTION = 1 << 18
#: A portion is made dense if its hull has at most this many times its cells.
SPARSE = 8
#: Groups of fewer cells than LOOSE don't each get a block where a portion has more than FEW of them.
LOOSE, FEW = 64, 64
#: Rows of boxes that are sorted at once.
SORTED = 1 << 22


def empty_value(kind: str, dtype: np.dtype) -> float | int:
    """What absent cells count as."""
    if kind in ("count", "sum"):
        return 0
    if np.issubdtype(dtype, np.floating):
        return np.inf if kind == "low" else -np.inf
    return np.iinfo(dtype).max if kind == "low" else np.iinfo(dtype).min


def _joined(kind: str, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.minimum(a, b) if kind == "low" else np.maximum(a, b) if kind == "high" else a + b


def _at(x: np.ndarray, offset: Sequence[int], first: Sequence[int], count: Sequence[int], stride: Sequence[int]) -> np.ndarray:
    """The cells at an offset from each anchor."""
    return x[tuple(slice(f + o, f + o + (n - 1) * s + 1, s) for f, o, n, s in zip(first, offset, count, stride, strict=True))]


def _visit(kind: str, x: np.ndarray, size: Sequence[int], first: Sequence[int], count: Sequence[int], stride: Sequence[int]) -> np.ndarray:
    windows = np.lib.stride_tricks.sliding_window_view(x, size)
    chosen = _at(windows, (0,) * len(size), first, count, stride)
    cells = chosen.reshape(-1, int(np.prod(size)))
    out = cells.min(axis=1) if kind == "low" else cells.max(axis=1) if kind == "high" else cells.sum(axis=1)
    return out.reshape(count)


def _update(kind: str, x: np.ndarray, size: Sequence[int], first: Sequence[int], count: Sequence[int], stride: Sequence[int], near: int = 1 << 14) -> np.ndarray:
    """Bands of about `near` boxes at once, so that what cells update stays in the cache."""
    out = np.empty(count, x.dtype)
    join = {"low": np.minimum, "high": np.maximum}.get(kind, np.add)
    rows = max(1, near // max(1, int(np.prod(count[1:]))))
    for top in range(0, count[0], rows):
        n = min(rows, count[0] - top)
        held = out[top : top + n]
        start, some = (first[0] + top * stride[0], *first[1:]), (n, *count[1:])
        for i, offset in enumerate(product(*map(range, size))):
            part = _at(x, offset, start, some, stride)
            if i:
                join(held, part, out=held)
            else:
                held[...] = part
    return out


def _frame(kind: str, x: np.ndarray, size: Sequence[int], first: Sequence[int], count: Sequence[int], stride: Sequence[int]) -> np.ndarray:
    for axis, g in enumerate(size):
        x = np.moveaxis(x, axis, 0)
        out, done, run, width = None, 0, x, 1
        while True:  # the binary digits of g: frames of 1, 2, 4 ... cells side by side
            last = len(x) - g + 1
            if g & width:
                part = run[done : done + last]
                out = part if out is None else _joined(kind, out, part)
                done += width
            if 2 * width > g:
                break
            run = _joined(kind, run[:-width], run[width:])
            width *= 2
        x = np.moveaxis(out, 0, axis)
    return _at(x, (0,) * len(size), first, count, stride)


def _prefix(kind: str, x: np.ndarray, size: Sequence[int], first: Sequence[int], count: Sequence[int], stride: Sequence[int]) -> np.ndarray:
    for axis, g in enumerate(size):
        x = np.moveaxis(x, axis, 0)
        sums = np.concatenate([np.zeros_like(x[:1]), np.cumsum(x, axis=0)])
        x = np.moveaxis(sums[g:] - sums[:-g], 0, axis)
    return _at(x, (0,) * len(size), first, count, stride)


KERNELS = {"visit": _visit, "update": _update, "frame": _frame, "prefix": _prefix}


class Boxes:
    """The sliding boxes of a slab: sizes, strides and how many there are along each dimension."""

    def __init__(self, lo: Sequence[int], size: Sequence[int], stride: Sequence[int], count: Sequence[int], hi: Sequence[int] | None = None) -> None:
        self.lo, self.size, self.stride, self.count = (tuple(map(int, x)) for x in (lo, size, stride, count))
        self.hi = tuple(hi) if hi is not None else tuple(l + (n - 1) * s + g - 1 for l, n, s, g in zip(self.lo, self.count, self.stride, self.size, strict=True))

    def cells(self, starts: Sequence[int], counts: Sequence[int]) -> np.ndarray:
        """How many cells of the slab lie in each box of a grid of anchors."""
        out = np.ones(tuple(counts), np.int64)
        for k, (a, n, s, g, h) in enumerate(zip(starts, counts, self.stride, self.size, self.hi, strict=True)):
            side = np.minimum(g, h + 1 - (a + np.arange(n) * s))
            out *= side.reshape([-1 if i == k else 1 for i in range(len(counts))])
        return out

    def touched(self, low: Sequence[int], high: Sequence[int], own: bool) -> tuple[list[int], list[int]]:
        """First and number of the boxes whose anchor lies between low and high (own), or which hold a cell between them."""
        firsts, counts = [], []
        for l, h, o, g, s, n in zip(low, high, self.lo, self.size, self.stride, self.count, strict=True):
            a = max(0, -(-(l - o - (0 if own else g - 1)) // s))
            b = min(n - 1, (h - o) // s)
            firsts.append(a)
            counts.append(max(0, b - a + 1))
        return firsts, counts

    def of_block(self, block: np.ndarray, there: np.ndarray, origin: Sequence[int], kinds: Sequence[str], kernel: str, reach: Sequence[int] | None = None, whole: bool | None = None) -> list[np.ndarray] | None:
        """Anchors and parts of the boxes that a block's cells lie in; with `reach`, of those anchored in its first cells only.

        `there` tells which cells of the block are present. With `whole`, only boxes all of whose cells the
        block has, or (False) only the others.
        """
        high = [o + n - 1 for o, n in zip(origin, block.shape if reach is None else reach, strict=True)]
        firsts, counts = self.touched(origin, high, reach is not None)
        if 0 in counts:
            return None
        starts = [o + f * s for o, f, s in zip(self.lo, firsts, self.stride, strict=True)]
        ends = [a + (n - 1) * s + g for a, n, s, g in zip(starts, counts, self.stride, self.size, strict=True)]
        pads = [(max(0, o - a), max(0, e - o - n)) for o, a, e, n in zip(origin, starts, ends, block.shape, strict=True)]
        inside = [a - o + p[0] for a, o, p in zip(starts, origin, pads, strict=True)]
        out, made = [], {}
        padded = np.pad(there, pads)
        counting = "prefix" if whole is not None else kernel
        n = KERNELS[counting]("count", padded.astype(np.int64), self.size, inside, counts, self.stride)
        some = n > 0
        if whole is not None:
            some &= (n == self.cells(starts, counts)) == whole
        if not some.any():
            return None
        for kind in kinds:
            if kind == "count":
                made[kind] = n
            elif kind not in made:
                none = empty_value(kind, block.dtype)
                cells = np.pad(np.where(there, block, none), pads, constant_values=none)
                how = "visit" if kernel == "prefix" and kind in ("low", "high") else kernel
                made[kind] = KERNELS[how](kind, cells, self.size, inside, counts, self.stride)
            out.append(made[kind][some])
        places = np.nonzero(some)
        anchors = [p * s + a for p, s, a in zip(places, self.stride, starts, strict=True)]
        return [*(a.astype(np.int64) for a in anchors), *out]

    def of_cells(self, at: list[np.ndarray], values: np.ndarray, kinds: Sequence[str], kernel: str, whole: bool | None) -> Iterator[list[np.ndarray]]:
        """Anchors and parts of the boxes that these cells lie in: those that need no other cell, those that other cells may lie in too, or all (None).

        Cells too sparse for a block, or given more than once, only make boxes of the second kind.
        """
        if not len(values):
            return
        for part, loose in self._apart(at):
            some, held = [a[part] for a in at], values[part]
            yield from self._of_loose(some, held, kinds, whole) if loose else self._of_hull(some, held, kinds, kernel, whole)

    def of_region(self, at: list[np.ndarray], values: np.ndarray, kinds: Sequence[str], kernel: str, lo: Sequence[int], side: Sequence[int]) -> list[np.ndarray] | None:
        """Anchors and parts of the boxes anchored in a region of these sides, given all cells that these boxes hold."""
        ways = int(np.prod([-(-g // s) for g, s in zip(self.size, self.stride, strict=True)]))
        hull = self._dense(at, values, np.inf if len(values) * ways > SORTED else SPARSE)
        rows = self._scattered(at, values, kinds) if hull is None else self.of_block(*hull, kinds, kernel)
        if rows is None:
            return None
        own = np.logical_and.reduce([(a >= l) & (a < l + n) for a, l, n in zip(rows, lo, side)])
        return [r[own] for r in rows]

    def _apart(self, at: list[np.ndarray]) -> Iterator[tuple[np.ndarray, bool]]:
        """The cells in groups between which a dimension has a gap: pieces of several files, say.

        Many small groups are given as one that is loose: a visit to each would take far longer than their cells.
        """
        todo = [(np.arange(len(at[0])), 0)]
        while todo:
            rows, tried = todo.pop()
            if tried == len(at):
                yield rows, False
                continue
            for k in range(tried, len(at)):
                seen, spot = np.unique(at[k][rows], return_inverse=True)
                if len(seen) < seen[-1] - seen[0] + 1:
                    group = np.cumsum(np.r_[0, np.diff(seen) > 1])[spot]
                    small = np.bincount(group) < LOOSE
                    if small.sum() > FEW:
                        loose = small[group]
                        yield rows[loose], True
                        rows, group = rows[~loose], group[~loose]
                    order = np.argsort(group, kind="stable")
                    cuts = np.flatnonzero(np.diff(group[order])) + 1
                    todo += [(part, k + 1) for part in np.split(rows[order], cuts) if len(part)]
                    break
            else:
                yield rows, False

    def _of_hull(self, at: list[np.ndarray], values: np.ndarray, kinds: Sequence[str], kernel: str, whole: bool | None) -> Iterator[list[np.ndarray]]:
        hull = self._dense(at, values, SPARSE)
        if hull is None:
            yield from self._of_loose(at, values, kinds, whole)
        else:
            rows = self.of_block(*hull, kinds, kernel, whole=whole)
            if rows is not None:
                yield rows

    def _dense(self, at: list[np.ndarray], values: np.ndarray, most: float) -> tuple[np.ndarray, np.ndarray, list[int]] | None:
        """The cells as a block, which of them are present, and its corner, if it has at most so many times the cells and no cell twice."""
        low = [int(a.min()) for a in at]
        shape = [int(a.max()) - l + 1 for a, l in zip(at, low, strict=True)]
        if np.prod([float(n) for n in shape]) > most * len(values) + 1024:
            return None
        spots = np.ravel_multi_index([a - l for a, l in zip(at, low, strict=True)], shape)
        seen = np.bincount(spots, minlength=int(np.prod(shape)))
        if seen.max() > 1:
            return None
        block = np.zeros(len(seen), values.dtype)
        block[spots] = values
        return block.reshape(shape), (seen > 0).reshape(shape), low

    def _of_loose(self, at: list[np.ndarray], values: np.ndarray, kinds: Sequence[str], whole: bool | None) -> Iterator[list[np.ndarray]]:
        if whole:
            return
        step = max(1, SORTED // int(np.prod([-(-g // s) for g, s in zip(self.size, self.stride, strict=True)])))
        for i in range(0, len(values), step):
            rows = self._scattered([a[i : i + step] for a in at], values[i : i + step], kinds)
            if rows is not None:
                yield rows

    def _scattered(self, at: list[np.ndarray], values: np.ndarray, kinds: Sequence[str]) -> list[np.ndarray] | None:
        """Each cell with all its boxes, brought together by sorting: for sparse cells."""
        boxes, cells = [np.zeros(len(values), np.int64)], np.arange(len(values))
        ways = [range(-(-g // s)) for g, s in zip(self.size, self.stride, strict=True)]
        boxes, owners = [], []
        for back in product(*ways):
            spots = [(a - l) // s - b for a, l, s, b in zip(at, self.lo, self.stride, back, strict=True)]
            ok = np.ones(len(values), bool)
            for x, a, l, g, s, n in zip(spots, at, self.lo, self.size, self.stride, self.count, strict=True):
                ok &= (x >= 0) & (x < n) & (a - l - x * s < g)
            boxes.append(np.stack([x[ok] for x in spots]))
            owners.append(cells[ok])
        places, owner = np.concatenate(boxes, axis=1), np.concatenate(owners)
        if not len(owner):
            return None
        order = np.lexsort(places[::-1])
        places, taken = places[:, order], values[owner[order]]
        starts = np.flatnonzero(np.r_[True, (places[:, 1:] != places[:, :-1]).any(axis=0)])
        anchors = [p[starts] * s + l for p, s, l in zip(places, self.stride, self.lo, strict=True)]
        return [*anchors, *reduced(taken, starts, kinds)]


def reduced(values: np.ndarray, starts: np.ndarray, kinds: Sequence[str]) -> list[np.ndarray]:
    """The parts of consecutive groups of values."""
    n = np.diff(np.r_[starts, len(values)])
    made = {"count": lambda: n, "sum": lambda: np.add.reduceat(values, starts), "low": lambda: np.minimum.reduceat(values, starts), "high": lambda: np.maximum.reduceat(values, starts)}
    return [made[k]() for k in kinds]


def numbers(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """A column without nulls as whole numbers, or as doubles if it is anything else."""
    kind = pa.int64() if pa.types.is_integer(column.type) else pa.float64()
    return column.cast(kind).to_numpy(zero_copy_only=False) if isinstance(column, pa.Array) else column.cast(kind).to_numpy()


def portions(batches: Iterator[pa.RecordBatch], names: Sequence[str], cells: int = PORTION) -> Iterator[tuple[list[np.ndarray], np.ndarray]]:
    """Coordinates and values (the last of `names`) of present cells, about `cells` at once."""
    held: list[pa.RecordBatch] = []
    size = 0

    def made() -> tuple[list[np.ndarray], np.ndarray]:
        t = pa.Table.from_batches(held).select(list(names))
        for n in names:
            t = t.filter(pc.is_valid(t[n]))
        return [numbers(t[n]) for n in names[:-1]], numbers(t[names[-1]])

    for b in batches:
        held.append(b)
        size += b.num_rows
        if size >= cells:
            yield made()
            held, size = [], 0
    if size:
        yield made()


def batch(rows: list[np.ndarray], names: Sequence[str], types: Sequence[str]) -> pa.RecordBatch:
    kinds = [pa.int64() if t == "long" else pa.float64() for t in types]
    return pa.RecordBatch.from_arrays([pa.array(r, k) for r, k in zip(rows, kinds, strict=True)], names=list(names))
