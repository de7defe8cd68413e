"""Chunked arrays: stored once as tile files, which the queries then read."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracles as O
from .. import views as V
from ..functions.aggs import FIVE
from ..model import Slab, View
from ..operators import chunked
from ..operators.grid import two_phase
from ..operators.sliding import boxes_of, slide_halo, slide_stitch, slide_tiles
from ..plans import measures, partition
from ..sources.tile_files import read_tiles, write_tiles
from ..store import once
from .registry import TILE, add

CHUNK = (16, 25)
STRIP = (50, 1)


def stored(s: SparkSession, d: str, chunk: Sequence[int] = CHUNK, halo: Sequence[int] | None = None, value: str = "c", order: str = "C") -> DataFrame:
    """The tile files of orders2d, written when they are first asked for."""
    write = lambda path: write_tiles(V.orders2d(s, d), chunk, path, value, halo=halo, order=order)
    return read_tiles(s, once(s, ("orders2d", d, tuple(chunk), tuple(halo or ()), value, order), write))


def grid(s: SparkSession, d: str, chunk: Sequence[int], strategy: str | None, share: float = 1.0, buffer_cells: int = 4000) -> DataFrame:
    slab = V.orders2d(s, d).slab
    part = slab if share == 1.0 else slab.head(share)
    return chunked.chunked_grid_agg(stored(s, d, chunk), part, TILE, FIVE, count=chunked.chunk_count(slab, chunk), n=4 if strategy else None, strategy=strategy or "coarse", buffer_cells=buffer_cells)


def slide(s: SparkSession, d: str, g: int, method: str, share: float = 1.0, chunk: Sequence[int] = (50, 50)) -> DataFrame:
    whole = V.orders2d(s, d).slab
    slab = whole if share == 1.0 else whole.head(share)
    boxes = boxes_of(slab, (g, g), (1, 1), "valid")
    if method == "halo":
        return slide_halo(stored(s, d, chunk, (g - 1, g - 1)), boxes, FIVE, slab)
    if method == "stitch":
        return slide_stitch(stored(s, d, chunk), chunk, whole, boxes, FIVE, slab)
    return slide_tiles(stored(s, d, chunk), boxes, FIVE, slab)


def _grids() -> None:
    all_ = O.grid("orders2d", TILE)
    for name, chunk, strategy in (
        ("chunk_grid_coarse", CHUNK, "coarse"), ("chunk_grid_hybrid", CHUNK, "hybrid"), ("chunk_grid_splits", CHUNK, None),
        ("w8_chunk_grid", STRIP, None), ("w8_chunk_grid_coarse", STRIP, "coarse"), ("w8_chunk_grid_hybrid", STRIP, "hybrid"),
    ):
        add(name, lambda s, d, c=chunk, k=strategy: grid(s, d, c, k), all_)
    for share in (0.125, 0.25, 0.5, 1.0):
        add(f"w4_chunk_grid_{str(share).replace('.', '_')}", lambda s, d, h=share: grid(s, d, (10, 50), None, h), O.grid("orders2d", TILE, head=share))
    inner = "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT (x - 3) // 10 AS g0, (y - 11) // 20 AS g1, " + O.agg(O.FIVE) + " FROM cells WHERE x BETWEEN 3 AND 12 AND y BETWEEN 11 AND 77 GROUP BY ALL"
    add("chunk_grid_slab", lambda s, d: chunked.chunked_grid_agg(stored(s, d), Slab((3, 11), (12, 77)), TILE), inner)

    def random_order(s: SparkSession, d: str) -> DataFrame:
        tiles = chunked.shuffled_chunks(stored(s, d), 4).repartitionById(4, F.col("part").cast("int"))
        return chunked.chunked_grid_agg(tiles, V.orders2d(s, d).slab, TILE)

    add("grid_random_chunks", random_order, all_)

    def on_chunks(s: SparkSession, d: str) -> DataFrame:
        v = V.orders2d(s, d)
        return two_phase(partition.label(View(chunked.to_cells(stored(s, d, STRIP), v.dims), v.dims, v.slab), TILE, 4, "coarse"), ["g0", "g1"], FIVE)

    add("grid_coarse_on_chunks", on_chunks, all_)


def _slides() -> None:
    add("slide_chunked", lambda s, d: slide(s, d, 3, "tiles", chunk=CHUNK), O.slide("orders2d", (3, 3)))
    for method in ("halo", "stitch"):
        add(f"slide_{method}", lambda s, d, m=method: slide(s, d, 3, m, chunk=CHUNK), O.slide("orders2d", (3, 3)))
    for g in (3, 5, 7):
        for share in (0.125, 0.25, 0.5, 1.0):
            for method in ("tiles", "halo", "stitch") if share in (0.125, 1.0) else ("tiles", "halo"):
                add(f"w5_slide_{g}_{str(share).replace('.', '_')}_{method}", lambda s, d, g=g, h=share, m=method: slide(s, d, g, m, h), O.slide("orders2d", (g, g), head=share))


def _storage() -> None:
    for order in "CF":
        add(f"tile_roundtrip_{order}", lambda s, d, o=order: chunked.to_cells(stored(s, d, order=o), ("x", "y"), order=o), O.cells("orders2d") + " SELECT x, y, c FROM cells")
    add("tile_roundtrip_double", lambda s, d: chunked.to_cells(stored(s, d, value="v"), ("x", "y"), "v"), O.cells("orders2d") + " SELECT x, y, v FROM cells")
    ids = O.cells("orders2d") + ", t AS (SELECT DISTINCT (x - lo0) // 16 * ((n1 + 24) // 25) + (y - lo1) // 25 AS tile_id, (x - lo0) // 16 * 16 + lo0 AS ox, (y - lo1) // 25 * 25 + lo1 AS oy, n0, n1 FROM cells, s)"
    count = ", m AS (SELECT count(*) AS m FROM t)"
    add("chunk_lookup", lambda s, d: chunked.chunks_for(stored(s, d), Slab((5, 30), (20, 60))).select("tile_id"), ids + " SELECT tile_id FROM t WHERE ox <= 20 AND ox + 15 >= 5 AND oy <= 60 AND oy + 24 >= 30")

    def chunks(s: SparkSession, d: str) -> int:
        return chunked.chunk_count(V.orders2d(s, d).slab, CHUNK)

    add("chunk_assign", lambda s, d: chunked.assign_chunks(stored(s, d), chunks(s, d), 4).groupBy("part").agg(F.count("*").alias("chunks")), ids + count + " SELECT (tile_id * 4) // m AS part, count(*) AS chunks FROM t, m GROUP BY 1")
    rows = " SELECT part, tile_id, (row_number() OVER (PARTITION BY part ORDER BY tile_id) - 1) // 3 AS batch FROM a"
    for strategy, part in (("coarse", "(tile_id * 4) // m"), ("hybrid", "tile_id % 4")):
        add(
            "chunk_batches" if strategy == "coarse" else "chunk_batches_hybrid",
            lambda s, d, k=strategy: chunked.batches(stored(s, d), 1200, 400, chunks(s, d), 4, k),
            ids + count + f", a AS (SELECT tile_id, {part} AS part FROM t, m)" + rows,
        )
    for chunk, tag in ((CHUNK, "16x25"), (STRIP, "50x1")):
        base = O.parts(TILE, 4, "rows")
        cid = f"(x - lo0) // {chunk[0]} * ((n1 + {chunk[1] - 1}) // {chunk[1]}) + (y - lo1) // {chunk[1]}"

        def loads(s: SparkSession, d: str, chunk: Sequence[int] = chunk, reader: str = "part") -> DataFrame:
            v = V.orders2d(s, d)
            return measures.chunk_loads(v, partition.label(v, TILE, 4, "coarse", cut="rows"), reader, chunk)

        for reader in ("part", "g_ord"):
            add(f"chunk_loads_{tag}_{reader}", lambda s, d, f=loads, r=reader: f(s, d, reader=r), base + f", q AS (SELECT DISTINCT {reader} AS r, {cid} AS c2 FROM p) SELECT count(DISTINCT c2) AS chunks, count(*) AS loads, count(*) - count(DISTINCT c2) AS redundant FROM q")


def register() -> None:
    _grids()
    _slides()
    _storage()

