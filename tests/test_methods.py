"""Worked examples, golden values and invariants of the array methods."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tessella import views as V
from tessella.functions.aggs import AVG, COUNT, FIVE, MEDIAN, SUM, StrategyNotSupported
from tessella.model import SHAPES, Slab, View
from tessella.operators import chunked, kmeans, rings
from tessella.operators.grid import grid_agg, serial_grid, two_phase
from tessella.operators.sliding import sliding_agg
from tessella.plans import cost, measures, partition
from tessella.sources import flat_binary


def square(spark, n):
    return View(spark.createDataFrame([(i // n, i % n, i + 1) for i in range(n * n)], "x long, y long, c long"), ("x", "y"), Slab((0, 0), (n - 1, n - 1)))


def values(df, *by):
    return [r[-1] for r in sorted(tuple(r) for r in df.select(*by, "total").collect())]


def test_worked_examples(spark):
    four, six = square(spark, 4), square(spark, 6)
    assert values(grid_agg(four, 2, (SUM,)), "g0", "g1") == [14, 22, 46, 54]
    for method in ("all_reuse", "naive", "frame", "prefix", "data_reuse", "stitch"):
        assert values(sliding_agg(four, 3, (SUM,), method=method, chunk=2), "a0", "a1") == [54, 63, 90, 99]
    for method in ("all_reuse", "naive", "data_reuse"):
        assert values(rings.hierarchical_agg(six, 1, 1, (SUM,), method=method), "level") == [74, 296, 666]
        assert values(rings.circular_agg(six, 1, 1, (SUM,), method=method), "level") == [74, 222, 370]
    assert values(rings.rings_by_difference(rings.hierarchical_agg(six, 1, 1, (COUNT, SUM))), "level") == [74, 222, 370]


def test_partition_pictures(spark):
    v = View(spark.createDataFrame([(i // 20, i % 20, 1) for i in range(160)], "x long, y long, c long"), ("x", "y"), Slab((0, 0), (7, 19)))

    def where(strategy, **how):
        rows = partition.label(v, (4, 4), 4, strategy, **how).select("g_ord", "part").distinct().collect()
        return {g: sorted(r.part for r in rows if r.g_ord == g) for g in range(10)}

    coarse = where("coarse")
    assert [g for g in coarse if len(coarse[g]) > 1] == [2, 7] and coarse[2] == [0, 1] and coarse[7] == [2, 3]
    assert all(p == [0, 1, 2, 3] for p in where("fine").values())
    mixed = where("hybrid")
    assert [mixed[g] for g in range(8)] == [[g % 4] for g in range(8)] and mixed[8] == [0, 1] and mixed[9] == [2, 3]


def test_splits():
    costs = [3, 1, 4, 1, 5, 9, 2, 6, 5, 3]
    assert partition.split_dp(costs, 4)[1] == 14 and partition.split_greedy(costs, 4) == [4, 6, 8]
    rng = random.Random(1)
    for _ in range(100):
        c = [rng.randint(1, 30) for _ in range(rng.randint(4, 20))]
        n = rng.randint(1, 4)
        best = partition.split_dp(c, n)[1]
        cut = [0, *partition.split_greedy(c, n), len(c)]
        assert best <= max(sum(c[a:b]) for a, b in zip(cut, cut[1:], strict=False)) and abs(best - partition.split_bisect(c, n)) < 1e-6
    assert partition.choose_solver(100, 4) == "dp" and partition.choose_solver(10**6, 4) == "greedy"


def test_strategies_agree_with_serial(spark, sf):
    v = V.orders2d(spark, sf)
    rows = ((r.x, r.y, r.c) for r in v.df.toLocalIterator())
    expected = {k: tuple(e) for k, e in serial_grid(rows, v.slab, (7, 13)).items()}
    for how in (dict(strategy="coarse"), dict(strategy="coarse", cut="rows"), dict(strategy="fine"), dict(strategy="hybrid"), dict(strategy="hybrid", leftover="fine")):
        out = two_phase(partition.label(v, (7, 13), 3, **how), ["g0", "g1"], FIVE).collect()
        assert {(r.g0, r.g1): (r.cnt, r.total, r.low, r.high) for r in out} == expected
    tiles = chunked.to_tiles(v, (4, 30))
    out = chunked.chunked_grid_agg(tiles, v.slab, (7, 13), count=tiles.count(), n=2).collect()
    assert {(r.g0, r.g1): (r.cnt, r.total, r.low, r.high) for r in out} == expected


def test_guards(spark, sf):
    v = V.orders2d(spark, sf)
    with pytest.raises(StrategyNotSupported):
        sliding_agg(v, 3, (MEDIAN,), method="all_reuse")
    with pytest.raises(StrategyNotSupported):
        chunked.chunked_grid_agg(chunked.to_tiles(v, (4, 30)), v.slab, (7, 13), strategy="fine")
    assert "fine" not in cost.decide(cost.CostParams(1e6, 10, 4), chunked=True)[1]
    assert [s.overlapping for s in SHAPES.values()] == [False, True, True, True]


def test_cost_goldens():
    for f, m, told in ((0.5, 0.52, (None, None, 365, 218.9)), (0.5, 0.6, (10.46, 54.29, 73, 218.9)), (0.5, 0.8, (2.71, 14.07, 24.33, 218.9)), (0.5, 1.0, (1.56, 8.09, 14.6, 218.9)), (0.7775, 1.0, (4.16, 21.61, 32.81, 140.8)), (0.525, 0.65, (7.83, 40.64, 58.4, 208.5))):
        p = cost.CostParams(512e3, 128, 4, f_glb=f, f_loc=(m,))
        for (a, b), t in zip((("coarse", "auto"), ("coarse", "hybrid"), ("coarse", "fine"), ("auto", "fine")), told, strict=True):
            got = cost.crossover(a, b, p)
            assert (got is None) if t is None else got == pytest.approx(t, rel=2e-3)
    fit = cost.calibrate([("coarse", 10, 5, 10 * 12.2 + 5), ("fine", 10, 5, 10 * 19.5 + 5), ("coarse", 20, 7, 20 * 12.2 + 7)])
    assert fit["f_coarse"] == pytest.approx(12.2) and fit["r"] == pytest.approx(1)


def test_golden_anchors(spark):
    d = "/root/testdata/sf0.01"
    v = V.orders2d(spark, d)
    r = grid_agg(v, (10, 20), (SUM,)).agg(F.count("*"), F.min("total"), F.max("total"), F.sum("total")).first()
    assert tuple(r) == (75, 4652371607, 5433230731, 375843962006)
    s = sliding_agg(v, 3, (SUM,)).agg(F.count("*"), F.min("total"), F.max("total")).first()
    assert tuple(s) == (14504, 57987836, 373352076)
    assert [r.cnt for r in rings.circular_agg(v, (15, 10), (15, 10), (COUNT,)).orderBy("level").collect()] == [600, 1800, 3000, 4200, 5400]
    assert {g: measures.io_counts(v, g)["naive"][1] for g in (3, 5, 7)} == {3: 130536, 5: 350400, 7: 663264}
    rows = partition.label(v, (10, 20), 4, "coarse", cut="rows")
    assert tuple(measures.chunk_loads(v, rows, "part", (16, 25)).first()) == (40, 52, 12)
    assert tuple(measures.chunk_loads(v, rows, "part", (50, 1)).first()) == (300, 600, 300)


def test_plans(spark, sf):
    v = V.orders2d(spark, sf)
    plan = grid_agg(v, (5, 10), (COUNT, AVG), slab=Slab((2, 0), (6, 99)))._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(o_orderkey" in plan and plan.count("Exchange") == 1
    naive = sliding_agg(v, 3, (SUM,), method="naive")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in naive


def test_kmeans_forms_agree(spark, sf):
    v = V.orders2d(spark, sf)
    a, b = (sorted(tuple(r) for r in f(v, (5, 50), 3, 3).collect()) for f in (kmeans.kmeans_grid, kmeans.kmeans_local))
    assert a == b


def test_flat_binary(spark, tmp_path):
    data = np.arange(600, dtype=float).reshape(20, 30)
    spark.dataSource.register(flat_binary.FlatBinary)
    for order in "CF":
        path = str(tmp_path / order)
        flat_binary.write(path, data, order)
        df = spark.read.format("flat_binary").options(path=path, shape="20,30", order=order).load()
        got = df.where("x0 between 5 and 7 and x1 < 4").collect()
        assert sorted((r.x0, r.x1, r.v) for r in got) == [(x, y, data[x, y]) for x in range(5, 8) for y in range(4)]


def test_streams(spark, sf, tmp_path):
    from tessella.streaming import events as E

    rows = V.read(spark, sf, "events")
    rows.write.parquet(str(tmp_path / "in"))
    stream = E.event_stream(spark, str(tmp_path / "in"), rows.schema)
    for name, make in (("tumbling", E.tumbling), ("sliding", E.sliding), ("tiles", E.running_tiles)):
        batch = rows.withColumn("ts", F.col("ts").cast("timestamp"))
        q = make(stream).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start()
        q.awaitTermination(120)
        assert sorted(map(str, spark.table(name).collect())) == sorted(map(str, make(batch).collect()))
    q = E.distinct_within(stream).writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").count() == rows.count()


def test_oracles(spark, sf):
    """A part of the registered queries against DuckDB; the driver compares all of them."""
    import duckdb

    from tessella.workloads import QUERIES, SQL

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    text = lambda v: "~" if v is None else f"{v:.9g}" if isinstance(v, float) else str(v)
    for name in list(SQL)[::8]:
        df, want = QUERIES[name](spark, sf), con.sql(SQL[name])
        cols = sorted(df.columns)
        assert cols == sorted(want.columns)
        at = [want.columns.index(c) for c in cols]
        assert sorted([text(r[c]) for c in cols] for r in df.collect()) == sorted([text(r[i]) for i in at] for r in want.fetchall()), name
