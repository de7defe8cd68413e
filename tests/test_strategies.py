"""Where work runs, what the decider is told, measures that run, streams with state."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tessella import baselines
from tessella import views as V
from tessella.functions.aggs import COUNT, FIVE, MEDIAN, StrategyNotSupported
from tessella.operators.grid import grid_agg, placed, trimmed_mean
from tessella.plans import cost, measures, partition, run
from tessella.streaming import events as E


def test_tasks_hold_their_parts(spark, sf):
    v = V.skewed(spark, sf, "high")
    seps = partition.auto(v, (2, 20), 3, F.col("keep"), every=3)
    for strategy, how in (("coarse", {}), ("fine", {}), ("hybrid", {}), ("auto", {"separators": seps})):
        rows = partition.label(v, (2, 20), 3, strategy, **how)
        told = {r.part: r["count"] for r in rows.groupBy("part").count().collect()}
        held = {r.t: (r.part, r.n) for r in placed(rows, 3).groupBy(F.spark_partition_id().alias("t")).agg(F.max("part").alias("part"), F.count("*").alias("n")).collect()}
        assert held == {p: (p, n) for p, n in told.items()}


def test_cut_tiles_are_told_by_arithmetic(spark, sf):
    v = V.orders2d(spark, sf)
    for size in ((2, 20), (4, 30), (7, 13)):
        for n in (1, 3, 4):
            for strategy, how in (("coarse", {}), ("coarse", {"cut": "rows"}), ("fine", {}), ("hybrid", {}), ("hybrid", {"leftover": "fine"})):
                rows = partition.label(v, size, n, strategy, **how).withColumn("cut", partition.is_cut(v, size, n, strategy, **how))
                per = rows.groupBy("g_ord").agg(F.count_distinct("part").alias("p"), F.max("cut").alias("a"), F.min("cut").alias("b"))
                assert per.where("a <> b or a <> (p > 1)").isEmpty(), (size, n, strategy, how)


def test_strategies_give_the_same_rows(spark, sf):
    v = V.skewed(spark, sf, "extreme")
    plain = sorted(map(tuple, grid_agg(v, (3, 30), FIVE, where=F.col("keep")).collect()))
    for strategy in ("coarse", "fine", "hybrid", "auto", "decide"):
        assert sorted(map(tuple, grid_agg(v, (3, 30), FIVE, where=F.col("keep"), strategy=strategy, n_parts=3, every=5).collect())) == plain
    medians = sorted(map(tuple, grid_agg(v, (3, 30), (COUNT, MEDIAN), where=F.col("keep")).collect()))
    assert sorted(map(tuple, grid_agg(v, (3, 30), (COUNT, MEDIAN), where=F.col("keep"), strategy="decide", n_parts=3, every=5).collect())) == medians
    with pytest.raises(StrategyNotSupported):
        run.grid_udaf_by(v, (3, 30), trimmed_mean, "t", strategy="fine", n_parts=3)


def test_decider_follows_data_and_work(spark):
    """Little skew and work: coarse. Much of both: a strategy that balances, and auto places fewer passing cells on its fullest part."""
    d = "/root/testdata/sf0.01"
    choose = lambda level, work: run.decide_grid(V.skewed(spark, d, level), (12, 20), 2, F.col("keep"), every=7, work=work)
    assert choose("vlow", 1.0).strategy == "coarse" and choose("extreme", 400.0).strategy in ("auto", "fine")
    told = choose("extreme", 50.0)
    assert told.strategy == "auto" and told.params.f_loc[0] < 0.1 and told.params.f_loc[-1] > 0.9
    v = V.skewed(spark, d, "high")
    seps = partition.auto(v, (12, 20), 4, F.col("keep"), every=7, work=100.0)
    most = lambda rows: measures.imbalance(rows, F.col("keep")).first().most
    assert most(partition.label(v, (12, 20), 4, "auto", separators=seps)) < 0.8 * most(partition.label(v, (12, 20), 4, "coarse"))


def test_auto_beyond_the_driver(spark, sf):
    v = V.skewed(spark, sf, "high")
    many = partition.auto(v, (1, 5), 4, F.col("keep"), every=3, most=10)
    costs = [r.cost_milli for r in partition.tile_costs(v, (1, 5), partition.tile_density(v, (1, 5), F.col("keep"), 3)).orderBy("g_ord").collect()]
    cut = [0, *many, len(costs)]
    assert len(many) == 3 and max(sum(costs[a:b]) for a, b in zip(cut, cut[1:])) < 1.5 * sum(costs) / 4


def test_model_details():
    p = cost.CostParams(512e3, 128, 4, p_elem=10, f_glb=0.5, f_loc=(0.2, 0.8))
    assert (p.n_loc, p.n_grid, p.n_loc_grids, p.n_ftd_grid) == (128e3, 4e3, 32, 2e3)
    assert cost.sampling(p) == 2 and cost.sampling(cost.replace(p, sample_fraction=0.01)) == pytest.approx(0.01 * 128e3 * 12.2)
    for s in cost.STRATEGIES:
        assert sum(cost.breakdown(p, s).values()) == pytest.approx(cost.total(p, s))
    x = np.arange(200_000.0)
    assert cost.measure_p_elem(np.sort, np.random.default_rng(0).permutation(x)) > 2
    assert cost.rank_agreement({"a": 1.0, "b": 2.0, "c": 2.02}, {"a": 5, "b": 9, "c": 8}) == (True, 1.0)
    assert cost.rank_agreement({"a": 1.0, "b": 2.0}, {"a": 9, "b": 5}) == (False, 0.0)


def test_measures_that_run(spark, sf):
    assert measures.time_query(spark.range(10), 2) > 0
    assert measures.relative_gain(4.0, 1.0) == 75 and measures.speedup_table({1: 8.0, 2: 4.0, 4: 2.5}) == [(1, 1.0, 1.0), (2, 2.0, 1.0), (4, 3.2, 0.8)]
    loading, query, ratio = baselines.ingest_ratio(V.orders2d(spark, sf), (4, 25), (5, 20), FIVE)
    assert loading > 0 and ratio == loading / query
    assert measures.ring_io_counts(V.orders2d(spark, "/root/testdata/sf0.01").slab, (38, 26), (2, 1), 16)["all_reuse"][0] == 136 * 82


def test_bucketed_tables_join_without_a_shuffle(spark, sf, tmp_path):
    v = V.orders2d(spark, sf)
    for name in ("left_cells", "right_cells"):
        v.df.select("x", "y", "c").write.mode("overwrite").bucketBy(4, "x").sortBy("x").option("path", str(tmp_path / name)).saveAsTable(name)
    joined = spark.table("left_cells").hint("merge").join(spark.table("right_cells"), ["x", "y"])
    plan = spark.table("left_cells").groupBy("x").agg(F.sum("c"))._jdf.queryExecution().executedPlan().toString()
    assert joined.count() == v.df.count() and "Exchange" not in plan
    for name in ("left_cells", "right_cells"):
        spark.sql(f"DROP TABLE {name}")


@pytest.fixture
def stream(spark, sf, tmp_path):
    rows = V.read(spark, sf, "events").orderBy("ts").limit(300).coalesce(1)
    rows.write.parquet(str(tmp_path / "in"))
    return E.event_stream(spark, str(tmp_path / "in"), rows.schema), rows.withColumn("ts", F.col("ts").cast("timestamp")), tmp_path


def finished(df, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(180)
    return q


def test_late_data_is_left_out(spark, tmp_path):
    from datetime import datetime, timedelta

    t0 = datetime(2024, 1, 1, 12)
    schema = "event_id long, ts timestamp, user_id long, value double"
    folder = str(tmp_path / "late")
    for i, rows in enumerate(([(1, t0, 1, 1.0)], [(2, t0 + timedelta(hours=5), 1, 1.0)], [(4, t0 + timedelta(hours=6), 1, 1.0)], [(3, t0, 1, 1.0)], [(5, t0 + timedelta(hours=30), 1, 1.0)])):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
    df = E.event_stream(spark, folder, spark.read.parquet(folder).schema, files=1)
    finished(E.tumbling(df, "1 hour", "1 hour"), "append", "late_windows")
    assert sum(r.n for r in spark.table("late_windows").collect()) == 3  # event 3 came too late, the last window is open


def test_tiles_with_state(spark, stream):
    df, rows, _ = stream
    finished(E.tile_state(df, 24), "update", "tile_state")
    last = spark.table("tile_state").groupBy("tile").agg(F.max(F.struct("n", "high")).alias("s")).select("tile", "s.*")
    assert sorted(map(tuple, last.collect())) == sorted(map(tuple, E.running_tiles(rows, 24).select("tile", "n", "high").collect()))


def test_stream_joins_a_table(spark, sf, stream):
    df, rows, _ = stream
    names = V.read(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey")
    finished(E.with_table(df, names, "user_id"), "append", "with_names")
    assert sorted(map(tuple, spark.table("with_names").select("event_id", "c_nationkey").collect())) == sorted(map(tuple, rows.join(names, "user_id").select("event_id", "c_nationkey").collect()))


def test_batches_merge(spark, stream):
    df, rows, tmp_path = stream
    E.merge_batches(E.partial_tiles(df, 24), str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination(180)
    merged = E.merged_batches(spark, str(tmp_path / "out"))
    assert sorted(map(tuple, merged.collect())) == sorted(map(tuple, E.running_tiles(rows, 24).select("tile", "n", "high").collect()))
