"""Relational operators, functions and SQL around the methods."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType

from .. import baselines
from .. import oracles as O
from .. import views as V
from ..functions.aggs import COUNT, FIVE
from ..model import Slab
from ..operators.grid import grid_agg
from ..operators.sliding import sliding_agg
from ..sqlapi import explain_sql, register_functions
from ..store import fresh_path
from .registry import TILE, TWO, add


def _operators() -> None:
    o = V.orders2d
    t = lambda s, d: grid_agg(o(s, d), TILE, FIVE)
    tsql = f"WITH t AS ({O.grid('orders2d', TILE)}) "
    slab = Slab((2, 10), (8, 40))
    add("scan_slab", lambda s, d: o(s, d).cut(slab).df.select("x", "y", "c"), "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT x, y, c FROM cells WHERE x BETWEEN 2 AND 8 AND y BETWEEN 10 AND 40")
    add("slab_cut", lambda s, d: o(s, d).cut(slab).df.agg(F.count("*").alias("n"), F.sum("c").alias("c")), "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT count(*) AS n, CAST(sum(c) AS BIGINT) AS c FROM cells WHERE x BETWEEN 2 AND 8 AND y BETWEEN 10 AND 40")
    add("project_calc", lambda s, d: V.read(s, d, "lineitem").select("l_orderkey", (V.cents("l_extendedprice") * (100 - V.cents("l_discount"))).alias("net")), "SELECT l_orderkey, CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT)) AS net FROM lineitem")
    add("filter_threshold", lambda s, d: V.read(s, d, "orders").where((F.col("o_totalprice") >= 250000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & ~F.col("o_orderstatus").like("P%")).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_totalprice >= 250000 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus NOT LIKE 'P%'")
    add("filter_missing", lambda s, d: V.docs1d_masked(s, d).df.where("c IS NOT NULL").select("x", "c"), "WITH c AS (" + O.CELLS["docs1d_masked"] + ") SELECT x, c FROM c WHERE c IS NOT NULL")
    add("join_cells", lambda s, d: V.part1d(s, d).df.join(V.cust1d(s, d).df.withColumnRenamed("c", "c2"), "x"), f"WITH a AS ({O.CELLS['part1d']}), b AS ({O.CELLS['cust1d']}) SELECT x, a.c, b.c AS c2 FROM a JOIN b USING (x)")
    add("join_axis_labels", lambda s, d: V.read(s, d, "customer").groupBy("c_nationkey").agg(F.sum(V.cents("c_acctbal")).alias("total")).join(F.broadcast(V.read(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(V.read(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name", "total"), "SELECT n_name, r_name, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS total FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")

    def asof(s: SparkSession, d: str) -> DataFrame:
        """Each event with the last event of value 50 or more of its user, up to its time."""
        e = V.read(s, d, "events")
        w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
        return e.select("event_id", F.last(F.when(F.col("value") >= 50, F.col("event_id")), ignorenulls=True).over(w).alias("last_high"))

    add("asof_events", asof, "SELECT event_id, last_value(CASE WHEN value >= 50 THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_high FROM events")
    add("semi_labelled", lambda s, d: V.read(s, d, "documents").join(V.read(s, d, "labels"), "doc_id", "left_semi").select("doc_id", "n_chars"), "SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
    frame = lambda s, v: s.range(v.slab.extent[0]).select((F.col("id") + v.slab.lo[0]).alias("x"))
    add("anti_empty_tiles", lambda s, d: (lambda v: frame(s, v).join(v.df, "x", "left_anti"))(V.ev1d(s, d)), f"WITH c AS ({O.CELLS['ev1d']}) SELECT x FROM (SELECT unnest(range((SELECT min(x) FROM c), (SELECT max(x) + 1 FROM c))) AS x) WHERE x NOT IN (SELECT x FROM c)")
    add("densify_ev1d", lambda s, d: (lambda v: frame(s, v).join(v.df, "x", "left").select("x", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("c", F.lit(0)).alias("c")))(V.ev1d(s, d)), f"WITH c AS ({O.CELLS['ev1d']}) SELECT x, coalesce(n, 0) AS n, coalesce(c, 0) AS c FROM (SELECT unnest(range((SELECT min(x) FROM c), (SELECT max(x) + 1 FROM c))) AS x) LEFT JOIN c USING (x)")

    def lateral(s: SparkSession, d: str) -> DataFrame:
        o(s, d).df.createOrReplaceTempView("tessella_cells")
        return s.sql("SELECT a, sum(c) AS total FROM tessella_cells LATERAL VIEW explode(sequence(greatest(0, x - 2), x)) e AS a GROUP BY a")

    add("lateral_boxes", lateral, "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT x - i AS a, CAST(sum(c) AS BIGINT) AS total FROM cells, range(3) t(i) WHERE x - i >= 0 GROUP BY 1")
    add("rollup_tiles", lambda s, d: t(s, d).rollup("g0", "g1").agg(F.sum("cnt").alias("cnt"), F.grouping_id().cast("long").alias("lvl")), tsql + "SELECT g0, g1, CAST(sum(cnt) AS BIGINT) AS cnt, CAST(grouping_id(g0, g1) AS BIGINT) AS lvl FROM t GROUP BY ROLLUP (g0, g1)")
    add("cube_dims", lambda s, d: t(s, d).cube("g0", "g1").agg(F.sum("total").alias("total")), tsql + "SELECT g0, g1, CAST(sum(total) AS BIGINT) AS total FROM t GROUP BY CUBE (g0, g1)")
    add("gsets_tiles", lambda s, d: t(s, d).groupingSets([["g0"], ["g1"]], "g0", "g1").agg(F.max("high").alias("high")), tsql + "SELECT g0, g1, max(high) AS high FROM t GROUP BY GROUPING SETS ((g0), (g1))")
    add("pivot_grid", lambda s, d: grid_agg(o(s, d), (50, 50), (COUNT,)).groupBy("g0").pivot("g1", [0, 1]).agg(F.sum("cnt")).select("g0", F.col("0").alias("left_n"), F.col("1").alias("right_n")), f"WITH t AS ({O.grid('orders2d', (50, 50), ('cnt',))}) SELECT g0, CAST(sum(cnt) FILTER (WHERE g1 = 0) AS BIGINT) AS left_n, CAST(sum(cnt) FILTER (WHERE g1 = 1) AS BIGINT) AS right_n FROM t GROUP BY 1")
    w = lambda: Window.partitionBy("g0").orderBy(F.desc("total"), "g1")
    add("rank_tiles", lambda s, d: t(s, d).select("g0", "g1", F.row_number().over(w()).cast("long").alias("rn"), F.rank().over(w()).cast("long").alias("rk"), F.ntile(2).over(w()).cast("long").alias("half"), F.round(F.percent_rank().over(w()), 6).alias("pr")), tsql + "SELECT g0, g1, row_number() OVER w AS rn, rank() OVER w AS rk, ntile(2) OVER w AS half, round(percent_rank() OVER w, 6) AS pr FROM t WINDOW w AS (PARTITION BY g0 ORDER BY total DESC, g1)")
    add("topk_tiles", lambda s, d: t(s, d).orderBy(F.desc("total"), "g0", "g1").limit(10).select("g0", "g1", "total"), tsql + "SELECT g0, g1, total FROM t ORDER BY total DESC, g0, g1 LIMIT 10")
    add("except_methods_empty", lambda s, d: sliding_agg(o(s, d), 3, TWO).exceptAll(sliding_agg(o(s, d), 3, TWO, method="frame")).agg(F.count("*").alias("differences")), "SELECT CAST(0 AS BIGINT) AS differences")
    add("union_slabs", lambda s, d: (lambda v: v.cut(Slab((0, 0), (3, 99))).df.select("x", "y").union(v.cut(Slab((2, 0), (5, 99))).df.select("x", "y")).distinct())(o(s, d)), "WITH c AS (" + O.CELLS["orders2d"] + ") SELECT x, y FROM c WHERE x <= 3 UNION SELECT x, y FROM c WHERE x BETWEEN 2 AND 5")
    add("intersect_slabs", lambda s, d: (lambda v: v.cut(Slab((0, 0), (3, 99))).df.select("x", "y").intersect(v.cut(Slab((2, 0), (5, 99))).df.select("x", "y")))(o(s, d)), "WITH c AS (" + O.CELLS["orders2d"] + ") SELECT x, y FROM c WHERE x <= 3 INTERSECT SELECT x, y FROM c WHERE x BETWEEN 2 AND 5")
    add("fn_math", lambda s, d: V.part1d(s, d).df.select("x", F.expr("c div 7").alias("q"), F.pmod("c", F.lit(11)).alias("m"), F.floor(F.sqrt("c")).cast("long").alias("r"), F.greatest("c", F.lit(100000)).alias("g")), f"WITH c AS ({O.CELLS['part1d']}) SELECT x, c // 7 AS q, c % 11 AS m, CAST(floor(sqrt(c)) AS BIGINT) AS r, greatest(c, 100000) AS g FROM c")
    add("fn_array", lambda s, d: V.read(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.array_max(F.transform(F.slice("embedding", 1, 8), lambda x: F.floor(x.cast("double") * 1000).cast("long"))).alias("top")), "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS pos, list_max(list_transform(embedding[1:8], lambda x: CAST(floor(CAST(x AS DOUBLE) * 1000) AS BIGINT))) AS top FROM embeddings")
    add("fn_json", lambda s, d: V.read(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
    add("fn_string", lambda s, d: V.read(s, d, "pages").select("page_id", F.length("url").cast("long").alias("n"), F.substring("url", 1, 7).alias("head"), F.regexp_extract("url", "//([^/]+)/", 1).alias("host")), "SELECT page_id, CAST(length(url) AS BIGINT) AS n, substr(url, 1, 7) AS head, regexp_extract(url, '//([^/]+)/', 1) AS host FROM pages")
    add("fn_date", lambda s, d: V.read(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n")), "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2")
    add("fn_null", lambda s, d: V.docs1d_masked(s, d).df.select("x", F.coalesce("c", F.lit(-1)).alias("c"), F.nullif(F.coalesce("c", F.lit(0)), F.lit(0)).alias("z")), f"WITH c AS ({O.CELLS['docs1d_masked']}) SELECT x, coalesce(c, -1) AS c, nullif(coalesce(c, 0), 0) AS z FROM c")
    add("fn_cast", lambda s, d: V.read(s, d, "part").select("p_partkey", F.col("p_retailprice").cast("decimal(12,2)").cast("string").alias("price"), F.expr("try_cast(p_name AS int)").alias("none")), "SELECT p_partkey, CAST(CAST(p_retailprice AS DECIMAL(12,2)) AS VARCHAR) AS price, TRY_CAST(p_name AS INT) AS none FROM part")

    def sql_surface(s: SparkSession, d: str) -> DataFrame:
        o(s, d).df.createOrReplaceTempView("tessella_cells")
        return s.sql("SELECT x div 10 AS g0, y div 20 AS g1, count(c) AS cnt, sum(c) AS total FROM tessella_cells GROUP BY 1, 2")

    add("sql_surface", sql_surface, O.grid("orders2d", TILE, O.SIMPLE))

    def udtf(s: SparkSession, d: str) -> DataFrame:
        @F.udtf(returnType="a long")
        class CoveringBoxes:
            def eval(self, x: int, g: int):
                for a in range(max(0, x - g + 1), x + 1):
                    yield (a,)

        s.udtf.register("covering_boxes", CoveringBoxes)
        V.part1d(s, d).df.createOrReplaceTempView("tessella_line")
        return s.sql("SELECT a, count(*) AS cnt, sum(c) AS total FROM tessella_line, LATERAL covering_boxes(x, 3) GROUP BY a")

    add("udtf_boxes", udtf, f"WITH c AS ({O.CELLS['part1d']}) SELECT x - i AS a, count(*) AS cnt, CAST(sum(c) AS BIGINT) AS total FROM c, range(3) t(i) WHERE x - i >= 0 GROUP BY 1")


def _formats() -> None:
    """Files that Spark reads and writes: the cells there and back."""
    cells = O.cells("orders2d") + " SELECT x, y, c FROM cells"

    def there_and_back(s: SparkSession, d: str, kind: str) -> DataFrame:
        df = V.orders2d(s, d).df.select("x", "y", "c")
        path = fresh_path(s, kind)
        if kind == "text":
            df.select(F.concat_ws(" ", "x", "y", "c").alias("value")).write.text(path)
            parts = F.split("value", " ")
            return s.read.text(path).select(*[F.get(parts, i).cast("long").alias(n) for i, n in enumerate(("x", "y", "c"))])
        df.write.format(kind).save(path)
        return s.read.schema(df.schema).format(kind).load(path)

    for kind in ("csv", "json", "orc", "text"):
        add(f"{kind}_roundtrip", lambda s, d, k=kind: there_and_back(s, d, k), cells)

    def partitioned(s: SparkSession, d: str) -> DataFrame:
        """A sink by bands of rows, whose folders prune the scan."""
        path = fresh_path(s, "bands")
        df = V.orders2d(s, d).df.select((F.col("x") / 10).cast("long").alias("band"), "x", "y", "c")
        df.write.partitionBy("band").parquet(path)
        return s.read.parquet(path).where("band = 1").groupBy("x").agg(F.sum("c").alias("total"))

    add("partitioned_sink", partitioned, "WITH cells AS (" + O.CELLS["orders2d"] + ") SELECT x, CAST(sum(c) AS BIGINT) AS total FROM cells WHERE x BETWEEN 10 AND 19 GROUP BY 1")
    add("ingest_load_first", lambda s, d: baselines.load_first(V.orders2d(s, d), (16, 25), TILE, FIVE), O.grid("orders2d", TILE))


def _user_functions() -> None:
    o = V.orders2d
    cells = "WITH cells AS (" + O.CELLS["orders2d"] + ") "

    @F.udf(LongType())
    def plain(c: int) -> int:
        return c // 100

    @F.pandas_udf(LongType())
    def whole(c: pd.Series) -> pd.Series:
        return c // 100

    @F.arrow_udf(LongType())
    def arrow(c: pa.Array) -> pa.Array:
        return pa.compute.divide(c, 100)

    for name, fn in (("udf_scalar", plain), ("udf_pandas", whole), ("udf_arrow", arrow)):
        add(name, lambda s, d, f=fn: o(s, d).df.select("x", "y", f("c").alias("w")), cells + "SELECT x, y, c // 100 AS w FROM cells")

    @F.pandas_udf(DoubleType())
    def spread(c: pd.Series) -> float:
        return float(c.max() - c.min())

    add("udaf_grouped", lambda s, d: o(s, d).df.groupBy((F.col("x") / 10).cast("long").alias("g0")).agg(spread("c").alias("spread")), cells + "SELECT x // 10 AS g0, CAST(max(c) - min(c) AS DOUBLE) AS spread FROM cells GROUP BY 1")
    row = cells + "SELECT x, CAST(sum(c) AS BIGINT) AS total FROM cells WHERE y < 50 GROUP BY 1"

    def arrows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.compute.less(b["y"], 50)).select(["x", "c"])

    def frames(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            yield p.loc[p["y"] < 50, ["x", "c"]]

    add("map_in_arrow", lambda s, d: o(s, d).df.select("x", "y", "c").mapInArrow(arrows, "x long, c long").groupBy("x").agg(F.sum("c").alias("total")), row)
    add("map_in_pandas", lambda s, d: o(s, d).df.select("x", "y", "c").mapInPandas(frames, "x long, c long").groupBy("x").agg(F.sum("c").alias("total")), row)

    def paired(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"x": [int((a["x"] if len(a) else b["x"]).iloc[0])], "both": [int(a["c"].sum() - b["c"].sum())]})

    def cogrouped(s: SparkSession, d: str) -> DataFrame:
        a, b = V.part1d(s, d).df, V.cust1d(s, d).df
        return a.groupBy("x").cogroup(b.groupBy("x")).applyInPandas(paired, "x long, both long")

    add("cogroup_cells", cogrouped, f"WITH a AS ({O.CELLS['part1d']}), b AS ({O.CELLS['cust1d']}) SELECT x, CAST(coalesce(a.c, 0) - coalesce(b.c, 0) AS BIGINT) AS both FROM a FULL JOIN b USING (x)")


def _joins() -> None:
    a = lambda s, d: V.part1d(s, d).df
    b = lambda s, d: V.cust1d(s, d).df.withColumnRenamed("c", "c2")
    both = f"WITH a AS ({O.CELLS['part1d']}), b AS ({O.CELLS['cust1d']}) SELECT x, a.c, b.c AS c2 FROM a JOIN b USING (x)"
    for hint in ("merge", "shuffle_hash", "broadcast"):
        add(f"join_{hint}", lambda s, d, h=hint: a(s, d).join(b(s, d).hint(h), "x"), both)

    def asof(s: SparkSession, d: str) -> DataFrame:
        """Each event with the last order of its user (customer) at its time or before: one pass over both tables, by user."""
        e = V.read(s, d, "events").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(1).alias("side"), F.col("event_id").alias("id"))
        o = V.read(s, d, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderdate").alias("t"), F.lit(0).alias("side"), F.col("o_orderkey").alias("id"))
        w = Window.partitionBy("u").orderBy("t", "side", "id").rowsBetween(Window.unboundedPreceding, 0)
        last = F.last(F.when(F.col("side") == 0, F.col("id")), ignorenulls=True).over(w)
        return e.unionByName(o).select("side", "id", last.alias("order_key")).where("side = 1").select(F.col("id").alias("event_id"), "order_key")

    asof_sql = "WITH o AS (SELECT o_custkey, o_orderdate, max(o_orderkey) AS k FROM orders GROUP BY ALL) SELECT event_id, k AS order_key FROM events ASOF LEFT JOIN o ON user_id = o_custkey AND ts >= o_orderdate"
    add("asof_events_orders", asof, asof_sql)

    def lateral(s: SparkSession, d: str) -> DataFrame:
        cells = V.part1d(s, d).df.alias("cells")
        boxes = s.range(3).select(F.col("id").alias("back"))
        return cells.lateralJoin(boxes.where(F.col("back") <= F.col("cells.x").outer()).select((F.col("cells.x").outer() - F.col("back")).alias("a"))).groupBy("a").agg(F.sum("c").alias("total"))

    add("lateral_join_boxes", lateral, f"WITH c AS ({O.CELLS['part1d']}) SELECT x - i AS a, CAST(sum(c) AS BIGINT) AS total FROM c, range(3) t(i) WHERE x - i >= 0 GROUP BY 1")


def _sql() -> None:
    def planned(s: SparkSession, d: str) -> DataFrame:
        """SQL text that the library writes for a request, run as it stands."""
        v = V.orders2d(s, d)
        v.df.createOrReplaceTempView("tessella_planned")
        return s.sql(explain_sql("tessella_planned", v, TILE, FIVE))

    add("sql_planned_grid", planned, O.grid("orders2d", TILE))

    def table_function(s: SparkSession, d: str) -> DataFrame:
        register_functions(s)
        V.orders2d(s, d).df.select("x", "y", "c").createOrReplaceTempView("tessella_grid_input")
        return s.sql("SELECT g0, g1, CAST(sum(cnt) AS BIGINT) AS cnt, CAST(sum(total) AS BIGINT) AS total FROM grid_of(TABLE(tessella_grid_input), 10, 20) GROUP BY g0, g1")

    add("sql_grid_of", table_function, O.grid("orders2d", TILE, O.SIMPLE))


def register() -> None:
    _operators()
    _formats()
    _user_functions()
    _joins()
    _sql()
