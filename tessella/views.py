"""Array views over the given tables."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import Slab, View, div
from .store import once


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def orders2d(spark: SparkSession, sf_dir: str, width: int = 100) -> View:
    """Rows of `width` orders; a range of rows is also a range of stored keys."""
    orders = read(spark, sf_dir, "orders")
    top = orders.agg(F.max("o_orderkey")).first()[0]
    key = F.col("o_orderkey")
    df = orders.select(div(key, width).alias("x"), (key % width).alias("y"), F.col("o_totalprice").alias("v"), cents("o_totalprice").alias("c"), key)
    return View(df, ("x", "y"), Slab((0, 0), (-1 if top is None else top // width, width - 1)), lambda s: F.col("o_orderkey").between(s.lo[0] * width, s.hi[0] * width + width - 1))


def repeated(spark: SparkSession, sf_dir: str, times: int, width: int = 1000) -> View:
    """The orders one after the other `times` times, rows of `width`: a larger array for timing, stored as cells in row-major order."""
    orders = read(spark, sf_dir, "orders")
    n = orders.count()
    key = F.col("o_orderkey") + F.col("id") * n

    def write(path: str) -> None:
        cells = orders.join(F.broadcast(spark.range(times))).select(div(key, width).alias("x"), (key % width).alias("y"), F.col("o_totalprice").alias("v"), cents("o_totalprice").alias("c"))
        cells.repartitionByRange(16, "x").sortWithinPartitions("x", "y").write.parquet(path)

    df = spark.read.parquet(once(spark, ("repeated", sf_dir, times, width), write))
    return View(df, ("x", "y"), Slab((0, 0), ((n * times) // width - 1, width - 1)), lambda s: F.col("x").between(s.lo[0], s.hi[0]))


def orders3d(spark: SparkSession, sf_dir: str) -> View:
    key = F.col("o_orderkey")
    df = read(spark, sf_dir, "orders").select(div(key, 1000).alias("x"), (div(key, 20) % 50).alias("y"), (key % 20).alias("z"), cents("o_totalprice").alias("c"))
    return View.infer(df, ("x", "y", "z"))


def embed2d(spark: SparkSession, sf_dir: str) -> View:
    """Vectors by component; values in millionths, so that sums are exact."""
    df = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("x"), F.posexplode("embedding").alias("y", "v")).select("x", F.col("y").cast("long").alias("y"), F.floor(F.col("v").cast("double") * 1000000).cast("long").alias("c"))
    return View.infer(df, ("x", "y"))


def part1d(spark: SparkSession, sf_dir: str) -> View:
    return View.infer(read(spark, sf_dir, "part").select(F.col("p_partkey").alias("x"), cents("p_retailprice").alias("c")), ("x",))


def cust1d(spark: SparkSession, sf_dir: str) -> View:
    return View.infer(read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("x"), cents("c_acctbal").alias("c")), ("x",))


def docs1d_masked(spark: SparkSession, sf_dir: str) -> View:
    """Text sizes of labelled documents; other cells are missing (null)."""
    docs, labels = read(spark, sf_dir, "documents").select("doc_id", "n_chars"), read(spark, sf_dir, "labels").select("doc_id", "quality")
    df = docs.join(labels, "doc_id", "left").select(F.col("doc_id").alias("x"), F.when(F.col("quality").isNotNull(), F.col("n_chars")).alias("c"))
    return replace(View.infer(df, ("x",)), scattered=docs.count())


def pages1d(spark: SparkSession, sf_dir: str) -> View:
    return View.infer(read(spark, sf_dir, "pages").select(F.col("page_id").alias("x"), F.length("html").cast("long").alias("c")), ("x",))


def collapsed(df: DataFrame, dims: list[Column], value: Column) -> View:
    """One cell of several events: their count n and sum c. Bounds are those of the events, so finding them shuffles nothing."""
    names = ("x", "y")[: len(dims)]
    events = df.select(*[d.cast("long").alias(n) for d, n in zip(dims, names, strict=True)], value.alias("_v"))
    slab = View.infer(events, names).slab
    return View(events.groupBy(*names).agg(F.count("*").alias("n"), F.sum("_v").alias("c")), names, slab, scattered=events.count())


def ship2d(spark: SparkSession, sf_dir: str) -> View:
    """Ship day by supplier."""
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date"))
    return collapsed(read(spark, sf_dir, "lineitem"), [day, F.col("l_suppkey")], cents("l_extendedprice"))


def lines2d(spark: SparkSession, sf_dir: str) -> View:
    return collapsed(read(spark, sf_dir, "lineitem"), [F.col("l_orderkey"), F.col("l_linenumber")], cents("l_extendedprice"))


def hour() -> Column:
    return F.timestamp_diff("HOUR", F.lit("2024-01-01 00:00:00").cast("timestamp_ntz"), F.date_trunc("hour", F.col("ts")).cast("timestamp_ntz"))


def ev2d(spark: SparkSession, sf_dir: str) -> View:
    """Hour by user."""
    return collapsed(read(spark, sf_dir, "events"), [hour(), F.col("user_id")], cents("value"))


def ev1d(spark: SparkSession, sf_dir: str) -> View:
    return collapsed(read(spark, sf_dir, "events"), [hour()], cents("value"))


def conv2d(spark: SparkSession, sf_dir: str) -> View:
    return View.infer(read(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("x"), F.col("turn").cast("long").alias("y"), F.length("text").cast("long").alias("c")), ("x", "y"))


#: Shares (of 50 or 100 cells) that pass in each equal part of the rows, fixed values.
SKEW = {"vlow": (50, (24, 26)), "low": (50, (20, 30)), "high": (50, (10, 40)), "extreme": (50, (0, 50)), "cloudlike": (100, (55, 100, 100, 56)), "terrainlike": (100, (65, 43, 40, 62))}


def skewed(spark: SparkSession, sf_dir: str, level: str) -> View:
    """orders2d with `keep`, whose share differs between the parts."""
    of, shares = SKEW[level]
    view = orders2d(spark, sf_dir)
    n = max(1, view.slab.extent[0])
    part = div(F.col("x") * len(shares), n)
    limit = F.element_at(F.array(*[F.lit(s) for s in shares]), part.cast("int") + 1)
    return View(view.df.withColumn("keep", (F.col("o_orderkey") * 19) % of < limit), view.dims, view.slab, view.stored)
