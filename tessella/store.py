"""Tables that several steps read, written once to the folder all executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager, nullcontext

from pyspark.sql import DataFrame, SparkSession

#: Under this setting Spark deletes the shuffle files of a query when it ends, else when the driver happens to collect its garbage.
FREES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_written: dict[str, SparkSession] = {}
_once: dict[tuple, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. Where that is unset, a temporary one serves local sessions; a cluster must name one."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    context = spark.sparkContext
    now = context._jsc.sc().getCheckpointDir()
    if not now.isDefined():
        if not context.master.startswith("local[") and context.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="tessella-"))
        now = context._jsc.sc().getCheckpointDir()
    return now.get().rstrip("/")


def fresh_path(spark: SparkSession, name: str = "tessella") -> str:
    """A new path in the shared folder, deleted by release()."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _written[path] = spark
    return path


@contextmanager
def _freeing(spark: SparkSession) -> Iterator[None]:
    """Queries that run inside leave no shuffle files."""
    before = spark.conf.get(FREES, None)
    spark.conf.set(FREES, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(FREES)
        else:
            spark.conf.set(FREES, before)


def materialise(df: DataFrame, free: bool = False) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back: cuts lineage, survives lost executors.

    With `free`, the shuffle files of the write go with it, as nothing reads them again.
    """
    spark = df.sparkSession
    path = fresh_path(spark)
    with _freeing(spark) if free else nullcontext():
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._tessella_path = path
    return out


def together(written: list[DataFrame]) -> DataFrame:
    """The rows of tables of one schema that materialise() wrote, as one scan."""
    return written[0].sparkSession.read.schema(written[0].schema).parquet(*[df._tessella_path for df in written])


def _delete(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session may be gone at exit
        return


def discard(df: DataFrame) -> None:
    """Delete a table that materialise() wrote, once nothing reads it any more."""
    path = getattr(df, "_tessella_path", None)
    if path in _written:
        _delete(_written.pop(path), path)


def once(spark: SparkSession, key: tuple, write: Callable[[str], None]) -> str:
    """The path that `write` filled for this key, the first time it was asked for in this application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _once:
        path = fresh_path(spark, "stored")
        write(path)
        _once[key] = path
    return _once[key]


def release() -> None:
    """Delete all that was written."""
    _once.clear()
    while _written:
        path, spark = _written.popitem()
        _delete(spark, path)


atexit.register(release)
