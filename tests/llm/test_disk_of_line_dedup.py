"""Line dedup leaves no shuffle files of the steps whose tables it has written."""

import time

import pytest

from tessella.llm import line_dedup
from tessella.store import FREES, materialise


def shuffle_files(spark):
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return {n for i in range(files.size()) if (n := files.apply(i).getName()).startswith("shuffle_")}


def left_over(spark, before):
    """What is there beyond `before`; Spark deletes in the background."""
    until = time.time() + 10
    while (left := shuffle_files(spark) - before) and time.time() < until:
        time.sleep(0.1)
    return left


@pytest.mark.parametrize("cap", [16, 3])
def test_steps_leave_no_shuffle_files(spark, cap):
    base = "a line that is long enough to be compared"
    texts = [base[:i] + c + base[i:] for i in (0, 9, 20, 30) for c in "xyz"] + [base, "another line of quite another kind", base]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    before = shuffle_files(spark)
    gone = line_dedup.removals(docs, line_dedup.WIDE_EDITS, cap=cap)
    assert not left_over(spark, before)
    assert {r.doc for r in gone.collect()} == set(range(1, 13)) | {14}


@pytest.mark.parametrize("was", [None, "false", "true"])
def test_the_setting_is_put_back(spark, was):
    if was:
        spark.conf.set(FREES, was)
    try:
        before = shuffle_files(spark)
        df = materialise(spark.range(1000).groupBy("id").count(), free=True)
        assert spark.conf.get(FREES, None) == was and not left_over(spark, before) and df.count() == 1000
        with pytest.raises(Exception, match="DIVIDE_BY_ZERO"):
            materialise(spark.range(1).selectExpr("1 div id"), free=True)
        assert spark.conf.get(FREES, None) == was
    finally:
        spark.conf.unset(FREES)
