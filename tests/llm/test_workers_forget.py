"""A Python worker keeps nothing of the work before: stages run one after the other in the same workers."""

import pyarrow as pa
from pyspark.sql import functions as F

from tessella.llm import secret_scan
from tessella.llm.common import worker_cache


def left_behind(spark, rows):
    """Which keys the workers hold, after `rows` is run by workers that were given a key."""

    def leave(batches):
        worker_cache("before", lambda: bytearray(1000))
        yield from batches

    def told(batches):
        import sys

        held = sys.modules["tessella_worker_cache"].__dict__
        keys = {str(k) for k in held.get("held", held)}
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(["before" in keys] * b.num_rows)], names=["held"])

    given = spark.range(64).repartition(8)
    given.mapInArrow(leave, "id long").count()
    rows.write.format("noop").mode("overwrite").save()
    return given.mapInArrow(told, "held boolean").agg(F.max("held")).first()[0]


def test_redaction_forgets(spark):
    docs = spark.createDataFrame([(i, f"words and more words {i}") for i in range(64)], "doc_id long, text string").repartition(8)
    grammars = secret_scan.learn(secret_scan.known_formats(), ["ordinary", "language"])
    assert not left_behind(spark, secret_scan.redact(docs, None, grammars))


def test_one_key_at_a_time(monkeypatch):
    import sys

    monkeypatch.delitem(sys.modules, "tessella_worker_cache", raising=False)
    assert worker_cache("a", lambda: 1) == 1 and worker_cache("a", lambda: 2) == 1
    assert worker_cache("b", lambda: 3) == 3 and worker_cache("a", lambda: 4) == 4
