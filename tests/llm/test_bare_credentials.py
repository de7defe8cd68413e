"""Credentials of uncovered formats among the labelled rows."""

import random

from tessella.llm import secret_scan


def test_bare_credentials_in_labelled_rows(spark):
    rng = random.Random(6)
    prose = lambda: " ".join("".join(rng.choices(["the", "ing", "er", "and", "tion", "st"], k=rng.randint(2, 6))) for _ in range(60))
    fresh = secret_scan.known_formats(30, 77)
    kinds = [[v for i, v in enumerate(fresh) if i % 7 == k] for k in (1, 2, 3, 5)]  # bare tokens that no base pattern covers
    rows = [prose() + " " + t + " " + prose() for group in kinds for t in group]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1) for i in range(len(rows)) if i % 30 < 15], "doc_id long, quality int")
    found = [r.n_format for r in secret_scan.scan(docs, labels).orderBy("doc_id").collect()]
    assert all(sum(n > 0 for n in found[at : at + 30]) >= 27 for at in range(0, 120, 30)) and max(found) == 1
