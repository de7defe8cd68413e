"""Near copies of whole texts in the pipeline."""

import random

from tessella.llm import simhash


def test_near_dedup_drops_similar_texts(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choices("abcdefghij", k=6))
    rows = []
    for g in range(40):
        base = [word() for _ in range(200)]
        near, far = list(base), list(base)
        for at in (30, 120):  # 10 of 196 shingles change: similarity 0.9
            near[at] = word()
        for at in range(5, 200, 20):  # 48 of 196: similarity 0.6
            far[at] = word()
        rows += [(3 * g, " ".join(base)), (3 * g + 1, " ".join(near).upper()), (3 * g + 2, " ".join(far))]
    docs = spark.createDataFrame([*rows, rows[0], (None, rows[1][1]), (None, None), (900, "")], "doc_id long, text string")
    kept = sorted(r.doc_id for r in simhash.keep_dissimilar(docs).collect())
    assert kept == sorted([x for x, _ in rows if x % 3 != 1] + [900])


def test_near_dedup_of_a_crowd(spark):
    rng = random.Random(9)
    base = [f"w{rng.randrange(10**6)}" for _ in range(120)]
    texts = []
    for i in range(120):
        words = list(base)
        words[i] = f"x{i}"
        texts.append(" ".join(words))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert [r.doc_id for r in simhash.keep_dissimilar(docs, cap=4).collect()] == [0]
