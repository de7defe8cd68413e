"""Line dedup with one to three edits in crowded buckets."""

import random

import pytest

from tessella.llm import line_dedup


def edits(a, b):
    p = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        q = [i]
        for j, y in enumerate(b, 1):
            q.append(min(p[j] + 1, q[-1] + 1, p[j - 1] + (x != y)))
        p = q
    return p[-1]


@pytest.mark.parametrize(("most", "seed", "alphabet"), [(2, 14, "zq"), (2, 15, "abcdefgh"), (1, 16, "abcz"), (3, 17, "zqab")])
def test_edits_in_crowded_buckets(spark, most, seed, alphabet):
    rng = random.Random(seed)
    base = ["".join(rng.choices("abcdefgh ", k=k)) + "x" for k in (24, 40, 90)] + ["ab" * 16 + "x"]
    texts = set()
    for _ in range(110):
        s = rng.choice(base)
        for _ in range(rng.choice([1, 2, 3, 4])):
            i, c = rng.randrange(len(s)), rng.choice(alphabet)
            s = rng.choice([s[:i] + c + s[i + 1 :], s[:i] + c + s[i:], s[:i] + s[i + 1 :]])
        if len(s) >= 24 and s == s.strip():
            texts.add(s)
    texts = sorted(texts, key=lambda _: rng.random())
    want = {i for i, x in enumerate(texts) if any(edits(x, y) <= most for y in texts[:i])}
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    report = line_dedup.line_report(df, most, cap=3)
    assert want and {r.doc_id for r in report.collect() if r.removed} == want


def test_one_place_with_many_characters(spark):
    """Lines that differ at one place or two from all others, each with a character of its own: no pivot is shared there."""
    head, tail = "the lines of this crowd are alike ", " but for what stands in their middle"
    texts = [head + chr(0x4E00 + i) + tail for i in range(40)] + [head + chr(0x5E00 + i) * 3 + tail for i in range(40)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    near = {m: {r.doc_id for r in line_dedup.line_report(df, m, cap=4).collect() if r.removed} for m in (1, 2)}
    assert near[1] == set(range(1, 40)) and near[2] == set(range(1, 40))
