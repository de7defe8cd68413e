"""The pipeline's near dedup goes through fingerprints and the pigeonring filter, and verifies what they bring together."""

import random

import numpy as np

from tessella.llm import simhash


def texts(groups=30, words=400):
    rng = random.Random(21)
    word = lambda: "".join(rng.choices("abcdefghij", k=6))
    out = []
    for _ in range(groups):
        base = [word() for _ in range(words)]
        for k in (0, 1, 2, 3):
            near = list(base)
            for at in rng.sample(range(words), k):
                near[at] = word()
            out.append(" ".join(near))
    return out


def test_the_filter_finds_all_within_two_bits(spark):
    docs = spark.createDataFrame([(i, i, t) for i, t in enumerate(texts())], "doc long, doc_id long, text string")
    units = simhash.materialise(simhash.whole_texts(docs))
    prints = {r.digest: r._print for r in units.collect()}
    want = {frozenset((a, b)) for a in prints for b in prints if a != b and (prints[a] ^ prints[b]).bit_count() <= 2}
    # texts of one fingerprint are held against one of them, which stands for it in its links
    stands = {p: min(d for d, q in prints.items() if q == p) for p in prints.values()}
    want = {frozenset((a, b)) for a, b in want if (prints[a] == prints[b] and stands[prints[a]] in (a, b)) or (stands[prints[a]], stands[prints[b]]) == (a, b)}
    assert want and {frozenset((r.u, r.v)) for r in simhash.close_texts(units).collect()} == want


def test_near_copies_go_where_no_band_meets(spark, monkeypatch):
    """What the filter brings together is dropped without any band; far texts of one fingerprint stay."""

    def apart(hashes, starts, many, rows):
        return np.random.default_rng().integers(0, 2**63, size=(len(starts), many), dtype=np.uint64)

    monkeypatch.setattr(simhash, "signatures", apart)
    every = texts(8)
    docs = spark.createDataFrame(list(enumerate([*every, "one two three", "four"])), "doc_id long, text string")
    kept = {r.doc_id for r in simhash.keep_dissimilar(docs).collect()}
    assert kept >= {*range(0, 32, 4), 32, 33} and len(kept) < 30


def test_texts_of_one_fingerprint_are_verified(spark, monkeypatch):
    monkeypatch.setattr(simhash, "majority", lambda h: 5)
    docs = spark.createDataFrame(list(enumerate(texts(6))), "doc_id long, text string")
    assert {r.doc_id for r in simhash.keep_dissimilar(docs).collect()} == set(range(0, 24, 4))
