"""Byte-pair encoding in batches: the library's ids, without work that grows with what is known."""

import random

import numpy as np
from tessella import _tokenizer_assets as P
import pytest

from tessella.llm import bpe

PATH = P.path("byte_bpe_50k.json")
SYLLABLES = ["th", "an", "in", "er", "on", "sh", "or", "ti", "ea", "wh", "ble", "é", "ñ"]


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(PATH)


def words(rng: random.Random, n: int, most: int) -> list[str]:
    return ["".join(rng.choices(SYLLABLES, k=rng.randint(1, most))) for _ in range(n)]


def test_wrong_guesses_are_merged_as_a_batch(library, monkeypatch):
    codec, calls = bpe.Codec(PATH), []
    merge = codec.vocabulary.merge
    monkeypatch.setattr(codec.vocabulary, "merge", lambda w: calls.append(w) or merge(w))
    text = " ".join(words(random.Random(1), 4000, 6))
    assert codec.encode_batch([text]) == [library.encode(text, add_special_tokens=False).ids]
    assert len(calls) < 200


def test_known_units_are_looked_up_and_not_walked(library):
    class Known(dict):
        def walked(self, *_):
            raise AssertionError("what is known is walked for each batch")

        keys = items = values = __iter__ = walked

    codec = bpe.Codec(PATH)
    rng = random.Random(2)
    codec.encode_batch([" ".join(words(rng, 500, 4))])
    codec.after, codec.first = Known(codec.after), Known(codec.first)
    if hasattr(codec, "words"):
        codec.words = Known(codec.words)
    text = " ".join(words(rng, 500, 4))
    assert codec.encode_batch([text]) == [library.encode(text, add_special_tokens=False).ids]


def test_long_and_odd_words(library):
    """Words on both sides of the length up to which batches are merged, units that start with a space, lone tokens."""
    rng = random.Random(3)
    texts = ["".join(rng.choices(SYLLABLES, k=k)) for k in range(1, 120)] + words(rng, 300, 30)
    texts += [" ||'|", " a", "a ", "  x. y,", "x .", " \n\ta b", "<|endoftext|> a<|endoftext|>", "", "=" * 500, "é" * 31, "語" * 40]
    texts += ["".join(rng.choices(" \n\t\x1c\x85ab'.,!1é", k=30)) for _ in range(300)]
    texts += [t.decode("utf-8", "ignore") for t in list(bpe.Vocabulary(PATH).ids)[::25]]
    codec, want = bpe.Codec(PATH), library.encode_batch(texts, add_special_tokens=False)
    assert codec.encode_batch(texts) == [e.ids for e in want]
    ids, counts = codec.encode_flat(texts)
    v = codec.vocabulary
    assert [str(x, "utf-8", "replace") for x in v.spans(v.texts, ids, counts)] == library.decode_batch([e.ids for e in want], skip_special_tokens=False)
    assert [bytes(x)[:-1].decode() for x in v.spans(v.numbers, ids, counts)] == [",".join(map(str, e.ids)) for e in want]


def test_a_lone_token_is_not_taken_for_a_pair():
    v = bpe.Vocabulary(PATH)
    zero = v.bytes[0]
    joined = [t for b, t in v.ids.items() if v.merge(zero + b) != [0, t]]
    assert joined
    for t in joined:
        v._whole(t)
    assert not v.compatible(np.array(joined)).any()


def test_lookup_finds_keys_whose_places_collide():
    rng = np.random.default_rng(4)
    keys = np.unique(rng.integers(0, 1 << 40, 5000))
    find = bpe.Lookup(keys, np.arange(len(keys), dtype=np.int32), -1)
    assert (find(keys) == np.arange(len(keys))).all()
    other = np.setdiff1d(rng.integers(0, 1 << 40, 5000), keys)
    assert (find(other) == -1).all() and len(find(other[:0])) == 0
