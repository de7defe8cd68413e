"""What packing's tokenizer remembers is bounded by bytes, and its ids are the library's."""

import random

import numpy as np

from tessella.llm.packing import WordTokenizer
from tessella.llm.queries import WORD_VOCABULARY

BITS = ["a", "The", "the", "it's", "'S", "don't", ",", ".", "..", "?!", "-", " ", "  ", "\n", "\x0b", "\x1c", "\x85", "\xa0", "É", "É", "ß", "×", "H̱", "İ", "中文", "12", "<|endoftext|>", "<|ENDOFTEXT|>", "<|", "ü,", "Z..", "a,", "ΑΣ", "\0"]


def remembered(tokenizer):
    kept = [d for d in vars(tokenizer).values() if isinstance(d, dict)]
    return sum(len(k) + len(v) for d in kept for k, v in d.items())


def test_long_runs_are_forgotten():
    tokenizer = WordTokenizer(WORD_VOCABULARY)
    most = 0
    for i in range(300):
        tokenizer.encode(f"{i}".encode() + b",ab" * 30_000)
        most = max(most, remembered(tokenizer))
    assert most < 65 << 20


def test_ids_are_the_librarys():
    tokenizer, rng = WordTokenizer(WORD_VOCABULARY), random.Random(3)
    for _ in range(4000):
        text = "".join(rng.choices(BITS, k=rng.randrange(14)))
        assert np.frombuffer(tokenizer.encode(text.encode()), "<u4").tolist() == tokenizer.library.encode(text, add_special_tokens=False).ids, text
