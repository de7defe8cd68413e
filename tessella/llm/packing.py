"""Packing of tokenised texts into sequences of a fixed window.

Bounded-space online best fit: a fixed number of bins stay open, kept in a bitset
by their free space. A piece goes to the fullest open bin that it fits; if there is
none and all bins are open, the fullest closes. Only texts longer than the window
are cut. Each input partition packs on its own, so that no row moves, and pieces are placed in the order in which
they come.

A null or empty text has only the closing id. Repeated rows are packed as often as
they occur.
"""

from __future__ import annotations

import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import byte_alphabet
from .common import byte_texts, slices, worker_cache

WINDOW = 2048
OPEN_BINS = 512
END = 0
#: Bytes of runs and their ids that a worker remembers before they are forgotten, with the bytes that an entry takes besides.
CACHE = 64 << 20
ENTRY = 160
#: What the vocabulary's pre-tokenizer keeps, a fixed value.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


class WordTokenizer:
    """Token ids of texts; runs between ASCII white space are encoded once and remembered.

    Runs of plain Latin characters go straight to the library's merge model, word by word;
    any other run goes through the whole library, since its normaliser may change it. In a
    text of plain Latin characters case goes first and a mark that ends a run is a run of
    its own, so that few runs have to be remembered.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.model = self.library.model
        self.find = regex.compile(PATTERN).findall
        self.plain = regex.compile(r"[!-~À-ÖØ-öø-ÿ]+").fullmatch
        self.other = re.compile(r"[^\t-\r -~À-ÖØ-öø-ÿ]").search
        self.ends = re.compile(rb"(?<=[a-z])([!,.:;?])(?![^\t-\r ])").sub
        self.chars = [c for c, _ in sorted(byte_alphabet().items(), key=lambda x: x[1])]
        #: The ids of runs, and of the words in them, which are runs too; their bytes.
        self.known: dict[bytes, bytes] = {}
        self.held = 0

    def _keep(self, run: bytes, ids: bytes) -> bytes:
        self.known[run] = ids
        self.held += len(run) + len(ids) + ENTRY
        return ids

    def _model(self, word: str) -> bytes:
        ids = [t.id for t in self.model.tokenize(word)]
        return struct.pack(f"<{len(ids)}I", *ids)

    def _word(self, word: str) -> bytes:
        key = word.encode()
        out = self.known.get(key)
        return self._keep(key, self._model(word if word.isascii() else "".join(map(self.chars.__getitem__, key)))) if out is None else out

    def _run(self, run: bytes) -> bytes:
        text = run.decode()
        if "<|" not in text and self.plain(text):
            low = text.lower()
            if low.isascii() and low.isalpha():
                return self._model(low) if low == text else self._word(low)
            return b"".join(map(self._word, self.find(low)))
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _runs(self, text: bytes) -> list[bytes]:
        if b"<|" not in text:
            low = text.decode()
            if not self.other(low):
                text = self.ends(rb" \1", low.lower().encode())
        return text.split()

    def encode(self, text: bytes) -> bytes:
        """The ids as little-endian unsigned 32-bit numbers."""
        runs = self._runs(text)
        known = self.known
        for r in set(runs).difference(known):
            if r not in known:  # as a word of another run
                self._keep(r, self._run(r))
        out = b"".join(map(known.__getitem__, runs))
        if self.held > CACHE:
            self.known, self.held = {}, 0
        return out


class OpenBins:
    """The open bins of one partition, by free space."""

    def __init__(self, window: int, limit: int) -> None:
        self.window, self.limit = window, limit
        self.bits, self.count, self.made = 0, 0, 0
        self.at: list[list[int]] = [[] for _ in range(window + 1)]

    def _take(self, free: int) -> int:
        stack = self.at[free]
        number = stack.pop()
        if not stack:
            self.bits ^= 1 << free
        self.count -= 1
        return number

    def place(self, length: int) -> tuple[int, int]:
        """The bin and the place in it for a piece of 1 to `window` tokens."""
        fitting = self.bits >> length
        if fitting:
            free = length + (fitting & -fitting).bit_length() - 1
            number = self._take(free)
        else:
            free, number = self.window, self.made
            self.made += 1
            if self.count >= self.limit:
                self._take((self.bits & -self.bits).bit_length() - 1)
        left = free - length
        if left:
            if not self.at[left]:
                self.bits |= 1 << left
            self.at[left].append(number)
            self.count += 1
        return number, self.window - free


def pack(docs: DataFrame, path: str, window: int = WINDOW, open_bins: int = OPEN_BINS, with_ids: bool = False) -> DataFrame:
    """A row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset, and on demand token_ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = worker_cache(("words", path), lambda: WordTokenizer(path))
        bins = OpenBins(window, open_bins)
        base = TaskContext.get().partitionId() << 40
        for b in slices(batches, "text"):
            rows = []
            ids = [tokenizer.encode(x) + END.to_bytes(4, "little") for x in byte_texts(b, "text")]
            for k, data in enumerate(ids):
                n = len(data) // 4
                rows += [(k, i, s, min(window, n - s)) for i, s in enumerate(range(0, n, window))]
            spots = [bins.place(r[3]) for r in rows]
            owner, piece, start, length = np.array(rows, np.int64).reshape(-1, 4).T
            parts = [ids[k][4 * s : 4 * (s + n)] for k, _, s, n in rows]
            where = np.array(spots, np.int64).reshape(-1, 2)
            out = [
                b["doc_id"].take(pa.array(owner)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length),
                pa.array(map(zlib.crc32, parts), pa.int64()), pa.array(where[:, 0] + base), pa.array(where[:, 1]),
            ]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
            if with_ids:
                out.append(pa.array([np.frombuffer(p, "<u4").astype(np.int32) for p in parts], pa.list_(pa.int32())))
                names.append("token_ids")
            yield pa.RecordBatch.from_arrays(out, names=names)

    kind = docs.schema["doc_id"].dataType.simpleString()
    more = ", token_ids array<int>" if with_ids else ""
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long{more}")


def sequences(pieces: DataFrame) -> DataFrame:
    """sequence_id, token_ids and the ends of its texts, from pack(..., with_ids=True); a sequence is bounded by the window."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "length", "token_ids")))
    return pieces.groupBy("sequence_id").agg(parts.alias("p")).select("sequence_id", F.flatten("p.token_ids").alias("token_ids"), "p.doc_id", "p.offset")


def fill(pieces: DataFrame, window: int = WINDOW) -> DataFrame:
    """How many sequences there are, their tokens, and the share of the space that is used."""
    n, used = F.countDistinct("sequence_id"), F.sum("length")
    return pieces.agg(n.alias("n_sequences"), used.alias("n_tokens"), (used / (n * window)).alias("fill"))
