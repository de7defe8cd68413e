"""Byte-pair encoding by speculation and verification, and decoding.

Every new word is first cut greedily into the longest vocabulary entries. The
guess is right if each adjacent pair of its tokens is compatible, that is, if the
pair's bytes encode to just these two tokens. Only the words with an incompatible
pair are merged exactly. Words are cut, verified and merged in NumPy, a whole batch
at once. Long words are cut one by one, and a wrong guess is continued anew from its
first incompatible pair: a prefix has one sequence of compatible tokens at most, so
an end that nothing compatible can follow is not reached twice.

Texts are cut into units that cannot influence each other (before a lone space
between visible characters), and units that recur are looked up. A null text is
an empty one. The strings of special tokens are encoded as the library does: as
the special token's id.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator
from itertools import chain, filterfalse, islice, pairwise

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import byte_texts, slices, worker_cache

#: Entries that a worker's caches hold before they are emptied.
CACHE = 1_200_000
#: Bytes of a word that is handled in a batch; longer ones are handled one by one.
SHORT = 32
#: Pairs that a worker remembers before they are forgotten.
PAIRS = 600_000
#: Words that are merged at once.
BLOCK = 4096
#: Bytes of a long word by which the tokens that may start there are looked up.
HEAD = 4
#: White space in ASCII, but for the space.
BLANKS = "\t\n\x0b\x0c\r\x1c\x1d\x1e\x1f"
#: Marks that end a word: after letters they are a pre-token of their own.
ENDS = (".", ",")
#: The pattern of byte-level BPE, a fixed value.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_alphabet() -> dict[str, int]:
    """The printable character that stands for each byte in vocabulary files, and its byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Lookup:
    """Values of whole arrays of keys (not negative), by open addressing."""

    def __init__(self, keys: np.ndarray, values: np.ndarray, none: int) -> None:
        bits = len(keys).bit_length() + 2
        self.shift, self.last = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.values = np.full(1 << bits, -1, np.int64), np.full(1 << bits, none, np.int32)
        at = self._place(keys)
        while len(keys):
            free = np.flatnonzero(self.keys[at] < 0)
            slots, first = np.unique(at[free], return_index=True)
            self.keys[slots], self.values[slots] = keys[free[first]], values[free[first]]
            left = np.ones(len(keys), bool)
            left[free[first]] = False
            keys, values, at = keys[left], values[left], (at[left] + 1) & self.last

    def _place(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        at = self._place(keys)
        out, met = self.values[at], self.keys[at]
        left = np.flatnonzero((met != keys) & (met >= 0))
        while len(left):
            at[left] = (at[left] + 1) & self.last
            out[left], met = self.values[at[left]], self.keys[at[left]]
            left = left[(met != keys[left]) & (met >= 0)]
        return out


class Vocabulary:
    """Token bytes, merge ranks and the pair table of one vocabulary file."""

    def __init__(self, path: str) -> None:
        model = json.load(open(path, encoding="utf-8"))
        self.special = {t["content"]: t["id"] for t in model["added_tokens"]}
        alphabet = byte_alphabet()
        to_bytes = lambda s: bytes(alphabet[c] for c in s)
        self.ids = {to_bytes(s): i for s, i in model["model"]["vocab"].items() if s not in self.special}
        self.bytes = {i: b for b, i in self.ids.items()} | {i: s.encode() for s, i in self.special.items()}
        self.single = [self.ids[bytes([b])] for b in range(256)]
        self.singles = np.array(self.single, np.int32)
        self.texts = pa.array(map(self.bytes.get, range(max(self.bytes) + 1)), pa.large_binary())
        self.numbers = pa.array([b"%d," % i for i in range(len(self.texts))], pa.large_binary())
        #: Lengths of the tokens above HEAD bytes that start with these; by head, from the longest.
        self.longer: dict[bytes, list[int]] = {}
        for head, n in sorted({(b[:HEAD], len(b)) for b in self.ids if len(b) > HEAD}, reverse=True):
            self.longer.setdefault(head, []).append(n)
        #: These lengths, the longest token within the head, and its length, for heads met so far.
        self.heads: dict[bytes, tuple[list[int], int, int]] = {}
        ranks: dict[tuple[int, int], int] = {}
        self.merged: list[int] = []
        for k, m in enumerate(model["model"]["merges"]):
            a, b = (to_bytes(x) for x in (m.split(" ") if isinstance(m, str) else m))
            ranks[self.ids[a], self.ids[b]] = k
            self.merged.append(self.ids[a + b])
        self.rank, self.none = ranks.get, len(self.merged)
        self.results = np.array(self.merged, np.int32)
        pairs = np.array(list(ranks), np.int64).reshape(-1, 2)
        self.ranks = Lookup(pairs[:, 0] << 32 | pairs[:, 1], np.fromiter(ranks.values(), np.int32), self.none)
        #: The prefix tree of the tokens: a node's child by node * 256 + byte, and the token that ends in a node.
        nodes: dict[int, int] = {}
        ends = [-1]
        for b, i in self.ids.items():
            node = 0
            for byte in b:
                node = nodes.setdefault(node << 8 | byte, len(nodes) + 1)
            ends.extend([-1] * (node + 1 - len(ends)))
            ends[node] = i
        self.child = Lookup(np.fromiter(nodes, np.int64), np.fromiter(nodes.values(), np.int32), -1)
        self.token = np.array(ends, np.int32)
        #: Whether a known pair (a * 2^32 + b) is compatible, or a lone token a (~a) encodes to itself.
        self.fits: dict[int, bool] = {}

    def merge(self, word: bytes) -> list[int]:
        """Exact merging, the pair of least rank first, the leftmost of equals."""
        out = [self.single[b] for b in word]
        rank, none = self.rank, self.none
        ranks = [rank((a, b), none) for a, b in zip(out, out[1:], strict=False)]
        while ranks:
            best = min(ranks)
            if best == none:
                break
            i = ranks.index(best)
            out[i : i + 2] = [self.merged[best]]
            del ranks[i]
            if i:
                ranks[i - 1] = rank((out[i - 1], out[i]), none)
            if i < len(ranks):
                ranks[i] = rank((out[i], out[i + 1]), none)
        return out

    def _head(self, head: bytes) -> tuple[list[int], int, int]:
        if len(self.heads) > CACHE:
            self.heads.clear()
        n = next(n for n in range(len(head), 0, -1) if head[:n] in self.ids)
        out = self.heads[head] = self.longer.get(head, []), self.ids[head[:n]], n
        return out

    def greedy(self, word: bytes) -> list[int]:
        find, heads = self.ids.get, self.heads.get
        out, i, size = [], 0, len(word)
        while i < size:
            head = word[i : i + HEAD]
            longer, token, n = heads(head) or self._head(head)
            for m in longer:
                t = find(word[i : i + m])
                if t is not None:
                    token, n = t, m
                    break
            out.append(token)
            i += n
        return out

    def _fit(self, a: int, b: int) -> bool:
        """Whether exact merging leaves this pair as it is."""
        known = self.fits.get(a << 32 | b)
        if known is None:
            known = self.fits[a << 32 | b] = self.merge(self.bytes[a] + self.bytes[b]) == [a, b]
        return known

    def compatible(self, keys: np.ndarray) -> np.ndarray:
        """Whether each pair (a * 2^32 + b) is left as it is by exact merging."""
        if len(self.fits) > PAIRS:
            self.fits.clear()
        distinct, place = np.unique(keys, return_inverse=True)
        listed = distinct.tolist()
        fresh = [k for k in listed if k not in self.fits]
        words = [self.bytes[k >> 32] + self.bytes[k & 0xFFFFFFFF] for k in fresh]
        short = [i for i, w in enumerate(words) if len(w) <= SHORT]
        for i, ids in zip(short, self.merge_all([words[i] for i in short]), strict=True):
            self.fits[fresh[i]] = len(ids) == 2 and int(ids[0]) << 32 | int(ids[1]) == fresh[i]
        return np.array([self._fit(k >> 32, k & 0xFFFFFFFF) for k in listed], bool)[place]

    def merge_all(self, words: list[bytes]) -> list[np.ndarray]:
        """Exact merging of each of these short words."""
        out: list[np.ndarray] = [None] * len(words)
        order = sorted(range(len(words)), key=lambda i: len(words[i]))
        for k in range(0, len(order), BLOCK):
            self._merge_block(words, np.array(order[k : k + BLOCK]), out)
        return out

    def _merge_block(self, words: list[bytes], rows: np.ndarray, out: list[np.ndarray]) -> None:
        sizes = np.array([len(words[i]) for i in rows])
        inside = np.arange(sizes[-1]) < sizes[:, None]
        ids = np.full(inside.shape, -1, np.int32)
        ids[inside] = self.singles[np.frombuffer(b"".join(words[i] for i in rows), np.uint8)]
        ranks = self._rank(ids[:, :-1], ids[:, 1:])
        # In each round every row that is left merges one pair, so the rows stay of equal width.
        while len(rows):
            at = ranks.argmin(1) if ranks.shape[1] else np.zeros(len(rows), np.int64)
            best = ranks[np.arange(len(rows)), at] if ranks.shape[1] else np.full(len(rows), self.none)
            done = best == self.none
            if done.any():
                for i, n, row in zip(rows[done].tolist(), sizes[done].tolist(), ids[done], strict=True):
                    out[i] = row[:n]
                rows, sizes, ids, ranks, at, best = (x[~done] for x in (rows, sizes, ids, ranks, at, best))
                if not len(rows):
                    break
            every = np.arange(len(rows))
            ids[every, at] = self.results[best]
            sizes = sizes - 1
            ids, ranks = self._without(ids, at + 1), self._without(ranks, at)
            some = np.flatnonzero(at > 0)
            ranks[some, at[some] - 1] = self._rank(ids[some, at[some] - 1], ids[some, at[some]])
            some = np.flatnonzero(at < ranks.shape[1])
            ranks[some, at[some]] = self._rank(ids[some, at[some]], ids[some, at[some] + 1])

    @staticmethod
    def _without(table: np.ndarray, column: np.ndarray) -> np.ndarray:
        keep = np.ones(table.shape, bool)
        keep[np.arange(len(table)), column] = False
        return table[keep].reshape(len(table), -1)

    def _rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Merge ranks of pairs; none where the second is padding (the first is then too, or the last token)."""
        out = np.full(a.shape, self.none, np.int32)
        real = b >= 0
        out[real] = self.ranks(a[real].astype(np.int64) << 32 | b[real])
        return out

    def greedy_all(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The longest entries of each of these short words: all tokens, word by word, and how many each word has."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        data = np.frombuffer(b"".join(words) + b"\0", np.uint8)
        stop = np.cumsum(sizes)
        at = stop - sizes
        found = []
        active = np.flatnonzero(sizes)
        while len(active):
            token, to = np.empty(len(active), np.int32), at[active]
            # Walk down the tree from where each word stands.
            walk, node, place, ends = np.arange(len(active)), np.zeros(len(active), np.int64), to.copy(), stop[active]
            while len(walk):
                node = self.child(node << 8 | data[place])
                walk, node, place, ends = (x[node >= 0] for x in (walk, node, place, ends))
                place = place + 1
                t = self.token[node]
                hit = t >= 0
                token[walk[hit]], to[walk[hit]] = t[hit], place[hit]
                on = place < ends
                walk, node, place, ends = walk[on], node[on].astype(np.int64), place[on], ends[on]
            found.append((active, token))
            at[active] = to
            active = active[to < stop[active]]
        owner = np.concatenate([x for x, _ in found]) if found else np.empty(0, np.int64)
        tokens = np.concatenate([x for _, x in found]) if found else np.empty(0, np.int32)
        return tokens[np.argsort(owner, kind="stable")].astype(np.int64), np.bincount(owner, minlength=len(words))

    def repair(self, word: bytes, guess: list[int], good: int) -> list[int]:
        """The exact encoding of a word, from a guess of which the first `good` tokens are compatible, but not with the next."""
        find, fits, fit, size = self.ids.get, self.fits.get, self._fit, self.bytes
        out = guess[:good]
        i = sum(len(size[t]) for t in out)
        most = len(size[guess[good]]) - 1
        dead: set[int] = set()
        while i < len(word):
            last = out[-1] if out else None
            head = word[i : i + HEAD]
            longer = (self.heads.get(head) or self._head(head))[0]
            for n in chain(longer, range(len(head), 0, -1)):
                if n > most or i + n in dead:
                    continue
                t = find(word[i : i + n])
                if t is None:
                    continue
                if last is None:
                    if i + n < len(word) or self.merge(word) == [t]:
                        break
                elif fits(last << 32 | t) or fit(last, t):
                    break
            else:
                if not out:
                    return self.merge(word)
                dead.add(i)
                most = len(size[out.pop()])
                i -= most
                most -= 1
                continue
            out.append(t)
            i += n
            most = len(word) - i
        return out

    def encode_words(self, words: list[bytes]) -> list[bytes]:
        """The exact encoding of each word, as 32-bit numbers."""
        short = [i for i, w in enumerate(words) if len(w) <= SHORT]
        long = [i for i, w in enumerate(words) if len(w) > SHORT]
        out = [b""] * len(words)
        flat, sizes = self.greedy_all([words[i] for i in short])
        guesses = [self.greedy(words[i]) for i in long]
        flat = np.concatenate([flat, np.fromiter(chain.from_iterable(guesses), np.int64)])
        sizes = np.concatenate([sizes, np.fromiter(map(len, guesses), np.int64, len(guesses))])
        ends = np.cumsum(sizes)
        owner = np.repeat(np.arange(len(words)), sizes)
        inner = np.flatnonzero(owner[1:] == owner[:-1])
        wrong = inner[~self.compatible(flat[inner] << 32 | flat[inner + 1])]
        # The first wrong pair of each word.
        which, first = np.unique(owner[wrong], return_index=True)
        good = (wrong[first] + 1 - (ends - sizes)[which]).tolist()
        data = flat.astype(np.int32).tobytes()
        for i, (a, b) in zip(short + long, pairwise([0, *(4 * ends).tolist()]), strict=True):
            out[i] = data[a:b]
        merge = [short[k] for k in which.tolist() if k < len(short)]
        # A pair that fits shows that its tokens encode to themselves; a lone token is looked at here.
        for k in np.flatnonzero(sizes == 1).tolist():
            if not self._whole(int(flat[ends[k] - 1])):
                if k < len(short):
                    merge.append(short[k])
                else:
                    out[long[k - len(short)]] = np.array(self.merge(words[long[k - len(short)]]), np.int32).tobytes()
        for i, ids in zip(merge, self.merge_all([words[i] for i in merge]), strict=True):
            out[i] = ids.tobytes()
        for k, n in zip(which.tolist(), good, strict=True):
            if k >= len(short):
                i = long[k - len(short)]
                out[i] = np.array(self.repair(words[i], guesses[k - len(short)], n), np.int32).tobytes()
        return out

    def _whole(self, token: int) -> bool:
        known = self.fits.get(~token)
        if known is None:
            known = self.fits[~token] = self.merge(self.bytes[token]) == [token]
        return known

    @staticmethod
    def spans(entries: pa.Array, ids: np.ndarray, counts: np.ndarray) -> list[memoryview]:
        """The entries of the ids of each text, one after the other: with `texts` the text, with `numbers` the ids in decimal, a comma after each."""
        if not len(ids):
            return [memoryview(b"")] * len(counts)
        taken = entries.take(pa.array(ids))
        _, ends, data = taken.buffers()
        at = np.frombuffer(ends, np.int64)[np.concatenate([[0], np.cumsum(counts)])].tolist()
        view = memoryview(data)
        return [view[a:b] for a, b in pairwise(at)]


class Codec:
    """Encodes texts with a byte-level vocabulary; remembers units and words."""

    def __init__(self, path: str) -> None:
        self.vocabulary = Vocabulary(path)
        self.pattern = regex.compile(PATTERN)
        self.special = regex.compile("(" + "|".join(map(re.escape, self.vocabulary.special)) + ")") if self.vocabulary.special else None
        self.odd = re.compile(r" \s|\s ")
        self.cut = re.compile(r"(?<=\S) (?=\S)")
        #: ids (32-bit) of a unit or a word that follows a space, and of one that does not.
        self.after: dict[str, bytes] = {}
        self.first: dict[str, bytes] = {}

    def _is_odd(self, text: str) -> bool:
        """Whether a space stands beside white space."""
        if not text.isascii():
            return self.odd.search(text) is not None
        return "  " in text or any(c in text and (f" {c}" in text or f"{c} " in text) for c in BLANKS)

    def units(self, text: str) -> list[str]:
        return self.cut.split(text) if self._is_odd(text) else text.split(" ") if text else []

    def pieces(self, text: str) -> list[str | int]:
        """The text between special tokens, and their ids."""
        if self.special is None or not any(s in text for s in self.vocabulary.special):
            return [text]
        return [self.vocabulary.special.get(x, x) for x in self.special.split(text) if x]

    def learn(self, texts: list[list[list[str]]]) -> None:
        """Encode the units of these texts that are new."""
        if len(self.after) + len(self.first) > CACHE:
            self.after, self.first = {}, {}
        find, after, first = self.pattern.findall, self.after, self.first
        fresh_after: set[str] = set()
        for units in chain.from_iterable(texts):
            fresh_after.update(filterfalse(after.__contains__, islice(units, 1, None)))
        fresh_first = set(filterfalse(first.__contains__, (units[0] for units in chain.from_iterable(texts) if units)))
        # A word is a unit too: one that follows a space if it starts with it.
        new: set[str] = set()
        cut: list[tuple[dict[str, bytes], str, list[str]]] = []
        for store, units, lead in ((after, fresh_after, " "), (first, fresh_first, "")):
            for u in units:
                if u.isalpha():
                    new.add(lead + u)
                    continue
                ws = [lead + u[:-1], u[-1]] if u[-1:] in ENDS and u[:-1].isalpha() else find(lead + u)
                new.update(ws)
                if len(ws) != 1 or u[:1] == " ":
                    cut.append((store, u, ws))
        known = lambda w: after.get(w[1:]) if w[0] == " " else first.get(w)
        words = [w for w in new if known(w) is None]
        for w, ids in zip(words, self.vocabulary.encode_words([w.encode() for w in words]), strict=True):
            if w[0] == " ":
                after[w[1:]] = ids
            else:
                first[w] = ids
        for store, u, ws in cut:
            store[u] = b"".join(map(known, ws))

    def encode_flat(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts, one after the other, and how many each text has."""
        parts = [self.pieces(t) for t in texts]
        units = [[self.units(p) for p in ps if isinstance(p, str)] for ps in parts]
        self.learn(units)
        first, after = self.first, self.after.__getitem__
        out = []
        for ps, us in zip(parts, units, strict=True):
            ids: list[bytes] = []
            rest = iter(us)
            for p in ps:
                if isinstance(p, int):
                    ids.append(np.int32(p).tobytes())
                elif u := next(rest):
                    ids.append(first[u[0]])
                    ids.extend(map(after, islice(u, 1, None)))
            out.append(b"".join(ids))
        return np.frombuffer(b"".join(out), np.int32), np.fromiter(map(len, out), np.int64, len(out)) // 4

    def encode_batch(self, texts: list[str]) -> list[list[int]]:
        ids, counts = self.encode_flat(texts)
        return [x.tolist() for x in np.split(ids, np.cumsum(counts)[:-1])] if texts else []


def encode_decode(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """doc_id, token_ids and the decoded text of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = worker_cache(("codec", path), lambda: Codec(path))
        for b in slices(batches, text, 1 << 20):
            ids, counts = codec.encode_flat([x or "" for x in b[text].to_pylist()])
            back = [str(x, "utf-8", "replace") for x in codec.vocabulary.spans(codec.vocabulary.texts, ids, counts)]
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(ids))
            yield pa.RecordBatch.from_arrays([b["doc_id"], lists, pa.array(back, pa.string())], names=["doc_id", "token_ids", "decoded"])

    return docs.select("doc_id", text).mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, token_ids array<int>, decoded string")


def encode_digests(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """doc_id, n_tokens and SHA-256 of the ids and of the decoded text of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = worker_cache(("codec", path), lambda: Codec(path))
        sha = lambda x: hashlib.sha256(x).hexdigest()
        v = codec.vocabulary
        for b in slices(batches, text, 1 << 20):
            ids, counts = codec.encode_flat([x.decode() for x in byte_texts(b, text)])
            yield pa.RecordBatch.from_arrays(
                [
                    b["doc_id"],
                    pa.array(counts),
                    pa.array([sha(x[:-1]) for x in v.spans(v.numbers, ids, counts)], pa.string()),
                    pa.array([sha(str(x, "utf-8", "replace").encode()) for x in v.spans(v.texts, ids, counts)], pa.string()),
                ],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select("doc_id", text).mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")
