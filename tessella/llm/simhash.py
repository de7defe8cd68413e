"""SimHash near-duplicates, found by pigeonring filtering.

Fingerprints are 64 majority bits of the hashes of three-word shingles. Two texts are
linked if theirs differ in at most two bits. A fingerprint is a ring of 16 segments; a
linked pair has a start from which every chain of l segments differs in at most
l * 2 / 16 bits, so its first seven segments are equal (the join key), 15 segments differ
in one bit at most, and only what passes that is compared in full. Buckets with more
than `cap` fingerprints are not paired: their fingerprints meet in the values that one
flipped bit reaches, where all are linked exactly.

Null and empty texts have the fingerprint zero and are linked like any other. Rows of
equal fingerprint collapse before any pairing. Without ids a component has a null id.

`keep_dissimilar` drops near copies by five-word shingles of Jaccard similarity 0.8 or more. Its
texts get fingerprints of the same shingles and are paired by the same pigeonring filter;
each pair is verified by its exact similarity. Texts of a similarity of 0.8 differ in some ten
of 64 majority bits, for which no start of the ring is equal over more than five bits: no key
to join by. What lies beyond the two bits is found in MinHash bands, beside the filter and
verified in the same way.
"""

from __future__ import annotations

import string
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WordHasher, byte_texts, materialise, slices, unused, worker_cache
from .components import components
from .substring_dedup import LINE, SIMILARITY, bands, signatures, similar_lines
from .substring_dedup import SHINGLE as NEAR_SHINGLE

SHINGLE = 3
SEED = 42
SEGMENTS, BITS = 16, 4
CHAIN = 7
CAP = 16


def fingerprint(text: bytes) -> int:
    """As a signed 64-bit number."""
    words = text.lower().split()
    n = len(words)
    if not n:
        return 0
    digest = xxhash.xxh64_intdigest
    if n <= SHINGLE:
        hashes = [digest(b" ".join(words), SEED)]
    else:
        joined = b" ".join(words)
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1) - 1
        starts = np.concatenate([[0], ends[:-1] + 1])[: n - SHINGLE + 1].tolist()
        hashes = [digest(joined[a:b], SEED) for a, b in zip(starts, ends[SHINGLE - 1 :].tolist(), strict=True)]
    return majority(np.array(hashes, "<u8"))


def majority(h: np.ndarray) -> int:
    """The bits set in over half the hashes, as a signed 64-bit number."""
    count = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 14):
        count += np.unpackbits(h[i : i + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * count > len(h), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns of `keep`, and `_print` of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, "text"):
            prints = pa.array([fingerprint(t) for t in byte_texts(b, "text")], pa.int64())
            yield pa.RecordBatch.from_arrays([*(b[c] for c in keep), prints], names=[*keep, "_print"])

    rows = docs.select(*dict.fromkeys([*keep, "text"]))
    kinds = "".join(f"`{c}` {rows.schema[c].dataType.simpleString()}, " for c in keep)
    return rows.mapInArrow(run, f"{kinds}_print long")


def _turned(x: Column, by: int) -> Column:
    return F.shiftleft(x, by).bitwiseOR(F.shiftrightunsigned(x, 64 - by)) if by else x


def links(prints: DataFrame, cap: int = CAP) -> DataFrame:
    """Edges u, v between the distinct fingerprints `_print`; they connect what lies within two bits."""
    starts = [F.shiftrightunsigned(_turned(F.col("_print"), BITS * i), 64 - BITS * CHAIN) + F.lit(i << 32) for i in range(SEGMENTS)]
    keyed = prints.select("_print", F.explode(F.array(*starts)).alias("key"))
    shared = materialise(keyed.groupBy("key").agg(F.count("*").alias("n"), F.min("_print").alias("u"), F.max("_print").alias("v")).where("n > 1"))
    met = materialise(keyed.join(shared.where("n > 2").select("key", "n"), "key"))
    lists = met.where(F.col("n") <= cap).groupBy("key").agg(F.collect_list("_print").alias("p"))
    some = lists.select("key", F.posexplode("p").alias("i", "u"), "p").select("key", "u", F.explode(F.slice("p", F.col("i") + 2, cap)).alias("v"))
    pairs = shared.where("n = 2").select("key", "u", "v").unionByName(some)
    differ = F.col("u").bitwiseXOR(F.col("v"))
    turn = (F.shiftright("key", 32) * BITS).cast("int")
    ring = F.when(turn == 0, differ).otherwise(F.call_function("shiftleft", differ, turn).bitwiseOR(F.call_function("shiftrightunsigned", differ, 64 - turn)))
    chained = pairs.where(F.bit_count(F.shiftrightunsigned(ring, BITS)) <= 1).where(F.bit_count(differ) <= 2).select("u", "v")
    flips = [F.col("_print"), *(F.col("_print").bitwiseXOR(F.lit((1 << b) - (1 << 64 if b == 63 else 0))) for b in range(64))]
    crowded = met.where(F.col("n") > cap).select("_print").distinct().select("_print", F.explode(F.array(*flips)).alias("near"))
    stars = crowded.groupBy("near").agg(F.min("_print").alias("u"), F.collect_list("_print").alias("p")).where(F.size("p") > 1).select("u", F.explode("p").alias("v"))
    return chained.unionByName(stars.where("u <> v")).distinct()


def _rooted(rows: DataFrame, cap: int) -> DataFrame:
    """_print, rep (its least id) and root of the distinct fingerprints."""
    nodes = materialise(rows.groupBy("_print").agg(F.min("doc_id").alias("rep")))
    found = components(links(nodes, cap))
    return materialise(nodes.join(found, nodes["_print"] == found["node"], "left").select("_print", "rep", F.coalesce("root", "_print").alias("root")))


def near_duplicates(docs: DataFrame, cap: int = CAP) -> DataFrame:
    """doc_id, _print, component_id of every row."""
    rows = materialise(fingerprints(docs, ["doc_id"]))
    roots = _rooted(rows, cap)
    least = roots.groupBy("root").agg(F.min("rep").alias("component_id"))
    return rows.join(roots.join(least, "root").select("_print", "component_id"), "_print").select("doc_id", "_print", "component_id")


def fingerprint_rows(docs: DataFrame, cap: int = CAP) -> DataFrame:
    """doc_id, fingerprint in hexadecimal, component_id of every row."""
    return near_duplicates(docs, cap).select("doc_id", F.lower(F.lpad(F.hex("_print"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, cap: int = CAP) -> DataFrame:
    """All columns of one row of each component: that of the least id (rows without one come last); equal rows are one."""
    (key,) = unused(docs, "key")
    kept = docs.withColumn(key, F.xxhash64("doc_id", "text"))
    rows = materialise(fingerprints(kept.select(key, "doc_id", "text"), [key, "doc_id"]))
    roots = _rooted(rows, cap).select("_print", "root")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", key))
    heads = rows.groupBy("_print").agg(first.alias("head")).join(roots, "_print").groupBy("root").agg(F.min("head").alias("head"))
    return _one_each(docs, kept, materialise(heads.select(F.col(f"head.{key}").alias(key))), key)


def _one_each(docs: DataFrame, keyed: DataFrame, stay: DataFrame, key: str) -> DataFrame:
    """One row for each key that stays."""
    (n,) = unused(keyed, "n")
    rows = keyed.join(stay, key, "left_semi")
    return rows.withColumn(n, F.row_number().over(Window.partitionBy(key).orderBy(F.lit(1)))).where(F.col(n) == 1).select(*[F.col(f"`{c}`") for c in docs.columns])


def whole_texts(rows: DataFrame, similarity: float = SIMILARITY, recall: float = 0.999) -> DataFrame:
    """doc_id, and of each text of `rows` (doc, doc_id, text) as one paragraph: doc, kind, start and n (words), digest, bands, and `_print`, the fingerprint of its five-word shingles."""
    many, wide = bands(similarity, recall, 4)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = worker_cache("hasher", WordHasher)
        for b in slices(batches, "text", 1 << 20):
            counts, digests, prints, sums, starts, at = [], [], [], [], [], 0
            for text in byte_texts(b, "text"):
                words = text.split()
                counts.append(len(words))
                digests.append(int(hasher.runs(words, len(words)).view(np.int64)[0]) if words else 0)
                prints.append(0)
                if words:
                    sums.append(hasher.runs(words, NEAR_SHINGLE))
                    prints[-1] = majority(sums[-1])
                    starts.append(at)
                    at += len(sums[-1])
            made = iter(signatures(np.concatenate(sums), np.array(starts), many, wide).view(np.int64).tolist() if sums else [])
            keys = [next(made) if n else None for n in counts]
            zeros = pa.array([0] * len(counts), pa.int32())
            cols = [b["doc_id"], b["doc"], zeros, zeros, pa.array(counts, pa.int32()), pa.array(digests, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(prints, pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "doc", "kind", "start", "n", "digest", "bands", "_print"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, doc long, kind int, start int, n int, digest long, bands array<long>, _print long").withColumn("kind", F.lit(LINE))


def close_texts(units: DataFrame, cap: int = CAP) -> DataFrame:
    """Pairs u, v of digests of different texts with words whose fingerprints are equal or linked by the pigeonring filter, still to verify.

    The texts of one fingerprint are held against that of the least digest, which stands for
    the fingerprint in its links.
    """
    texts = materialise(units.where("n > 0").select("_print", "digest").distinct())
    nodes = materialise(texts.groupBy("_print").agg(F.min("digest").alias("least")))
    equal = texts.join(nodes, "_print").where("digest <> least").select(F.col("digest").alias("u"), F.col("least").alias("v"))
    end = lambda c: nodes.select(F.col("_print").alias(c), F.col("least").alias(f"{c}_digest"))
    # a crowd's links meet in u, which is put where the verification expects what many pairs share
    near = links(nodes.select("_print"), cap).join(end("u"), "u").join(end("v"), "v").select(F.col("v_digest").alias("u"), F.col("u_digest").alias("v"))
    return materialise(equal.unionByName(near).distinct())


def keep_dissimilar(docs: DataFrame, similarity: float = SIMILARITY, cap: int = CAP) -> DataFrame:
    """All columns of one row, that of the least id, of each group of texts linked by the similarity of their five-word shingles, case aside.

    Texts without words are one group, rows without an id come last, and equal rows are one.
    """
    key = F.xxhash64("doc_id", "text")
    (name,) = unused(docs, "key")
    texts = docs.select(key.alias("doc"), "doc_id", F.translate("text", string.ascii_uppercase, string.ascii_lowercase).alias("text"))
    units = materialise(whole_texts(texts, similarity))
    found = components(similar_lines(texts.select(F.col("doc").alias("doc_id"), "text"), units, similarity, cap, also=close_texts(units, cap)))
    heads = units.groupBy("digest").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "doc")).alias("head"))
    groups = heads.join(found, heads["digest"] == found["node"], "left").groupBy(F.coalesce("root", "digest").alias("root")).agg(F.min("head").alias("head"))
    stay = materialise(groups.select(F.col("head.doc").alias(name)))
    return _one_each(docs, docs.withColumn(name, key), stay, name)
