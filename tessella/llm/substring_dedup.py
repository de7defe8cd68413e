"""Substring dedup: paragraph MinHash banding with exact verification.

Paragraphs are of two kinds. Lines of `least` words or more are signed with MinHash over
their five-word shingles; lines whose signatures collide in a band are verified by their
exact Jaccard similarity. Passages that stand inside other text are found as anchored
paragraphs: an anchor is the least shingle hash of some 22 consecutive ones, and its
paragraph is the 30 words from there on; every passage of 51 words or more that
recurs holds an equal anchored paragraph in each of its places.

Bands are tuned for recall at the similarity: `bands(0.8)`. Lines of equal text are one line
before any pairing. A bucket with more than `cap` distinct lines is not paired: its lines are
held against one of them, and those of different components then meet in their rarest
shingles (prefix and position filters, exact for the similarity).
Components of equal and similar lines are classes; the first place of a class, by
doc_id and position, stays and the others are removals. Only paragraphs that recur in
different documents count. Null and empty texts have none; rows of equal id count as
one document; rows without an id are left out, as results are told by id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHasher, byte_texts, materialise, slices, unused, worker_cache
from .components import components

SHINGLE = 5
SIMILARITY = 0.8
LEAST = 30
WINDOW = 22
LENGTH = 30
CAP = 24
LINE, ANCHORED = 0, 1


def bands(similarity: float = SIMILARITY, recall: float = 0.985, rows: int = 3) -> tuple[int, int]:
    """Least number of bands of so many rows that finds pairs of the similarity with the recall, and the rows."""
    missed = 1 - similarity**rows
    return int(np.ceil(np.log(1 - recall) / np.log(missed))), rows


def _multipliers(n: int) -> np.ndarray:
    rng = np.random.default_rng(97)
    return rng.integers(1, 2**63, size=n, dtype=np.uint64) | np.uint64(1)


def signatures(hashes: np.ndarray, starts: np.ndarray, many: int, rows: int) -> np.ndarray:
    """Band keys (one row for each group of hashes): least values of multiplied hashes, `rows` together."""
    out = np.empty((len(starts), many), np.uint64)
    for b, ms in enumerate(_multipliers(many * rows).reshape(many, rows)):
        key = np.full(len(starts), b + 1, np.uint64)
        for m in ms:
            key = WordHasher.mix(key * np.uint64(0x9E3779B97F4A7C15) + np.minimum.reduceat(hashes * m, starts))
        out[:, b] = key
    return out


def anchors(h: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Places of the least hash of every `window` consecutive ones."""
    n = len(h)
    if n < window:
        return np.empty(0, np.int64)
    low, width = h, 1
    while 2 * width <= window:
        low = np.minimum(low[: len(low) - width], low[width:])
        width *= 2
    last = n - window + 1
    low = np.minimum(low[:last], low[window - width : window - width + last])
    # a place is an anchor if its hash is the least of some window that it stands in
    delta = np.zeros(n + 1, bool)
    first = np.ones(last, bool)
    first[1:] = (low[1:] != low[:-1]) | (h[: last - 1] == low[:-1])  # another least hash, or the same at its next place
    for start in np.flatnonzero(first).tolist():
        delta[start + int(np.argmin(h[start : start + window]))] = True
    return np.flatnonzero(delta[:n])


def paragraphs(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """doc, kind, start and n (words), digest, bands of every paragraph."""
    many, rows = bands()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = worker_cache("hasher", WordHasher)
        names = ["doc", "kind", "start", "n", "digest", "bands"]
        for b in slices(batches, "text", 1 << 20):
            cells, signed, sums, at = [], [], [], 0
            for doc, text in zip(b["doc"].to_pylist(), byte_texts(b, "text"), strict=True):
                place = 0
                for line in text.split(b"\n"):
                    words = line.split()
                    if len(words) >= least:
                        h = hasher.runs(words, SHINGLE)
                        whole = hasher.runs(words, len(words))
                        cells.append((doc, LINE, place, len(words), int(whole.view(np.int64)[0])))
                        signed.append(at)
                        sums.append(h)
                        at += len(h)
                    place += len(words)
                words = text.split()
                if len(words) >= LENGTH:
                    spots = anchors(hasher.runs(words, SHINGLE))
                    spots = spots[spots + LENGTH <= len(words)]
                    if len(spots):
                        digests = hasher.runs(words, LENGTH)[spots].view(np.int64).tolist()
                        cells += [(doc, ANCHORED, s, LENGTH, d) for s, d in zip(spots.tolist(), digests, strict=True)]
            if not cells:
                continue
            keys: list = [None] * len(cells)
            if signed:
                made = signatures(np.concatenate(sums), np.array(signed), many, rows).view(np.int64).tolist()
                lines = iter(made)
                keys = [next(lines) if c[1] == LINE else None for c in cells]
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64()]
            cols = [pa.array(c, t) for c, t in zip(zip(*cells, strict=True), kinds, strict=True)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(keys, pa.list_(pa.int64()))], names=names)

    rows_in = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc"), "text")
    return rows_in.mapInArrow(run, "doc long, kind int, start int, n int, digest long, bands array<long>")


def _shingle_sets(lines: DataFrame) -> DataFrame:
    """digest and the sorted distinct shingle hashes `s` of each line."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = worker_cache("hasher", WordHasher)
        for b in slices(batches, "text", 1 << 20):
            out = []
            for text, start, n in zip(byte_texts(b, "text"), b["start"].to_pylist(), b["n"].to_pylist(), strict=True):
                out.append(np.unique(hasher.runs(text.split()[start : start + n], SHINGLE)).view(np.int64))
            yield pa.RecordBatch.from_arrays([b["digest"], pa.array(out, pa.list_(pa.int64()))], names=["digest", "s"])

    return lines.select("digest", "text", "start", "n").mapInArrow(run, "digest long, s array<long>")


def _heads(sets: DataFrame, similarity: float, slots: int = 1 << 16) -> DataFrame:
    """digest, size, and of each line its rarest shingles g with their places: a pair of the similarity shares one.

    Rarity is told by counts in a table of fixed size, which only orders the shingles: any order is exact.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(slots, np.int64)
        for b in batches:
            total += np.bincount(b["s"].flatten().to_numpy().view(np.uint64) % slots, minlength=slots).astype(np.int64)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["slot", "n"])

    counts = np.zeros(slots, np.int64)
    for r in sets.select("s").mapInArrow(count, "slot long, n long").groupBy("slot").agg(F.sum("n").alias("n")).collect():
        counts[r.slot] = r.n

    def heads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple[int, int, int, int]] = []
            for digest, s in zip(b["digest"].to_pylist(), b["s"], strict=True):
                g = s.values.to_numpy()
                f = counts[g.view(np.uint64) % slots]
                order = np.lexsort((g, f))[: len(g) - int(np.ceil(len(g) * similarity - 1e-9)) + 1]
                out += [(digest, len(g), int(i), int(g[k])) for i, k in enumerate(order) if f[k] > 1]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["digest", "size", "pos", "g"])

    return sets.select("digest", "s").mapInArrow(heads, "digest long, size long, pos long, g long")


def _similar(pairs: DataFrame, sets: DataFrame, similarity: float, salts: int = 32) -> DataFrame:
    """Those of the pairs u, v whose Jaccard similarity is high enough. Few lines may stand in most pairs, so these are dealt out by salts."""
    salt = F.pmod(F.xxhash64("u", "v"), F.lit(salts)).cast("int")
    often = pairs.groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") > 8 * salts).select("v")
    side = sets.join(often.withColumn("often", F.lit(True)), sets["digest"] == often["v"], "left").select("digest", "s", "often")
    spread = F.when(F.col("often"), F.sequence(F.lit(0), F.lit(salts))).otherwise(F.array(F.lit(0)))
    many = side.select(F.col("digest").alias("v"), F.col("s").alias("b"), F.explode(spread).alias("salt"))
    dealt = pairs.join(often.withColumn("often", F.lit(True)), "v", "left").select("u", "v", F.when(F.col("often"), salt).otherwise(0).alias("salt"))
    both = dealt.join(many, ["v", "salt"]).join(sets.select(F.col("digest").alias("u"), F.col("s").alias("a")), "u")
    common = F.size(F.array_intersect("a", "b"))
    return both.where(common >= similarity * (F.size("a") + F.size("b") - common)).select("u", "v")


def similar_lines(docs: DataFrame, units: DataFrame, similarity: float = SIMILARITY, cap: int = CAP, turns: int = 4, also: DataFrame | None = None) -> DataFrame:
    """Edges u, v between digests of different lines, with the components of all edges of that Jaccard similarity or more between lines that a band brings together, or that the pairs u, v of `also` name.

    A link whose ends are connected by other links may be left out: the lines of a crowded
    bucket are first held against one of them, and only lines of different
    components then meet in their rarest shingles.
    """
    lines = units.where(F.col("kind") == LINE)
    keyed = lines.select("digest", F.explode("bands").alias("key"))
    shared = materialise(keyed.groupBy("key").agg(F.min("digest").alias("u"), F.max("digest").alias("v")).where("u <> v").select("key"))
    met = materialise(keyed.join(shared, "key").distinct())
    sizes = materialise(met.groupBy("key").agg(F.count("*").alias("n"), F.min("digest").alias("pivot")))
    small = met.join(sizes.where(F.col("n") <= cap).select("key"), "key").groupBy("key").agg(F.array_sort(F.collect_list("digest")).alias("p"))
    few = small.select(F.posexplode("p").alias("i", "u"), "p").select("u", F.explode(F.slice("p", F.col("i") + 2, cap)).alias("v"))
    crowded = materialise(met.join(sizes.where(F.col("n") > cap).select("key", "pivot"), "key"))
    held = crowded.where("digest <> pivot").select(F.col("digest").alias("u"), F.col("pivot").alias("v"))
    crowd = crowded.select("digest").distinct()
    candidates = few.union(held)
    some = met.select("digest")
    if also is not None:
        candidates = candidates.union(also.select("u", "v"))
        some = some.union(also.select("u")).union(also.select("v"))
    spots = lines.join(some.distinct(), "digest", "left_semi").groupBy("digest").agg(F.min(F.struct("doc", "start", "n")).alias("w"))
    spots = materialise(spots.select("digest", "w.*"))
    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc"), "text")
    sets = materialise(_shingle_sets(texts.join(spots, "doc")).groupBy("digest").agg(F.first("s").alias("s")))
    edges = materialise(_similar(materialise(candidates.distinct()), sets, similarity))
    if crowded.isEmpty():
        return edges
    heads = materialise(_heads(sets.join(crowd, "digest", "left_semi"), similarity))
    for turn in range(turns):
        pivots = F.min_by("digest", F.xxhash64("digest", F.lit(turn)))
        roots, mixed = _apart(edges, heads)
        if mixed.where("minor").isEmpty():
            return roots
        first = mixed.where("not minor").groupBy("g").agg(pivots.alias("v"))
        held = mixed.where("minor").join(first, "g").select(F.col("digest").alias("u"), "v").distinct()
        edges = materialise(roots.union(_similar(materialise(held), sets, similarity)))
    roots, mixed = _apart(edges, heads)
    need = F.ceil((F.col("a.size") + F.col("b.size")) * (similarity / (1 + similarity)) - 1e-9)
    enough = F.least(F.col("a.size") - F.col("a.pos"), F.col("b.size") - F.col("b.pos")) >= need
    apart = (F.col("a.g") == F.col("b.g")) & (F.col("a.root") != F.col("b.root")) & (~F.col("b.minor") | (F.col("a.digest") < F.col("b.digest")))
    more = mixed.where("minor").alias("a").join(mixed.alias("b"), apart & enough).select(F.col("a.digest").alias("u"), F.col("b.digest").alias("v"))
    return roots.union(_similar(materialise(more.distinct()), sets, similarity))


def _apart(edges: DataFrame, heads: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The components of the edges as u, v, and the heads of shingles that stand in several components; `minor` marks those outside a shingle's largest."""
    roots = materialise(components(edges))
    rooted = materialise(heads.join(roots.withColumnRenamed("node", "digest"), "digest", "left").withColumn("root", F.coalesce("root", "digest")))
    parts = rooted.groupBy("g", "root").agg(F.count("*").alias("n")).groupBy("g").agg(F.max_by("root", F.struct("n", "root")).alias("most"), F.count("*").alias("parts"))
    mixed = rooted.join(parts.where("parts > 1").select("g", "most"), "g").withColumn("minor", F.col("root") != F.col("most"))
    return roots.select(F.col("node").alias("u"), F.col("root").alias("v")), materialise(mixed)


def repeats(docs: DataFrame, similarity: float = SIMILARITY, least: int = LEAST, cap: int = CAP) -> DataFrame:
    """doc, kind, start, n, class_id and first (whether it is the class's first place) of the paragraphs that recur in different documents."""
    units = materialise(paragraphs(docs, least))
    edges = materialise(similar_lines(docs, units, similarity, cap))
    roots = components(edges).select(F.col("node").alias("digest"), "root")
    lines = units.where(F.col("kind") == LINE).select("doc", "start", "n", "digest")
    seen = lines.groupBy("digest").agg(F.min("doc").alias("low"), F.max("doc").alias("high"), F.min(F.struct("doc", "start")).alias("head"))
    rooted = seen.join(roots, "digest", "left").select("digest", F.coalesce("root", "digest").alias("class_id"), "low", "high", "head").where("low <> high or class_id <> digest or root is not null")
    rooted = materialise(rooted)
    classes = rooted.groupBy("class_id").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.min("head").alias("head")).where("low <> high").select("class_id", "head")
    kept_lines = rooted.select("digest", "class_id").join(classes, "class_id")
    cut = units.where(F.col("kind") == ANCHORED).select("doc", "start", "digest")
    again = cut.groupBy("digest").agg(F.min("doc").alias("low"), F.max("doc").alias("high")).where("low <> high").select("digest", "low")
    a = lines.join(kept_lines, "digest").select("doc", F.lit(LINE).alias("kind"), "start", "n", "class_id", (F.struct("doc", "start") == F.col("head")).alias("first"))
    b = cut.join(materialise(again), "digest").select("doc", F.lit(ANCHORED).alias("kind"), "start", F.lit(LENGTH).alias("n"), F.col("digest").alias("class_id"), (F.col("doc") == F.col("low")).alias("first"))
    return a.unionByName(b)


def repeat_report(docs: DataFrame, similarity: float = SIMILARITY, least: int = LEAST, cap: int = CAP) -> DataFrame:
    """A row for each document with recurring paragraphs: doc_id, class_ids, and as spans of words what recurs and what goes."""
    found = repeats(docs, similarity, least, cap)
    span = F.struct("start", (F.col("start") + F.col("n")).alias("end"))
    grouped = found.groupBy("doc").agg(F.array_sort(F.collect_set("class_id")).alias("class_ids"), F.array_sort(F.collect_set(span)).alias("all"), F.array_sort(F.collect_set(F.when(~F.col("first"), span))).alias("gone"))
    return grouped.select(F.col("doc").alias("doc_id"), "class_ids", _merged("all").alias("repeated"), _merged("gone").alias("removed"))


def _merged(name: str):
    """Sorted spans, those that overlap or touch made one."""
    empty = F.array().cast("array<struct<start:int,end:int>>")

    def add(acc, x):
        last = F.element_at(acc, -1)
        grown = F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), F.array(F.struct(last["start"].alias("start"), F.greatest(last["end"], x["end"]).alias("end"))))
        fresh = F.concat(acc, F.array(F.struct(x["start"].alias("start"), x["end"].alias("end"))))
        return F.when((F.size(acc) > 0) & (F.get(acc, F.size(acc) - 1)["end"] >= x["start"]), grown).otherwise(fresh)

    return F.aggregate(name, empty, add)


def remove_repeats(docs: DataFrame, similarity: float = SIMILARITY, least: int = LEAST, cap: int = CAP) -> DataFrame:
    """All rows and columns; the words of the removed spans are cut from the texts, n_chars follows."""
    doc, removed = unused(docs, "doc", "removed")
    gone = repeat_report(docs, similarity, least, cap).where(F.size("removed") > 0).select(F.col("doc_id").alias(doc), F.col("removed").alias(removed))
    columns = docs.columns
    rows = docs.join(gone, docs["doc_id"].cast("long") == gone[doc], "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import re

        word = re.compile(r"[^ \t\n\r\x0b\x0c]+")
        for b in slices(batches, "text"):
            texts = []
            for text, spans in zip(b["text"].to_pylist(), b[removed].to_pylist(), strict=True):
                if text and spans:
                    places = [m.span() for m in word.finditer(text)]
                    for s in reversed(spans):
                        text = text[: places[s["start"]][0]] + text[places[s["end"] - 1][1] :]
                texts.append(text)
            at = b.schema.get_field_index("text")
            done = b.set_column(at, b.schema.field(at), pa.array(texts, b.schema.field(at).type))
            yield done.select(columns)

    out = rows.select(*[docs[c] for c in columns], removed).mapInArrow(run, docs.schema)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(docs.columns)
