"""Operators against naive versions, under other partitionings, and with odd columns."""

import random
import re
from collections import defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tessella.llm import fingerprints, license_scan, line_dedup, packing, quality_rules, secret_scan, simhash, substring_dedup, weak_labels
from tessella.llm.common import WordHasher

SF = "/root/testdata/sf0.001"
WORD = re.compile(rb"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


def test_scores_do_not_depend_on_neighbours(docs):
    model = weak_labels.label_model(docs)
    scorer = weak_labels.fit_scorer(docs, model)
    told = [{r.doc_id: (r.score, r.kept) for r in weak_labels.classify(docs.repartition(n), model, scorer).collect()} for n in (1, 7)]
    assert told[0] == told[1]
    texts = [b"", b"a", b"some text", b"some text", "né à".encode()]
    together = scorer.score(texts)
    assert [float(scorer.score([t])[0]) for t in texts] == together.tolist() and together[2] == together[3]
    h, ends = weak_labels.grams(texts)
    assert np.diff(ends).tolist() == [len(t) for t in texts] and len(h) == ends[-1]
    alone = np.concatenate([weak_labels.grams([t])[0] for t in texts])
    assert (h == alone).all()


def test_classifier_on_rows_it_was_not_trained_on(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    fit = docs.where(F.xxhash64("doc_id") % 2 == 0)
    model = weak_labels.label_model(fit)
    told = weak_labels.classify(docs.where(F.xxhash64("doc_id") % 2 != 0), model, weak_labels.fit_scorer(fit, model)).join(labels, "doc_id").toPandas()
    good, bad = told[told.quality == 1], told[told.quality == 0]
    assert good.kept.mean() > 0.9 and bad.kept.mean() < 0.5


def test_all_rule_columns(docs, labels):
    for r in quality_rules.quality_rules(docs, labels).join(docs.select("doc_id", "text"), "doc_id").collect():
        data = (r.text or "").encode()
        full = [x for x in data.split(b"\n") if WORD.search(x)]
        assert r.n_words == len(WORD.findall(data))
        assert r.n_symbols == sum(c in "#*$%&|<>" for c in r.text or "")
        assert r.n_dup_lines == len(full) - len(set(full))


def test_rules_with_repeated_ids_and_short_texts(spark, docs, labels):
    rules = quality_rules.fit_rules(docs, labels, spare_short=True)
    again = quality_rules.fit_rules(docs.union(docs).repartition(5), labels, spare_short=True)
    s = np.array([quality_rules.statistics((r.text or "").encode()) for r in docs.collect()])
    assert (rules.verdict(s)[1] == again.verdict(s)[1]).all()
    kept = {r.doc_id for r in quality_rules.keep_good(docs, labels).collect()}
    good = {r.doc_id for r in labels.where("quality = 1").collect()}
    assert len(good & kept) >= 0.97 * len(good)


def naive_spans(text):
    out = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        if len(m[2]) >= 12:
            out.append((m.start(), 0, m.end()))
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 18]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 16]
    return sorted(out)


def test_base_spans_and_overlaps(docs, labels):
    rng = random.Random(3)
    texts = ["".join(rng.choices(["token", "=", '"', " ", "AKIA", "A1", "deadbeef", "0f", "zZ", "\n", "Secret:"], k=80)) for _ in range(300)]
    grammars = secret_scan.Grammars(secret_scan.Automaton([{}], [0.0]), secret_scan.Automaton([{}], [0.0], floor=-20.0), -1.0)  # takes every candidate
    for text in texts + [r.text or "" for r in docs.collect()]:
        spans = naive_spans(text)
        assert secret_scan.base_spans(text) == spans
        want = [m.span() for m in secret_scan.CANDIDATE.finditer(text) if not any(a < m.end() and m.start() < z for a, _, z in spans)]
        assert [(s, e) for s, k, e in secret_scan.find_secrets(text, grammars) if k == 3] == want


def test_a_new_format_is_learnt(docs, labels):
    rng = random.Random(5)
    make = lambda: "XQ7-" + "-".join("".join(rng.choices("BCDFGHJKLMNP0123456789", k=5)) for _ in range(4))
    grammars = secret_scan.fit_grammars(docs, labels, credentials=[make() for _ in range(60)])
    assert sum(grammars.score(make()) > grammars.margin for _ in range(50)) >= 45
    before = secret_scan.scan(docs, labels, grammars).agg(F.sum("n_format")).first()[0]
    planted = docs.withColumn("text", F.concat(F.coalesce("text", F.lit("")), F.lit("\nkey "), F.lit(make()), F.lit(" end")))
    assert secret_scan.scan(planted, labels, grammars).agg(F.sum("n_format")).first()[0] >= before + 0.95 * docs.count()


def test_training_does_not_depend_on_row_order(docs, labels):
    a, b = (secret_scan.fit_grammars(docs.repartition(n), labels) for n in (1, 6))
    assert a == b


def test_likeness_against_exact_sets(docs):
    rows = {r.doc_id: r for r in fingerprints.fingerprint_pairs(docs).collect()}
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    ids = sorted(texts)
    hasher, off = WordHasher(), []
    sets = {i: set(hasher.runs(WORD.findall(texts[i].encode()), 5).tolist()) for i in ids}
    for i, j in zip(ids, ids[1:]):
        both = sets[i] | sets[j]
        off.append(abs(rows[i].near_next - (len(sets[i] & sets[j]) / len(both) if both else 1.0)))
    assert np.mean(off) < 0.02 and max(off) < 0.3


def test_recurring_spans_recur(docs):
    texts = {r.doc_id: (r.text or "").encode().split() for r in docs.collect()}
    found = substring_dedup.repeats(docs).collect()
    classes = defaultdict(list)
    for r in found:
        classes[r.kind, r.class_id].append((r.doc, tuple(texts[r.doc][r.start : r.start + r.n])))
    for (kind, _), spans in classes.items():
        assert len({d for d, _ in spans}) > 1
        if kind == substring_dedup.ANCHORED:
            assert len({w for _, w in spans}) == 1
            continue
        sets = [{w[i : i + 5] for i in range(len(w) - 4)} for _, w in spans]
        for i, a in enumerate(sets):
            assert any(len(a & b) >= 0.8 * len(a | b) for j, b in enumerate(sets) if i != j)


def test_anchors_follow_a_repeated_least_hash():
    h = np.array([5, 1, 7, 8, 9, 1, 6, 7, 8, 9, 4, 3], np.uint64)
    for window in (3, 4, 5):
        want = sorted({i + int(np.argmin(h[i : i + window])) for i in range(len(h) - window + 1)})
        assert substring_dedup.anchors(h, window).tolist() == want


def naive_print(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text).encode())
    if not words:
        return 0
    runs = [words] if len(words) < 3 else [words[i : i + 3] for i in range(len(words) - 2)]
    h = [xxhash.xxh64(b" ".join(w), seed=42).intdigest() for w in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_prints_and_components(docs):
    got = {r.doc_id: (int(r.fingerprint, 16), r.component_id) for r in simhash.fingerprint_rows(docs).collect()}
    prints = {r.doc_id: naive_print(r.text or "") for r in docs.collect()}
    assert {d: p for d, (p, _) in got.items()} == prints
    root = {d: d for d in prints}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for a in prints:
        for b in prints:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 2:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert {d: c for d, (_, c) in got.items()} == {d: find(d) for d in prints}


def test_packing_is_online_best_fit():
    rng = random.Random(2)
    for limit in (1, 3, 1000):
        bins, free, made = packing.OpenBins(32, limit), [], 0
        for n in (rng.randint(1, 32) for _ in range(500)):
            fits = [f for f in free if f >= n]
            if fits:
                at = min(fits)
                free.remove(at)
            else:
                if len(free) >= limit:
                    free.remove(min(free))  # the fullest closes
                at, made = 32, made + 1
            assert bins.place(n)[1] == 32 - at
            if at - n:
                free.append(at - n)
        assert bins.made == made


def test_a_table_of_licenses_and_whole_texts(spark):
    table = spark.createDataFrame([("House-1", "House License\n\nCopyright 2001 Someone\n\nYou may use this, and must say so.")], "license_id string, text string")
    texts = ["HOUSE LICENCE\nCopyright (c) 2020 Other\nyou may use this -- and MUST say so!", "House License\nYou may use this.", None, "", "!!!"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert [(r.doc_id, r.scope) for r in license_scan.license_matches(docs, table).collect()] == [(0, "text")]
    mit = next(t for i, t in license_scan.LICENSES if i == "MIT" and len(t) > 500)
    docs = spark.createDataFrame([(1, mit.upper().replace("LICENSE", "LICENCE")), (2, "Copyright 1999 Me\n" + mit), (3, mit + " more")], "doc_id long, text string")
    assert sorted((r.doc_id, r.scope) for r in license_scan.license_matches(docs).collect()) == [(1, "text"), (2, "text")]


def test_license_sql_sees_lines_of_texts_as_long_as_a_license(spark, tmp_path):
    import duckdb

    texts = ["foo\nReleased under the MIT License.", "see notes below\nLicensed under the MIT License.", "Released under the MIT License.", None, ""]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    docs.coalesce(1).write.parquet(str(tmp_path / "d"))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/d/*.parquet'")
    want = {(r.doc_id, r.scope, r.line_no, r.license_id) for r in license_scan.license_matches(docs).collect()}
    assert set(con.sql(license_scan.oracle()).fetchall()) == want and len(want) == 3


def test_clashing_columns_and_rows_without_ids(spark):
    line, passage = "a line that is long enough to count here", " ".join(f"w{i}" for i in range(60))
    rows = [(None, f"{line}\nfirst {passage}", 1), (None, f"{line}\nsecond", 2), (None, None, 3), (7, f"{line}\nthird {passage}", 4), (8, f"x {passage}", 5), (9, "", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, removed int")
    for name in ("n_exact", "_doc", "_body", "_removed", "_key", "_n", "_print", "doc", "near", "key"):
        docs = docs.withColumn(name, F.col("removed"))
    out = {r.removed: r.text for r in line_dedup.dedup_lines(docs).collect()}
    assert out[4].startswith(line) and "\n" not in out[1] and out[2] == "second" and out[3] is None
    for made in (line_dedup.dedup_lines(docs), simhash.keep_one(docs), simhash.keep_dissimilar(docs), substring_dedup.remove_repeats(docs)):
        assert made.columns == docs.columns and made.count() > 0
    left = {r.removed: r.text for r in substring_dedup.remove_repeats(docs).collect()}
    assert passage in left[4] and passage not in left[5] and passage in left[1] and len(left) == 6


def test_rows_without_ids_are_told_apart(spark):
    texts = [f"this line stands only once, number {i * 7919}" for i in range(300)]
    docs = spark.createDataFrame([(None, t) for t in texts] + [(None, texts[0]), (2**63 - 1, texts[1])], "doc_id long, text string")
    report = line_dedup.line_report(docs).collect()
    assert len(report) == 302 and sum(r.n_exact for r in report) == 1
    assert docs.select(line_dedup.place_of()).distinct().count() == 301


def test_merged_sketches(spark, docs):
    both = docs.withColumn("part", F.col("doc_id") % 3)
    prints = fingerprints.fingerprint_pairs(docs).select("doc_id", "fingerprint").join(both.select("doc_id", "part"), "doc_id")
    merged = {r.part: r.fingerprint for r in fingerprints.merged(prints, "part").collect()}
    hasher = WordHasher()
    for part in range(3):
        hashes = set()
        for r in both.where(F.col("part") == part).collect():
            hashes |= set(hasher.runs(WORD.findall((r.text or "").encode()), 5).tolist())
        assert abs(fingerprints.distinct_count(fingerprints.load(merged[part])) / len(hashes) - 1) < 0.3
