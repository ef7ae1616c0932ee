"""Language identification and the network's forward pass against plain loops; odd rows in every pipeline stage."""

import collections
import math
import zlib

import corpus_pipeline
import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from silocard.llm import decontaminate, exact_dedup, jaccard_join, language_id, toxicity, url_filter
from silocard.plans.materialize import stored

EXTRA = "doc_id long, text string, lang string, source string, n_chars long, row string, n long, node long, label string"
MASK = (1 << 64) - 1


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def ranked(text):
    """Packed 1- to 3-grams of padded words, most frequent first, ties by code."""
    counts = collections.Counter()
    for word in "".join(c if c.isalpha() else " " for c in (text or "").lower()).split():
        s = [32, *map(ord, word), 32]
        counts.update(s[1:-1])
        counts.update(a << 21 | b for a, b in zip(s, s[1:]))
        counts.update(a << 42 | b << 21 | c for a, b, c in zip(s, s[1:], s[2:]))
    return counts


def test_language_id_equals_brute_force(spark, docs):
    odd = [(900, "aa bb cc aa bb", None), (901, "ba ab", "en"), (902, "", "de"), (903, None, "de"), (904, "12 34 !", "fr"), (None, "the and", "en"), (905, "ÀÉ ß É", "fr"), (905, "ÀÉ ß É", "fr")]
    table = docs.select("doc_id", "text", "lang").union(spark.createDataFrame(odd, "doc_id long, text string, lang string"))
    rows = [(r.doc_id, r.text, r.lang) for r in table.collect()]
    sums = collections.defaultdict(collections.Counter)
    for d, t, lang in rows:
        if d is not None and t is not None and lang is not None and zlib.crc32(str(d).encode()) % 5:
            sums[lang].update(ranked(t))
    size = language_id.PROFILE_SIZE
    profiles = {k: [g for g, _ in sorted(c.items(), key=lambda x: (-x[1], x[0]))[:size]] for k, c in sums.items()}
    places = {k: {g: i for i, g in enumerate(p)} for k, p in profiles.items()}
    want = []
    for d, t, _ in rows:
        own = [g for g, _ in sorted(ranked(t).items(), key=lambda x: (-x[1], x[0]))[:size]]
        off = {k: sum(abs(p[g] - i) if g in p else size for i, g in enumerate(own)) for k, p in places.items()}
        best = min(sorted(off), key=off.get) if own else "und"
        want.append((d, best, round(1 - off[best] / (size * len(own)), 9) if own else 0.0))
    got = [(r.doc_id, r.lang_pred, round(r.score, 9)) for r in language_id.language_id(table).collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))


def test_ties_of_distance_go_to_the_first_language(spark):
    rows = [(i, "abc", lang) for i, lang in ((1, "b"), (2, "a"), (3, "b"), (4, "a"), (6, "a"), (7, "b"))]
    got = language_id.language_id(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()
    assert {r.lang_pred for r in got} == {"a"} and {r.score for r in got} == {1.0}


def test_too_many_languages_are_refused(spark, monkeypatch):
    monkeypatch.setattr(language_id, "LANGUAGES", 2)
    rows = spark.createDataFrame([(i, "abc", f"l{i}") for i in range(30)], "doc_id long, text string, lang string")
    with pytest.raises(ValueError):
        language_id.language_id(rows)


# ---- the network, a number at a time


def stirred(x):
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & MASK
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & MASK
    return x ^ (x >> 31)


def buckets_of(word):
    code, out = 257, []
    for i, byte in enumerate(word[: toxicity.PREFIX]):
        code = stirred((code * 521 + byte) & MASK)
        if i:
            out.append(code % toxicity.BUCKETS)
    return [stirred((code + len(word)) & MASK) % toxicity.BUCKETS, *out]


def plain_score(w, numbers, text, scale, shift):
    """The score of a text by loops over numbers, words, gates and windows."""
    words, h = [x.lower() for x in text.encode().split()], toxicity.HIDDEN
    logistic = lambda x: 1 / (1 + math.exp(-x))
    if not words:
        return logistic(scale * -12.0 + shift)
    inputs = []
    for word in words:
        chars = np.mean([w["char"][b] for b in buckets_of(word)], axis=0)
        inputs.append([*w["word"][numbers.get(word, 0)], *chars])
    n, size = len(words), min(toxicity.WINDOW, len(words))
    starts = [0] if n <= toxicity.WINDOW else [*range(0, n - toxicity.WINDOW, toxicity.SCORE_STRIDE), n - toxicity.WINDOW]
    best = -12.0
    for a in starts:
        states = [[0.0] * (2 * h) for _ in range(size)]
        for side, name in enumerate("fb"):
            x, u, bias, now = w[f"x{name}"], w[f"u{name}"], w[f"b{name}"], [0.0] * h
            for t in range(size) if side == 0 else range(size - 1, -1, -1):
                v = inputs[a + t]
                gate = [bias[j] + sum(v[i] * x[i][j] for i in range(len(v))) for j in range(3 * h)]
                back = [sum(now[i] * u[i][j] for i in range(h)) for j in range(3 * h)]
                z = [logistic(gate[j] + back[j]) for j in range(h)]
                r = [logistic(gate[h + j] + back[h + j]) for j in range(h)]
                new = [math.tanh(gate[2 * h + j] + r[j] * back[2 * h + j]) for j in range(h)]
                now = [new[j] + z[j] * (now[j] - new[j]) for j in range(h)]
                states[t][side * h : side * h + h] = now
        energy = [math.exp(sum(s * v for s, v in zip(state, w["v"]))) for state in states]
        pooled = [sum(e * state[j] for e, state in zip(energy, states)) / sum(energy) for j in range(2 * h)]
        best = max(best, sum(p * o for p, o in zip(pooled, w["o"])) + w["ob"][0])
    return logistic(scale * best + shift)


def test_forward_pass_equals_loops(spark):
    rng = np.random.default_rng(3)
    vocabulary = ["word", "Other", "a", "überlang", "x" * 30, "idiot", "the", "\U0001f642"]
    splitter = toxicity.Words()
    hashes = {x: splitter.split([np.frombuffer(x.encode(), np.uint8)])[0][0] for x in vocabulary}
    known = np.sort(np.array([hashes[x] for x in vocabulary[:5]], np.uint64))
    network = toxicity.Network.fresh(known, 5)
    for k, v in network.w.items():
        network.w[k] = (v * 3).astype(np.float32)
    texts = [" ".join(rng.choice(vocabulary, n)) for n in (1, 2, 31, 32, 33, 48, 49, 100)] + ["", "  \n", "one-off words nobody knows"]
    numbers = {x.lower().encode() if x.isascii() else x.encode(): int(np.searchsorted(known, hashes[x])) + 1 for x in vocabulary[:5]}
    w = {k: v.astype(float) for k, v in network.w.items()}
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.score for r in toxicity.scores(rows, (network, (1.3, -0.2))).collect()}
    for i, t in enumerate(texts):
        assert got[i] == pytest.approx(plain_score(w, numbers, t, 1.3, -0.2), abs=2e-4)


def test_toxicity_on_the_given_tables(spark):
    """Held-out rows of the middle table: toxic ones rank above the others."""
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    rows = toxicity.toxicity(docs, labels).filter("held_out").join(labels.filter("toxic IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic")), "doc_id").collect()
    bad, fine = [r.score for r in rows if r.toxic], [r.score for r in rows if not r.toxic]
    assert bad and fine
    above = np.mean([(b > f) + 0.5 * (b == f) for b in bad for f in fine])
    assert above > 0.7 and np.mean([f < 0.5 for f in fine]) > 0.95


# ---- rows told by id and text


def test_keep_one_loses_no_unrelated_text(spark):
    base = " ".join(f"w{i}" for i in range(60))
    rows = [(3, base), (5, base + " more"), (5, "something else entirely that nobody repeats"), (None, base + " less"), (7, None), (7, ""), (8, "kept alone"), (3, base)]
    table = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted(str((r.doc_id, r.text)) for r in jaccard_join.keep_one(table).collect())
    assert kept == sorted(str(r) for r in [rows[0], rows[7], rows[2], rows[4], rows[5], rows[6]])
    got = {(r.doc_id, r.n_shingles): r.component_id for r in jaccard_join.jaccard_components(table).collect()}
    assert got[None, 57] == 3 and got[5, 57] == 3 and got[3, 56] == 3


def test_nodes_are_numbered_anew_when_numbers_collide(spark, monkeypatch):
    real = jaccard_join.nodes_of
    monkeypatch.setattr(jaccard_join, "nodes_of", lambda docs, k, salt: real(docs, k, salt).withColumn("node", F.lit(7).cast("long")) if salt == 0 else real(docs, k, salt))
    rows = spark.createDataFrame([(1, "a b c d e f"), (2, "g h i j k l"), (3, "a b c d e f")], "doc_id long, text string")
    nodes, salt = jaccard_join.numbered(rows, 5)
    assert salt == 1 and nodes.select("node").distinct().count() == 2
    got = {r.doc_id: r.component_id for r in jaccard_join.jaccard_components(rows).collect()}
    assert got == {1: 1, 2: 2, 3: 1}


def test_item_ids_of_any_type(spark):
    text = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(1, "x " + text)], "doc_id long, text string")
    for kind, key in (("short", 3), ("double", 2.5), ("date", None), ("string", "s")):
        items = spark.createDataFrame([(None if key is None else key, text)], f"item_id {kind}, text string")
        assert [r.item_id for r in decontaminate.contaminated(docs, items).collect()] == [key]


def test_suffixes_of_two_labels(spark):
    hosts = spark.createDataFrame([("a.b.co.uk",), ("b.co.uk:80",), ("co.uk",), ("x.example.com",), ("localhost",), ("",)], "host string")
    got = {r.host: (r.domain, r.suffix) for r in url_filter._levels(hosts).collect()}
    assert got == {"a.b.co.uk": ("b.co.uk", "co.uk"), "b.co.uk:80": ("b.co.uk", "co.uk"), "co.uk": ("co.uk", "co.uk"), "x.example.com": ("example.com", "com"), "localhost": ("localhost", "localhost"), "": ("", "")}


def test_reputation_blocks_what_gains(spark):
    pages = [(i, f"http://bad.shop.co.uk/{i}") for i in range(30)] + [(100 + i, f"http://good.shop.co.uk/{i}") for i in range(30)] + [(200 + i, f"http://h{i}.example.com/") for i in range(30)]
    table = spark.createDataFrame(pages, "page_id long, url string")
    labels = spark.createDataFrame([(i, 1, int(i < 30)) for i, _ in pages if i % 3], "doc_id long, quality int, toxic int")
    got = {r.page_id: r.verdict for r in url_filter.url_filter(table, url_filter.outcomes_of(labels)).collect()}
    assert {got[i] for i in range(30)} == {"block"} and {v for k, v in got.items() if k >= 30} == {"allow"}
    fixed = {r.verdict for r in url_filter.url_filter(table, url_filter.outcomes_of(labels), threshold=1.0).collect()}
    assert fixed == {"allow"}


# ---- odd rows in every stage


@pytest.fixture(scope="module")
def odd(spark):
    long = "lorem ipsum dolor sit amet " * 3000
    texts = [None, "", "  \n", "one", "one two three four five six seven", long, long + "x", "Ünïcode wörds 日本語 " * 30, "one two three four five six seven", "the idiot said the idiot " * 20]
    rows = [(i, t, "en", "s", 1, "r", 1, 2, "l") for i, t in enumerate(texts)]
    rows += [rows[4], rows[5], (None, "without an id", None, None, None, None, None, None, None), (3, "another text of a repeated id", "en", "s", 1, "r", 1, 2, "l")]
    return spark.createDataFrame(rows, EXTRA).repartition(3)


@pytest.mark.parametrize(("name", "stage"), corpus_pipeline.STAGES)
def test_stage_handles_odd_and_empty_tables(spark, sf, odd, name, stage):
    got = stored(stage(spark, odd, sf), name)
    assert stored(stage(spark, odd.limit(0), sf), name).count() == 0
    rows = [(r.doc_id, r.text) for r in odd.collect()]
    if name == "sentencepiece":
        assert got.count() == len(rows) and got.filter("NOT decodes").count() == 0
        return
    assert got.columns == odd.columns
    kept = collections.Counter((r.doc_id, r.text) for r in got.collect())
    if name == "exact_dedup":
        best = {}
        for d, t in rows:
            best[t or ""] = max((d for d in (d, best.get(t or "")) if d is not None), default=None)
        assert sorted((d, t or "") for d, t in kept if d is not None) == sorted((d, t) for t, d in best.items() if d is not None) and kept[None, "without an id"] == 1
    elif name == "jaccard_join":
        gone = {r for r in rows if r[0] in (6, 8)}
        assert kept == collections.Counter(r for r in rows if r not in gone)
    else:
        assert all(kept[r] in (0, n) for r, n in collections.Counter(rows).items()) and kept[3, "one"] == kept[None, "without an id"] == 1


def test_license_notices_across_lines_and_letters(spark):
    from silocard.llm import license_scan

    wrapped = "junk words here\nPermission to use, copy, modify,\nand distribute this software for any\npurpose with or without fee is hereby granted.\nmore"
    rows = [(1, wrapped), (2, "Licensed under CC BY-NC 4.0."), (3, "Licensed under CC BY 4.0."), (4, "released long ago under the old " + "word " * 40 + "mit license"), (5, "text ÉTUDE ÀB more"), (6, "a b a b a")]
    table = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.labels for r in license_scan.license_scan(table).collect()}
    assert got[1] == "isc" and got[2] == "cc-by,cc-by-nc-4.0" and got[3] == "cc-by" and got[4] == "mit"
    own = {r.doc_id: r for r in license_scan.license_scan(table, {"a b a": "aba"}, (("study", "ÉTUDE ÀB"),)).collect()}
    assert own[5].labels == "study" and (own[6].n_base, own[6].first_word, own[6].last_word) == (2, 0, 2)
