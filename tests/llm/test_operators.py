"""The corpus operators against brute force, and on nulls, empty and long texts, repeats, empty tables and clashing names."""

import collections
import hashlib
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from silocard.llm import decontaminate, exact_dedup, jaccard_join, language_id, license_scan, pieces, suffix_dedup, token_count, toxicity, url_filter
from silocard.llm import registry as corpus_registry
from silocard.plans import skew

LONG = "lorem ipsum dolor sit amet " * 3000
EXTRA = "doc_id long, text string, lang string, source string, row string, digest string, n long"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeats of a row, a null id, and columns whose names operators use themselves."""
    texts = [None, "", "   \n\t ", "one", "one two three four five six seven", LONG, LONG + "x", "Ünïcode wörds ärе hére 日本語 " * 30, "one two three four five six seven"]
    rows = [(i, t, "en" if i % 2 else "de", "s", "r", "d", 1) for i, t in enumerate(texts)]
    rows += [rows[4], rows[5], (None, "without an id", None, None, None, None, None)]
    return spark.createDataFrame(rows, EXTRA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], EXTRA)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in "documents pages benchmark labels".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(corpus_registry.oracle_sql()))
def test_query_equals_sql(spark, duck, sf, name):
    got = corpus_registry.queries()[name](spark, sf).toPandas()
    want = duck.execute(corpus_registry.oracle_sql()[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)

    def rows(f):
        return sorted(tuple("null" if v is None or v != v else (round(float(v), 6) if isinstance(v, int | float | np.number) else str(v)) for v in r) for r in f[cols].astype(object).where(f[cols].notna(), None).itertuples(index=False, name=None))

    assert sorted(map(str, rows(got))) == sorted(map(str, rows(want)))


# ---- 1


def test_language_id_learns_and_handles_odd_rows(docs, odd, none):
    got = language_id.language_id(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert len(got) == docs.count() and held
    assert np.mean([r.lang == r.lang_pred for r in held]) > 0.9 and all(0 <= r.score <= 1 for r in got)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    found = language_id.identify(odd, language_id.fit_profiles(docs)).collect()
    assert len(found) == odd.count()
    assert {r.lang_pred for r in found if r.doc_id in (0, 1, 2)} == {"und"} and all(r.score == 0 for r in found if r.doc_id in (0, 1, 2))
    assert language_id.language_id(none).count() == 0
    assert {r.lang_pred for r in language_id.identify(odd, {}).collect()} == {"und"}


def test_out_of_place_distance_by_hand():
    langs, codes, ranks = language_id.place_table({"a": [1, 2, 3], "b": [3, 9]}, 4)
    own = np.array([3, 2])
    # "a": 3 lies 2 off, 2 lies 0 off; "b": 3 lies 0 off, 2 is missing (4)
    assert language_id.nearest(own, langs, codes, ranks, 4) == ("a", pytest.approx(1 - 2 / 8))


# ---- 2


def repeated_words(rows, length):
    """Runs and words covered by strings of ``length`` words that occur again, by row."""
    texts = [re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode())) for _, t in rows]
    seen = collections.Counter(tuple(w[i : i + length]) for w in texts for i in range(len(w) - length + 1))
    out = []
    for w in texts:
        again = np.zeros(len(w), bool)
        for i in range(len(w) - length + 1):
            if seen[tuple(w[i : i + length])] > 1:
                again[i : i + length] = True
        out.append((int((np.diff(np.concatenate(([0], again.astype(int)))) == 1).sum()), int(again.sum())))
    return out


def repeated_bytes(rows, length, passage=51):
    words = repeated_words(rows, passage)
    seen = collections.Counter()
    for _, t in rows:
        b = (t or "").encode()
        seen.update(b[i : i + length] for i in range(len(b) - length + 1))
    out = []
    for (d, t), own in zip(rows, words):
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = True
        runs = int((np.diff(np.concatenate(([0], gone.astype(int)))) == 1).sum())
        out.append((d, len(b), int(gone.sum()), runs, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest(), *own))
    return sorted(map(str, out))


@pytest.mark.parametrize("options", [{}, {"hot": 1, "band": 9}, {"length": 40, "gram": 12, "hot": 2, "band": 7, "passage": 6}, {"passage": 15, "hot": 1}])
def test_suffix_dedup_equals_brute_force(docs, odd, options):
    for table in (docs.limit(120), odd.filter("coalesce(length(text), 0) < 5000")):
        table = table.cache()
        rows = [(r.doc_id, r.text) for r in table.select("doc_id", "text").collect()]
        got = suffix_dedup.suffix_dedup(table, **options).collect()
        assert sorted(str(tuple(r)) for r in got) == repeated_bytes(rows, options.get("length", 400), options.get("passage", 51))


def test_suffix_dedup_of_a_crowd_around_one_passage(spark, monkeypatch):
    rng = np.random.default_rng(9)

    def prose(n):
        return bytes(rng.integers(97, 123, n).astype(np.uint8)).decode()

    passage, copy = prose(900), prose(700)
    rows = [(i, prose(int(rng.integers(0, 300))) + passage[: 900 - i % 7] + prose(int(rng.integers(0, 300)))) for i in range(60)] + [(100 + i, copy) for i in range(30)]
    monkeypatch.setattr(skew, "CROWD", 3)
    monkeypatch.setattr(skew, "KEYS", 1000)
    for hot in (4, 40):
        got = suffix_dedup.suffix_dedup(spark.createDataFrame(rows, "doc_id long, text string"), hot=hot).collect()
        assert sorted(str(tuple(r)) for r in got) == repeated_bytes(rows, 400)


def test_suffix_dedup_periodic_and_empty(spark, none):
    rows = [(1, "ab" * 700), (2, "c" * 399), (3, "d" * 401), (4, "x" + "ab" * 250)]
    got = suffix_dedup.suffix_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(str(tuple(r)) for r in got) == repeated_bytes(rows, 400)
    assert suffix_dedup.suffix_dedup(none).count() == 0


def test_merged_classes_are_those_of_all_suffixes():
    rng = np.random.default_rng(5)
    regions = [rng.integers(97, 99, int(n)).astype(np.uint8) for n in rng.integers(16, 60, 40)]
    flags = suffix_dedup.repeated_starts(suffix_dedup.Hashes(), regions, 16, 4, shard=100)
    seen = collections.Counter(bytes(r[i : i + 16]) for r in regions for i in range(len(r) - 15))
    for r, f in zip(regions, flags):
        assert f.tolist() == [seen[bytes(r[i : i + 16])] > 1 for i in range(len(r) - 15)]


# ---- 3


def test_exact_dedup_odd_rows_and_weak_digests(odd, none):
    want = collections.defaultdict(list)
    for r in odd.select("doc_id", "text").collect():
        want[r.text or ""].append(r.doc_id)
    for digest in (exact_dedup.sha256_of, lambda c: F.length(c) % 3):
        got = exact_dedup.exact_dedup(odd, 3, digest).collect()
        assert len(got) == odd.count()
        by_sha = {hashlib.sha256(t.encode()).hexdigest(): ids for t, ids in want.items()}
        for r in got:
            ids = by_sha[r.text_sha256]
            best = max((i for i in ids if i is not None), default=None)
            assert (r.keep_id, r.group_size, r.kept) == (best, len(ids), r.doc_id == best)
    kept = exact_dedup.keep_one(odd)
    assert kept.columns == odd.columns and sorted(r.text or "" for r in kept.collect()) == sorted(want)
    assert exact_dedup.exact_dedup(none).count() == 0 and exact_dedup.keep_one(none).count() == 0


def test_heavy_groups_are_joined_apart(spark, odd, monkeypatch):
    """Every key counts as heavy: the same rows as without."""
    monkeypatch.setattr(skew, "CROWD", 0)
    monkeypatch.setattr(skew, "KEYS", 1 << 20)
    pages = spark.createDataFrame([(i, f"http://h{i % 3}.example.com/{i}") for i in range(30)], "page_id long, url string")
    labels = url_filter.outcomes_of(spark.createDataFrame([(i, i % 2, 0) for i in range(20)], "doc_id long, quality int, toxic int"))
    results = []
    for crowd in (0, 10_000):
        monkeypatch.setattr(skew, "CROWD", crowd)
        found = (exact_dedup.exact_dedup(odd), jaccard_join.jaccard_components(odd), jaccard_join.keep_one(odd), exact_dedup.keep_one(odd), url_filter.url_filter(pages, labels))
        results.append([sorted(str(tuple(r)) for r in f.collect()) for f in found])
    assert results[0] == results[1]


# ---- 4


def test_url_filter_shrinks_and_blocks(spark):
    urls = [(i, f"http://bad.example.com/p{i}") for i in range(40)] + [(100 + i, f"http://good.example.com/p{i}") for i in range(40)]
    urls += [(200, None), (201, "no scheme"), (202, "HTTP://A.B.NET/x"), (203, "http://x.example.net/en/1?q"), (204, "http://example.net"), (205, "http://notexample.net/en/"), (206, "http://bad.example.com/p")]
    pages = spark.createDataFrame(urls, "page_id long, url string")
    labels = [(i, 0, 1) for i in range(30)] + [(100 + i, 1, 0) for i in range(30)] + [(150, None, None)]
    got = {r.page_id: r for r in url_filter.url_filter(pages, url_filter.outcomes_of(spark.createDataFrame(labels, "doc_id long, quality int, toxic int"))).collect()}
    assert len(got) == len(urls)
    assert got[39].verdict == got[206].verdict == "block" and got[139].verdict == "allow" and got[39].rule is None
    assert (got[200].host, got[200].path, got[200].verdict) == ("", "", "allow") and got[201].host == ""
    assert (got[202].host, got[202].path, got[202].rule, got[202].verdict) == ("a.b.net", "/x", "net/", "block")
    assert got[203].rule == "example.net/en/" and got[203].verdict == "allow"
    assert got[204].rule is None and got[205].rule == "net/"
    nothing = url_filter.outcomes_of(spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert {r.verdict for r in url_filter.url_filter(pages.filter("page_id < 40"), nothing).collect()} == {"allow"}


# ---- 5


def components(rows, k, num, den):
    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        return frozenset(tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))) if w else frozenset()

    sets = [(d, shingles(t)) for d, t in rows]
    up = list(range(len(sets)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, (_, a) in enumerate(sets):
        for j in range(i):
            b = sets[j][1]
            if a and b and den * len(a & b) >= num * len(a | b):
                up[root(i)] = root(j)
    least = {}
    for i, (d, s) in enumerate(sets):
        if s and d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return sorted(str((d, len(s), least.get(root(i)) if s else d)) for i, (d, s) in enumerate(sets))


@pytest.mark.parametrize(("k", "num", "den"), [(3, 90, 100), (5, 80, 100), (2, 60, 100)])
def test_jaccard_components_equal_brute_force(spark, odd, k, num, den):
    rng = np.random.default_rng(3)
    base = [f"w{x}" for x in rng.integers(0, 5000, 120)]
    rows = []
    for i in range(60):  # a chain of edits, so that links are near the threshold and components are not stars
        own = list(base)
        for x in rng.integers(0, 120, i // 6):
            own[x] = f"e{i}"
        rows.append((i, " ".join(own)))
    rows += [(100 + i, " ".join(f"q{x}" for x in rng.integers(0, 30, 12))) for i in range(40)] + [(200, "a"), (201, "A"), (202, "b c")]
    for table in (spark.createDataFrame(rows, "doc_id long, text string"), odd):
        own = [(r.doc_id, r.text) for r in table.select("doc_id", "text").collect()]
        got = jaccard_join.jaccard_components(table, k, num, den).collect()
        assert sorted(str(tuple(r)) for r in got) == components(own, k, num, den)


def test_jaccard_keys_meet_for_every_link():
    rng = np.random.default_rng(1)
    common = np.sort(rng.integers(0, 2**63, 50).astype(np.uint64))
    keys = jaccard_join.Keys(80, 100, common)
    for size in (1, 4, 5, 9, 30, 200, 900):
        for _ in range(20):
            a = np.unique(np.concatenate((rng.integers(0, 2**63, size).astype(np.uint64), common[: rng.integers(0, 50)])))
            b = np.unique(np.concatenate((a[rng.random(len(a)) > 0.1], rng.integers(0, 2**63, size // 12).astype(np.uint64))))
            shared = len(np.intersect1d(a, b))
            if 100 * shared >= 80 * (len(a) + len(b) - shared):
                assert len(np.intersect1d(keys(a), keys(b)))


def test_jaccard_keep_one_and_empty(docs, none):
    kept = jaccard_join.keep_one(docs)
    assert kept.columns == docs.columns
    want = {int(s.split(", ")[2].rstrip(")")) for s in components([(r.doc_id, r.text) for r in docs.collect()], 5, 80, 100)}
    assert {r.doc_id for r in kept.collect()} == want
    assert jaccard_join.jaccard_components(none).count() == 0


# ---- 6


def test_license_scan_odd_rows(spark, odd, none):
    rows = [(1, "Apache\tLicense, then apache-license and MIT license"), (2, "under the gnu  general PUBLIC license cc by"), (3, "xapache license apache licenses"), (4, None),
            (5, "junk\nPermission is hereby granted, free of charge, to any person obtaining a copy of this software and its documentation files\nmore")]
    got = {r.doc_id: r for r in license_scan.license_scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert (got[1].n_base, got[1].first_word, got[1].last_word, got[1].base_labels) == (3, 0, 6, "apache,mit")
    assert (got[2].n_base, got[2].first_word, got[2].last_word) == (2, 2, 6)
    assert got[3].n_base == 0 and got[3].first_word is None
    assert (got[4].n_words, got[4].labels, got[4].score) == (0, "", 0.0)
    assert got[5].base_labels == "" and got[5].labels == "mit-text" and 0.8 <= got[5].score <= 1
    assert license_scan.license_scan(odd).count() == odd.count() and license_scan.license_scan(none).count() == 0


# ---- 7


@pytest.fixture(scope="module")
def encoder():
    return pieces.Encoder(pieces.read_model())


def paths(lattice, text):
    s, out = pieces.marked(text), []

    def walk(i, score, ids):
        if i == len(s):
            out.append((score, ids))
        for j in range(i + 1, min(len(s), i + lattice.longest) + 1):
            p = lattice.pieces.get(s[i:j])
            if p:
                walk(j, score + p[1], [*ids, p[0]])
            elif j == i + 1:
                walk(j, score + lattice.floor, ids + lattice.single(s[i]))

    walk(0, 0.0, [])
    return sorted(out, key=lambda p: -p[0])


@pytest.mark.parametrize("text", ["hello", "the end", "a  b", "né\nx", "日本 x", "", "  lead", "trail ", "x▁y", "\n\n", "🙂"])
def test_nbest_equals_all_paths(encoder, text):
    every = paths(encoder.lattice, text)
    found = pieces.nbest(encoder.lattice, text, 5)
    assert [round(s, 6) for s, _ in found] == [round(s, 6) for s, _ in every[:5]]
    ids, best, second = next(iter(encoder([text])))
    assert best == pytest.approx(every[0][0]) and list(ids) == found[0][1]
    assert second == (pytest.approx(every[1][0]) if len(every) > 1 else None)
    assert encoder.lattice.decode(ids).decode() == text.replace("▁", " ")


def test_encode_decode_round_trip(odd, docs, none):
    got = pieces.encode(odd)
    assert got.count() == odd.count() and got.filter("NOT decodes").count() == 0
    back = pieces.decode(pieces.encode(docs)).join(docs.select("doc_id", F.col("text").alias("was")), "doc_id")
    assert back.count() == docs.count() and back.filter("text <> was").count() == 0
    assert pieces.digest(pieces.encode(none)).count() == 0
    short = docs.filter("n_chars < 300").union(odd.select(docs.columns[:1] + ["text"]).selectExpr("coalesce(doc_id, -1) + 1000000 AS doc_id", "text", "'' AS lang", "'' AS source", "0L AS n_chars").filter("length(text) < 300")).select("doc_id", "text").cache()
    lattice, texts = pieces.Lattice(pieces.read_model()), {r.doc_id: r.text for r in short.collect()}
    found = collections.defaultdict(list)
    for r in pieces.nbest_paths(pieces.encode(short.dropDuplicates(["doc_id"]), n=6)).collect():
        found[r.doc_id].append((r.rank, round(r.score, 6), r.ids))
    assert set(found) == set(texts) and len(texts) > 12
    for key, own in found.items():
        want = pieces.nbest(lattice, texts[key] or "", 6)
        assert [s for _, s, _ in sorted(own)] == [pytest.approx(s, abs=1e-4) for s, _ in want]
        assert len({tuple(ids) for *_, ids in own}) == len(own)
        assert {lattice.decode(np.array(ids, np.int64)) for *_, ids in own} == {(texts[key] or "").encode()}


# ---- 8


def five_words(t):
    w = re.findall(r"[a-z0-9\x80-\U0010ffff]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_decontamination_equals_brute_force(spark, odd, sf):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    rng = np.random.default_rng(4)
    filler = " ".join(f"z{x}" for x in rng.integers(0, 9999, 20000))
    planted = [(i, filler[: 60 * i] + " " + r.text + " " + filler[i * 7 : 110_000]) for i, r in enumerate(items.limit(30).collect())]
    half = [(1000 + i, " ".join(r.text.split()[: len(r.text.split()) * (60 + i) // 100])) for i, r in enumerate(items.limit(38).collect())]
    docs = spark.createDataFrame(planted + half, "doc_id long, text string")
    bench = [(r.item_id, five_words(r.text)) for r in items.collect()]
    for table in (docs, odd):
        rows = [(r.doc_id, five_words(r.text)) for r in table.select("doc_id", "text").collect()]
        want = sorted((str(d), i) for d, s in rows for i, b in bench if b and len(s & b) >= 0.8 * len(b) - 1e-9)
        for block in (7, 20_000):
            got = decontaminate.contaminated(table, items, block=block).collect()
            assert sorted((str(r.doc_id), r.item_id) for r in got) == want
    clean = decontaminate.clean(docs, items)
    assert clean.columns == docs.columns and not {r.doc_id for r in clean.collect()} & set(range(30))
    assert decontaminate.contaminated(docs, items.limit(0)).count() == 0 and decontaminate.contaminated(docs.limit(0), items).count() == 0


# ---- 9


def test_toxicity_gradients():
    rng = np.random.default_rng(0)
    corpus = toxicity.Corpus([b"some words here and idiot there", b"clean words only " * 30, b"short"])
    network = toxicity.Network.fresh(np.sort(corpus.hashes)[:3])
    network.w = {k: v.astype(np.float64) for k, v in network.w.items()}
    chosen = np.arange(len(corpus.start))
    target, weight = rng.integers(0, 2, len(chosen)).astype(float), np.ones(len(chosen))

    def loss():
        vectors, *_, words, sizes = corpus.batch(network, chosen)
        p = toxicity.sigmoid(network.run(network.project(vectors), words, sizes))
        return float(-(target * np.log(p) + (1 - target) * np.log(1 - p)).mean())

    grads = network.gradients(*corpus.batch(network, chosen), target, weight)
    for name in ("uf", "ub", "xf", "bb", "v", "o"):
        w = network.w[name]
        for at in list(np.ndindex(w.shape))[:: max(1, w.size // 5)]:
            was, step = w[at], 1e-3
            w[at] = was + step
            up = loss()
            w[at] = was - step
            down = loss()
            w[at] = was
            assert grads[name][at] == pytest.approx((up - down) / (2 * step), abs=2e-4)


def test_toxicity_learns_and_handles_odd_rows(spark, odd, none):
    rng = np.random.default_rng(2)
    words = [f"w{x}" for x in range(400)]

    def text(bad):
        own = [words[x] for x in rng.integers(0, 400, int(rng.integers(5, 150)))]
        for _ in range(3 * bad):
            own.insert(int(rng.integers(len(own))), "grum" + "aeiou"[int(rng.integers(5))] * int(rng.integers(1, 4)))
        return " ".join(own)

    rows = [(i, text(i % 4 == 0)) for i in range(600)]
    docs, labels = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(600)] + [(5, 1, None)], "doc_id long, quality int, toxic int")
    model = toxicity.fitted(docs, labels)
    got = toxicity.scores(docs, model).collect()
    held = [r for r in got if r.held_out]
    assert np.mean([r.predicted == int(r.doc_id % 4 == 0) for r in held]) > 0.9 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    unseen = spark.createDataFrame([(1, "w1 w2 w3 grumuuuu w9 w8 w7 grumeeee w5"), (2, "w1 w2 w3 w4")], "doc_id long, text string")
    scores = {r.doc_id: r.score for r in toxicity.scores(unseen, model).collect()}
    assert scores[1] > scores[2]
    assert toxicity.scores(odd, model).count() == odd.count() and toxicity.scores(none, model).count() == 0
    assert toxicity.fitted(docs, labels.filter("toxic = 0")) is None and {r.score for r in toxicity.scores(unseen, None).collect()} == {0.0}
    assert toxicity.fitted(docs, labels.limit(0)) is None
    assert toxicity.clean(odd, labels).columns == odd.columns


def test_windows_cover_every_word():
    for n in (0, 1, 31, 32, 33, 56, 57, 200):
        start, size, _ = toxicity.windows_of(np.array([0, n]), 32, 24)
        assert set().union(*[range(a, a + s) for a, s in zip(start, size)], set()) == set(range(n))


# ---- 10


@pytest.mark.parametrize("block", [3, 64, 1 << 19])
def test_token_counts_equal_a_plain_encoder(spark, odd, block):
    import tiktoken

    plain = tiktoken.Encoding("plain", pat_str=token_count.PATTERN, mergeable_ranks=token_count.vocabulary(), special_tokens={})
    table = odd.filter("coalesce(length(text), 0) < 5000")
    want = sorted((str(r.doc_id), len(plain.encode_ordinary(r.text or ""))) for r in table.select("doc_id", "text").collect())
    assert sorted((str(r.doc_id), r.n_tokens) for r in token_count.token_counts(table, block=block).collect()) == want
    assert token_count.token_counts(table.limit(0)).count() == 0


def test_separator_scan_of_flat_files(spark, tmp_path):
    rng = np.random.default_rng(6)
    want = []
    for f in range(3):
        lengths = rng.integers(0, 300, 40).tolist() + [5000, 0, 0]
        ids = np.concatenate([np.concatenate((rng.integers(0, 50256, n), [50256])) for n in lengths] + [np.arange(17)]).astype("<u2")
        (tmp_path / f"{f}.bin").write_bytes(ids.tobytes())
        want += [(f"{f}.bin", i, n, True) for i, n in enumerate(lengths)] + [(f"{f}.bin", len(lengths), 17, False)]
    for block, run in ((50, 4), (1000, 1024)):
        got = token_count.separator_scan(token_count.flat_blocks(spark, str(tmp_path / "*.bin"), block), run=run).collect()
        assert sorted((r.file.rsplit("/", 1)[1], r.ordinal, r.n_tokens, r.closed) for r in got) == sorted(want)
