"""The methods as queries over the given tables: encoding, privacy, distances, K-means, federation, purity."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from silocard import oracles as O
from silocard.config import EncoderConfig, LdpConfig
from silocard.functions import bits
from silocard.functions import distance as D
from silocard.functions import encode as E
from silocard.functions import privacy as P
from silocard.functions.prng import below, sql_digest, sql_u32
from silocard.operators import kmeans as K
from silocard.operators import purity as U
from silocard.operators.estimate import near_pairs
from silocard.operators.refdummy import make_dummies, pick_references
from silocard.plans.materialize import stored
from silocard.sources.fixtures import CLIENTS, corrupt, roster
from silocard.sources.tables import load_table

ENC, EPS, FLIP, CLUSTERS = EncoderConfig(), 3.0, 0.04, 8
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def joined(col: str) -> F.Column:
    return E.arrow(bits.spelt, "string")(F.col(col)).alias(col)


def people(spark: SparkSession, d: str) -> DataFrame:
    return roster(spark, d)


def encoded(spark: SparkSession, d: str) -> DataFrame:
    return E.bloom_encode(people(spark, d), ENC)


def encoded_stored(spark: SparkSession, d: str) -> DataFrame:
    """The same written once, for steps that read it again and again."""
    return stored(encoded(spark, d), "encoded")


# ---- encoding


@query(O.with_ctes("SELECT client_id, record_id, array_to_string(list_sort(tokens), ',') AS tokens FROM tok", "tok"))
def qgram_sets(spark, d):
    return people(spark, d).select("client_id", "record_id", F.array_join(F.array_sort(E.tokens_of(ENC)), ",").alias("tokens"))


@query("SELECT p_partkey, array_to_string(range(floor((p_retailprice - 20) / 10)::BIGINT, floor((p_retailprice + 20) / 10)::BIGINT + 1), ',') AS tokens FROM part")
def numeric_neighbors(spark, d):
    near = E.numeric_neighbors(F.col("p_retailprice"), 10, 20)
    return load_table(spark, d, "part").select("p_partkey", F.array_join(near, ",").alias("tokens"))


@query(O.with_ctes("SELECT token, count(*) AS n FROM (SELECT 'gender:' || gender AS token FROM people) GROUP BY 1", "people"))
def category_tokens(spark, d):
    return people(spark, d).select(F.explode(E.category_token(F.col("gender"), "gender")).alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n"))


@query(O.with_ctes(f"SELECT token, array_to_string(list_sort(list_distinct({O.positions('token')})), ',') AS positions FROM (SELECT DISTINCT unnest(tokens) AS token FROM tok)", "tok"))
def bloom_positions(spark, d):
    tokens = people(spark, d).select(F.explode(E.tokens_of(ENC)).alias("token")).distinct()
    return tokens.select("token", E.bloom_positions(F.array("token"), ENC).alias("positions")).select("token", joined("positions"))


@query(O.with_ctes("SELECT client_id, record_id, array_to_string(positions, ',') AS positions FROM enc", "enc"))
def bloom_encode(spark, d):
    return E.bloom_encode(people(spark, d), ENC).select("client_id", "record_id", joined("positions"))


_WORDS = ", ".join(
    f"(SELECT CASE WHEN v >= 9223372036854775808 THEN v - 18446744073709551616 ELSE v END::BIGINT FROM (SELECT coalesce(sum(1::HUGEINT << (p % 64)::INT), 0) AS v FROM unnest(positions) AS u(p) WHERE p // 64 = {w}))" for w in range(ENC.words)
)


@query(O.with_ctes(f"SELECT client_id, record_id, array_to_string([{_WORDS}], ',') AS words FROM enc", "enc"))
def bloom_pack(spark, d):
    return encoded(spark, d).select("client_id", "record_id", E.pack_bits(F.col("positions"), ENC.length).alias("words")).select("client_id", "record_id", joined("words"))


@query(O.with_ctes("SELECT client_id, record_id, array_to_string(positions, ',') AS positions FROM enc", "enc"))
def bloom_unpack(spark, d):
    packed = encoded(spark, d).withColumn("words", E.pack_bits(F.col("positions"), ENC.length))
    return packed.select("client_id", "record_id", E.unpack_bits(F.col("words"), ENC.length).alias("positions")).select("client_id", "record_id", joined("positions"))


_PROBES = ("gender:f", "given:ba", "surname:zz", "suburb:an")


@query(O.with_ctes("SELECT probe, sum((len(list_intersect(ps, positions)) = len(ps))::INT)::BIGINT AS probably, count(*) AS n FROM enc, probes GROUP BY 1", "enc",
                   extra={"probes": f"SELECT probe, list_distinct({O.positions('probe')}) AS ps FROM (SELECT unnest({list(_PROBES)!r}) AS probe)"}))
def bloom_contains(spark, d):
    found = hit_counts(encoded(spark, d), _PROBES).groupBy("probe").agg(F.sum("hits").alias("probably"), F.sum("n").alias("n"))
    names = F.array(*[F.lit(p) for p in _PROBES])
    return found.select(F.element_at(names, F.col("probe") + 1).alias("probe"), "probably", "n")


def hit_counts(e: DataFrame, tokens) -> DataFrame:
    """probe, hits, n: by task, how many of its filters hold each token, and how many filters it has."""
    filters = bits.Filters(ENC.seed, ENC.length, ENC.num_hashes, ENC.q)
    probes = np.zeros((len(tokens), ENC.length), np.float32)
    for i, t in enumerate(tokens):
        probes[i, filters.token(t)] = 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, total = 0, np.zeros(len(probes), np.int64)
        for batch in batches:
            n, total = n + batch.num_rows, total + bits.hits(batch.column(0), probes)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(probes), dtype=np.int32)), pa.array(total), pa.array(np.full(len(probes), n))], ["probe", "hits", "n"])

    return e.select("positions").mapInArrow(run, "probe int, hits long, n long")


_HASHES = (4, 10, 15, 20)


@query(O.with_ctes(f"SELECT n, h, records, round(pow(1 - exp(-h * n / {ENC.length}.0), h), 12) AS fpr FROM (SELECT len(tokens) AS n, count(*) AS records FROM tok GROUP BY 1), (SELECT unnest({list(_HASHES)}) AS h)", "tok"))
def bloom_fpr(spark, d):
    """Foretold false-positive rate of the roster's filters: by how many tokens a record has, and by the number of hashes."""
    alike = people(spark, d).groupBy(*ENC.strings, *ENC.categories).agg(F.count(F.lit(1)).alias("records"))
    sizes = alike.groupBy(F.size(E.tokens_of(ENC)).cast("long").alias("n")).agg(F.sum("records").alias("records"))
    rows = sizes.withColumn("h", F.explode(F.array(*[F.lit(h) for h in _HASHES])))
    return rows.select("n", "h", "records", F.round(E.bloom_fpr(F.lit(float(ENC.length)), F.col("h"), F.col("n")), 12).alias("fpr"))


@query(O.with_ctes(f"SELECT client_id, count(*) AS n, round(avg(len(positions)) / {ENC.length}, 6) AS fill FROM enc GROUP BY 1", "enc"))
def bloom_fill(spark, d):
    return E.bloom_encode(people(spark, d), ENC).groupBy("client_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.size("positions")) / ENC.length, 6).alias("fill"))


@query(O.with_ctes("SELECT count(*) AS probes, sum(hit)::BIGINT AS false_hits FROM (SELECT (len(list_intersect(ps, positions)) = len(ps))::INT AS hit FROM enc, absent)", "enc",
                   extra={"absent": f"SELECT list_distinct({O.positions(chr(34) + 't' + chr(34))}) AS ps FROM (SELECT 'absent:' || i AS t FROM range(0, 200) u(i))"}))
def bloom_empirical_fpr(spark, d):
    found = hit_counts(encoded(spark, d), [f"absent:{i}" for i in range(200)])
    return found.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("probes"), F.sum("hits").alias("false_hits"))


# ---- local privacy

_P = P.ldp_flip_p(EPS)


@query(O.with_ctes("SELECT client_id, record_id, array_to_string(positions, ',') AS positions FROM noisy", "enc", extra={"noisy": O.ldp("enc", _P)}))
def ldp_flip(spark, d):
    noisy = P.ldp_flip(F.col("positions"), EPS, ENC.length, "ldp", F.col("record_id"))
    return encoded(spark, d).select("client_id", "record_id", noisy.alias("positions")).select("client_id", "record_id", joined("positions"))


@query(O.with_ctes(f"SELECT client_id, count(*) AS n, sum(len({O.flips(_P, repr('ldp'), 'record_id')}))::BIGINT AS flipped FROM people GROUP BY 1", "people"))
def ldp_flip_counts(spark, d):
    mask = P.flip_mask(_P, ENC.length, "ldp", F.col("record_id"))
    return people(spark, d).select("client_id", F.size(mask).alias("f")).groupBy("client_id").agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("flipped"))


@query(O.with_ctes(f"SELECT client_id, record_id, array_to_string([{_WORDS}], ',') AS words FROM noisy", "enc", extra={"noisy": O.ldp("enc", _P)}))
def privatize(spark, d):
    return P.privatize(people(spark, d), ENC, LdpConfig(EPS)).select("client_id", "record_id", joined("words"))


@query(O.with_ctes("SELECT client_id, record_id, len(positions) AS bits FROM noisy", "enc", extra={"noisy": O.ldp("enc", _P)}))
def privatize_kernel(spark, d):
    """The numpy form of the perturbation; equal to the column form bit for bit."""
    packed = encoded(spark, d).select("client_id", "record_id", E.pack_bits(F.col("positions"), ENC.length).alias("words"))
    noisy = P.flipped_in_kernel(packed, LdpConfig(EPS), ENC.length)
    return noisy.select("client_id", "record_id", F.aggregate("words", F.lit(0), lambda s, w: s + F.bit_count(w)).cast("long").alias("bits"))


@query(O.with_ctes(f"SELECT 0 AS apart, sum(n * (n - 1) // 2)::BIGINT AS pairs FROM f UNION ALL SELECT 1, coalesce(sum(a.n * b.n), 0)::BIGINT FROM f a JOIN f b ON a.id < b.id AND abs(len(a.positions) - len(b.positions)) = 1 AND {O.hamming('a.positions', 'b.positions')} = 1", "enc",
                   extra={"f": "SELECT positions, count(*) AS n, min(record_id) AS id FROM enc GROUP BY 1"}))
def adjacency(spark, d):
    """Pairs of records whose filters are equal or adjacent (one bit apart), from the distinct filters and their numbers."""
    e = stored(encoded(spark, d).select("client_id", "record_id", E.pack_bits(F.col("positions"), ENC.length).alias("words")), "encoded")
    n = e.groupBy("words").agg(F.min("record_id").alias("node"), F.count(F.lit(1)).alias("n"))
    near = near_pairs(e, 1, ENC.length)
    left, right = (n.select(F.col("node").alias(k), F.col("n").alias(m)) for k, m in (("a", "m"), ("b", "n")))
    one = near.filter("apart = 1").join(left, "a").join(right, "b").agg(F.lit(1).alias("apart"), F.coalesce(F.sum(F.col("m") * F.col("n")), F.lit(0)).alias("pairs"))
    return n.agg(F.lit(0).alias("apart"), F.sum((F.col("n") * (F.col("n") - 1) / 2).cast("long")).alias("pairs")).union(one)


@query(O.with_ctes(f"SELECT pos::INT AS pos, n, round((n / total - {_P!r}) / (1 - 2 * {_P!r}), 6) AS share FROM (SELECT pos, count(*)::DOUBLE AS n FROM (SELECT unnest(positions) AS pos FROM noisy) GROUP BY 1), (SELECT count(*)::DOUBLE AS total FROM noisy)", "enc", extra={"noisy": O.ldp("enc", _P)}))
def ldp_debias(spark, d):
    noisy = encoded(spark, d).select(P.ldp_flip(F.col("positions"), EPS, ENC.length, "ldp", F.col("record_id")).alias("positions"))
    total = noisy.agg(F.count(F.lit(1)).cast("double").alias("total"))
    counts = noisy.select(F.explode("positions").alias("pos")).groupBy("pos").agg(F.count(F.lit(1)).cast("double").alias("n"))
    return counts.crossJoin(F.broadcast(total)).select("pos", "n", F.round(P.debiased(F.col("n") / F.col("total"), _P), 6).alias("share"))


@query(O.with_ctes(f"SELECT truly, round(s / n, 6) AS share_set, n FROM (SELECT sum(len(e.positions))::BIGINT AS ones, sum(len(z.positions))::BIGINT AS now, sum(len(list_intersect(e.positions, z.positions)))::BIGINT AS kept, count(*) * {ENC.length} AS bits FROM enc e JOIN noisy z USING (record_id)), LATERAL (VALUES (1, kept, ones), (0, now - kept, bits - ones)) v(truly, s, n)", "enc", extra={"noisy": O.ldp("enc", _P)}))
def ldp_verify(spark, d):
    """Share of bits set after the response, by their true value: the likelihood ratio that the guarantee bounds."""
    noisy = P.ldp_flip(F.col("positions"), EPS, ENC.length, "ldp", F.col("record_id"))
    sizes = encoded(spark, d).select("positions", noisy.alias("noisy")).select(
        F.size("positions").alias("ones"), F.size("noisy").alias("noisy"), F.size(F.array_intersect("positions", "noisy")).alias("kept")
    )
    total = sizes.agg(F.sum("ones").alias("ones"), F.sum("noisy").alias("noisy"), F.sum("kept").alias("kept"), F.count(F.lit(1)).alias("n"))
    zeros = F.col("n") * ENC.length - F.col("ones")
    rows = F.array(
        F.struct(F.lit(1).alias("truly"), F.round(F.col("kept") / F.col("ones"), 6).alias("share_set"), F.col("ones").alias("n")),
        F.struct(F.lit(0).alias("truly"), F.round((F.col("noisy") - F.col("kept")) / zeros, 6).alias("share_set"), zeros.alias("n")),
    )
    return total.select(F.inline(rows))


_EPS = (1.0, 2.0, 3.0, 4.0, 5.0, 10.0)


@query(O.with_ctes(f"SELECT client_id, eps, round(p * {ENC.length}, 6) AS flips, round(2 * p * (1 - p) * {ENC.length}, 6) AS same, round(base * pow(1 - 2 * p, 2) + 2 * p * (1 - p) * {ENC.length}, 6) AS other, round((1 - p) / p, 6) AS ratio FROM (SELECT client_id, avg({O.hamming('e.positions', 'o.positions')}) AS base FROM enc e JOIN firsts o ON o.entity_id = e.entity_id + 1 GROUP BY 1), (SELECT eps, exp(-eps) / (1 + exp(-eps)) AS p FROM (SELECT unnest({list(_EPS)}::DOUBLE[]) AS eps))", "enc",
                   extra={"firsts": "SELECT entity_id, arg_min(positions, record_id) AS positions FROM enc GROUP BY 1"}))
def separability(spark, d):
    """Expected distance after noise of two copies of a record, and of a client's records from the next person's, by budget."""
    e = people(spark, d).select("client_id", "entity_id", "record_id", E.record_positions(ENC).alias("positions"))
    firsts = e.groupBy((F.col("entity_id") - 1).alias("entity_id")).agg(F.min_by("positions", "record_id").alias("other"))
    base = e.join(firsts, "entity_id").groupBy("client_id").agg(F.avg(D.hamming(F.col("positions"), F.col("other"))).alias("base"))
    p = F.exp(-F.col("eps")) / (1 + F.exp(-F.col("eps")))
    same = 2 * p * (1 - p) * ENC.length
    rows = base.withColumn("eps", F.explode(F.array(*map(F.lit, _EPS))))
    return rows.select("client_id", "eps", F.round(p * ENC.length, 6).alias("flips"), F.round(same, 6).alias("same"), F.round(F.col("base") * F.pow(1 - 2 * p, F.lit(2.0)) + same, 6).alias("other"), F.round((1 - p) / p, 6).alias("ratio"))


# ---- distances


#: Each corrupted record with the next one of the same person: a chain a person, not all pairs.
_NEXT = {"pairs": "SELECT * FROM (SELECT entity_id, record_id AS a, positions AS x, lead(record_id) OVER w AS b, lead(positions) OVER w AS y FROM spoiltenc WINDOW w AS (PARTITION BY entity_id ORDER BY record_id)) WHERE b IS NOT NULL"}


def spoilt_encoded(spark, d) -> DataFrame:
    return corrupt(people(spark, d)).select("entity_id", "record_id", E.record_positions(ENC).alias("positions"))


def next_pairs(e: DataFrame) -> DataFrame:
    """entity_id, a, x, b, y: every record of ``e(entity_id, record_id, positions)`` with its person's next one."""
    w = Window.partitionBy("entity_id").orderBy("record_id")
    rows = e.select("entity_id", F.col("record_id").alias("a"), F.col("positions").alias("x"), F.lead("record_id").over(w).alias("b"), F.lead("positions").over(w).alias("y"))
    return rows.filter("b IS NOT NULL")


@query(O.with_ctes(f"SELECT a, b, round(sqrt({O.hamming('x', 'y')}), 9) AS apart FROM pairs", "spoiltenc", extra=_NEXT))
def bit_euclid(spark, d):
    return next_pairs(spoilt_encoded(spark, d)).select("a", "b", F.round(D.bit_euclid(F.col("x"), F.col("y")), 9).alias("apart"))


@query(O.with_ctes("SELECT a, b, round(i / (n - i), 9) AS jaccard, round(2 * i / n, 9) AS dice FROM (SELECT a, b, len(list_intersect(x, y))::DOUBLE AS i, (len(x) + len(y))::DOUBLE AS n FROM pairs)", "spoiltenc", extra=_NEXT))
def bit_jaccard(spark, d):
    x, y = F.col("x"), F.col("y")
    return next_pairs(spoilt_encoded(spark, d)).select("a", "b", F.round(D.jaccard(x, y), 9).alias("jaccard"), F.round(D.dice(x, y), 9).alias("dice"))


_FLIP_PS = (0.02, 0.04, 0.06, 0.08)
#: Distances in bits of a person's corrupted records from the next one, with each flip probability.
_APART = _NEXT | {"radii": f"SELECT apart, pairs, p FROM (SELECT {O.hamming('x', 'y')} AS apart, count(*) AS pairs FROM pairs GROUP BY 1), (SELECT unnest({list(_FLIP_PS)}::DOUBLE[]) AS p)"}
_Z = f"(apart::DOUBLE - {ENC.length} * p) / sqrt(2 * {ENC.length} * p * (1 - p))"
_POLY = "((((1.061405429 * t - 1.453152027) * t + 1.421413741) * t - 0.284496736) * t + 0.254829592) * t"


def radii(spark, d) -> DataFrame:
    """apart, pairs, p: the distances that are met in the roster, how often, and the flip probabilities."""
    apart = next_pairs(spoilt_encoded(spark, d)).groupBy(D.hamming(F.col("x"), F.col("y")).cast("long").alias("apart")).agg(F.count(F.lit(1)).alias("pairs"))
    return apart.withColumn("p", F.explode(F.array(*map(F.lit, _FLIP_PS))))


@query(O.with_ctes(f"SELECT apart, pairs, p, round(0.5 + 0.5 * sign(z) * (1 - ({_POLY}) * exp(-z * z)), 9) AS prob FROM (SELECT *, 1 / (1 + 0.3275911 * abs(z)) AS t FROM (SELECT *, {_Z} AS z FROM radii))", "spoiltenc", extra=_APART))
def radius_prob(spark, d):
    """How likely a dummy lies no farther off than a person's next record does: the normal approximation."""
    return radii(spark, d).select("apart", "pairs", "p", F.round(D.within_radius_prob(F.sqrt("apart"), ENC.length, F.col("p")), 9).alias("prob"))


@query(O.with_ctes(f"SELECT apart, pairs, p, round(sum(exp(lgamma({ENC.length} + 1) - lgamma(i + 1) - lgamma({ENC.length} - i + 1) + i * ln(p) + ({ENC.length} - i) * ln(1 - p))), 6) AS prob FROM radii, range(0, {ENC.length + 1}) u(i) WHERE i <= apart GROUP BY ALL", "spoiltenc", extra=_APART))
def radius_exact(spark, d):
    """The same as the binomial tail itself."""
    return radii(spark, d).select("apart", "pairs", "p", F.round(D.within_radius_exact_col(F.sqrt("apart"), ENC.length, F.col("p")), 6).alias("prob"))


_REFS = {"refs": O.references("enc"), "dums": O.dummies("refs", FLIP)}


@query(O.with_ctes(f"SELECT round(avg((sqrt(apart) <= 5)::INT), 6) AS share, round(avg(apart), 6) AS mean_bits, count(*) AS n FROM (SELECT {O.hamming('r.positions', 'x.positions')} AS apart FROM dums x JOIN refs r USING (client_id, ref_id))", "enc", extra=_REFS))
def radius_observed(spark, d):
    """Share of dummies within radius 5 of their reference, and the mean distance in bits."""
    refs = pick_references(encoded(spark, d))
    pairs = make_dummies(refs, FLIP).alias("x").join(refs.alias("r"), ["client_id", "ref_id"])
    apart = D.hamming(F.col("r.positions"), F.col("x.positions"))
    return pairs.agg(F.round(F.avg((F.sqrt(apart.cast("double")) <= 5).cast("int")), 6).alias("share"), F.round(F.avg(apart), 6).alias("mean_bits"), F.count(F.lit(1)).alias("n"))


@query(O.with_ctes("SELECT client_id, ref_id FROM refs", "enc", extra=_REFS))
def pick_refs(spark, d):
    return pick_references(encoded(spark, d)).select("client_id", "ref_id")


@query(O.with_ctes("SELECT client_id, ref_id, dummy_no, array_to_string(positions, ',') AS positions FROM dums", "enc", extra=_REFS))
def dummies(spark, d):
    return make_dummies(pick_references(encoded(spark, d)), FLIP).select("client_id", "ref_id", "dummy_no", joined("positions"))


_FLIPS = [round(0.02 * i, 2) for i in range(17)]


@query(O.with_ctes(" UNION ALL ".join(f"SELECT {p} AS flip_p, round(avg(len(list_filter(draws, lambda x: x < {below(p)}))), 6) AS mean_bits FROM coins" for p in _FLIPS), "enc",
                   extra={"refs": O.references("enc"), "coins": f"SELECT list_transform(range(0, {ENC.length}), lambda x: {O.quarter(sql_digest(repr('dummy'), 'ref_id', '1', '(x // 4)::INT'), 'x % 4')}) AS draws FROM refs"}))
def dummy_flip_sweep(spark, d):
    """Mean distance of first dummies to their references over the sweep of flip probabilities; the coins are thrown once."""
    refs = pick_references(people(spark, d).select("client_id", "record_id"))
    coins = refs.select(P.draws(ENC.length, "dummy", F.col("ref_id"), F.lit(1)).alias("draws"))

    def turned(p: float) -> F.Column:
        return F.size(F.filter("draws", lambda x: x < below(p)))

    total = coins.agg(*[F.round(F.avg(turned(p)), 6).alias(f"p{i}") for i, p in enumerate(_FLIPS)])
    return total.select(F.inline(F.array(*[F.struct(F.lit(p).alias("flip_p"), F.col(f"p{i}").alias("mean_bits")) for i, p in enumerate(_FLIPS)])))


@query(O.with_ctes(f"SELECT 'same' AS kind, round(avg({O.hamming('x', 'y')}), 6) AS mean_bits, count(*) AS n FROM pairs UNION ALL SELECT 'other', round(avg({O.hamming('e.positions', 'o.positions')}), 6), count(*) FROM spoiltenc e JOIN firsts o ON o.entity_id = e.entity_id + 1", "spoiltenc",
                   extra=_NEXT | {"firsts": "SELECT entity_id, arg_min(positions, record_id) AS positions FROM spoiltenc GROUP BY 1"}))
def same_person_distance(spark, d):
    """How far apart corrupted records lie: of one person, and from the first record of the next person."""
    e = spoilt_encoded(spark, d)
    same = next_pairs(e).select(F.lit("same").alias("kind"), D.hamming(F.col("x"), F.col("y")).alias("apart"))
    firsts = e.groupBy((F.col("entity_id") - 1).alias("entity_id")).agg(F.min_by("positions", "record_id").alias("other"))
    other = e.join(firsts, "entity_id").select(F.lit("other").alias("kind"), D.hamming(F.col("positions"), F.col("other")).alias("apart"))
    return same.union(other).groupBy("kind").agg(F.round(F.avg("apart"), 6).alias("mean_bits"), F.count(F.lit(1)).alias("n"))


# ---- K-means

_C0 = {"c0": O.centroids_of("enc", CLUSTERS)}
_STEP = _C0 | {"a1": O.assigned_min("enc", "c0")}
_LLOYD = _STEP | {"c1": O.updated("a1", "c0"), "a2": O.assigned_min("enc", "c1"), "c2": O.updated("a2", "c1"), "a3": O.assigned_min("enc", "c2")}


def start(e: DataFrame, k: int = CLUSTERS) -> DataFrame:
    first = e.orderBy("record_id").limit(k)
    ranked = first.withColumn("cluster_id", (F.row_number().over(Window.orderBy("record_id")) - 1).cast("int"))
    return K.centroids_from(ranked, ENC.length)


def long_form(cents: DataFrame) -> DataFrame:
    return cents.select("cluster_id", F.posexplode("vec").alias("pos", "w")).filter("w <> 0").select("cluster_id", "pos", F.round("w", 9).alias("w"))


@query(O.with_ctes(
    "SELECT seed_no, record_id FROM f", "enc",
    extra={
        "s0": "SELECT 0 AS seed_no, record_id, positions FROM enc ORDER BY record_id LIMIT 1",
        **{f"s{i}": f"SELECT {i} AS seed_no, record_id, positions FROM (SELECT e.record_id, e.positions, min({O.hamming('e.positions', 'p.positions')}) AS far FROM enc e, ({' UNION ALL '.join(f'SELECT positions FROM s{j}' for j in range(i))}) p GROUP BY ALL) ORDER BY far DESC, record_id LIMIT 1" for i in range(1, 6)},
        "f": " UNION ALL ".join(f"SELECT seed_no, record_id FROM s{i}" for i in range(6)),
    }))
def farthest_first(spark, d):
    return K.farthest_first(encoded_stored(spark, d), 6).select(F.col("cluster_id").alias("seed_no"), "record_id")


@query(O.with_ctes("SELECT p.record_id, c.cluster_id, round(len(p.positions) - 2 * coalesce(dot, 0) + c.n2, 6)::DOUBLE AS dist FROM enc p CROSS JOIN (SELECT cluster_id, sum(w * w) AS n2 FROM c0 GROUP BY 1) c LEFT JOIN (SELECT record_id, cluster_id, sum(w) AS dot FROM (SELECT record_id, unnest(positions) AS pos FROM enc) JOIN c0 USING (pos) GROUP BY ALL) q ON q.record_id = p.record_id AND q.cluster_id = c.cluster_id", "enc", extra=_C0))
def sq_dist(spark, d):
    e = encoded(spark, d)
    return K.distances(e, start(e), CLUSTERS, ENC.length).select("record_id", "cluster_id", F.round("dist", 6).alias("dist"))


@query(O.with_ctes("SELECT client_id, record_id, cluster_id, round(dist, 6) AS dist FROM a1", "enc", extra=_STEP))
def kmeans_assign(spark, d):
    e = encoded(spark, d)
    return K.assign(e, start(e), CLUSTERS, ENC.length).select("client_id", "record_id", "cluster_id", F.round("dist", 6).alias("dist"))


@query(O.with_ctes("SELECT cluster_id, pos, round(w, 9) AS w FROM c1", "enc", extra=_LLOYD))
def kmeans_update(spark, d):
    e = encoded_stored(spark, d)
    c = start(e)
    return long_form(K.update(K.assign(e, c, CLUSTERS, ENC.length), c, ENC.length))


@query(O.with_ctes("SELECT cluster_id, pos, round(w, 9) AS w FROM c2", "enc", extra=_LLOYD))
def lloyd_fixed(spark, d):
    e = encoded_stored(spark, d)
    return long_form(K.lloyd(e, start(e), CLUSTERS, ENC.length, 2))


@query(O.with_ctes("SELECT 0 AS passes, round(sum(dist), 4) AS inertia FROM a1 UNION ALL SELECT 1, round(sum(dist), 4) FROM a2 UNION ALL SELECT 2, round(sum(dist), 4) FROM a3", "enc", extra=_LLOYD))
def inertia(spark, d):
    e = encoded_stored(spark, d)
    c, rows = start(e), []
    for i in range(3):
        a = K.assign(e, c, CLUSTERS, ENC.length)
        rows.append(a.agg(F.lit(i).alias("passes"), F.round(F.sum("dist"), 4).alias("inertia")))
        c = stored(K.update(a, c, ENC.length), "centroids")
    return rows[0].union(rows[1]).union(rows[2])


@query(O.with_ctes("SELECT round(avg(own), 4) AS inertia, count(*) AS n_clients FROM (SELECT client_id, sum(dist) AS own FROM a1 GROUP BY 1)", "enc", extra=_STEP))
def federated_inertia(spark, d):
    e = encoded(spark, d)
    return K.federated_inertia(K.assign(e, start(e), CLUSTERS, ENC.length)).select(F.round("inertia", 4).alias("inertia"), "n_clients")


@query(O.with_ctes("SELECT client_id, cluster_id, size, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY client_id ORDER BY size DESC, cluster_id) AS rank FROM (SELECT client_id, cluster_id, count(*) AS size FROM a1 GROUP BY ALL)) WHERE rank <= 3", "enc", extra=_STEP))
def top_clusters(spark, d):
    e = encoded(spark, d)
    return K.top_clusters(K.assign(e, start(e), CLUSTERS, ENC.length), 3)


# ---- federation


@query(O.with_ctes("SELECT round_no, fraction, client_id FROM (SELECT *, row_number() OVER (PARTITION BY round_no, fraction ORDER BY draw, client_id) AS rank, count(*) OVER (PARTITION BY round_no, fraction) AS n FROM (SELECT r AS round_no, f AS fraction, c AS client_id, "
       + sql_u32("'clients'", "1", "r", "c") + " AS draw FROM range(1, 6) a(r), (SELECT unnest([0.1, 0.3, 0.5, 1.0]::DOUBLE[]) AS f), (SELECT DISTINCT client_id AS c FROM people))) WHERE rank <= greatest(1, ceil(round(fraction * n, 9)))", "people"))
def sample_clients(spark, d):
    """The clients that hold records, drawn for five rounds at four fractions."""
    from silocard.operators.federated import sample_clients as draw

    clients = [r.client_id for r in people(spark, d).select("client_id").distinct().collect()]  # a row a client
    rows = [(r, f, c) for r in range(1, 6) for f in (0.1, 0.3, 0.5, 1.0) for c in draw(clients, f, r, 1)]
    return spark.createDataFrame(rows, "round_no long, fraction double, client_id int")


_LOCAL = _STEP | {
    "sizes": "SELECT client_id, cluster_id, count(*) AS size FROM a1 GROUP BY ALL",
    "local": "SELECT client_id, cluster_id, pos, count(*)::DOUBLE / any_value(size) AS w, any_value(size) AS size FROM (SELECT client_id, cluster_id, unnest(positions) AS pos FROM a1) JOIN sizes USING (client_id, cluster_id) GROUP BY ALL",
}
_LOCAL["local"] = "SELECT u.client_id, u.cluster_id, pos, count(*)::DOUBLE / s.size AS w, s.size FROM (SELECT client_id, cluster_id, unnest(positions) AS pos FROM a1) u JOIN sizes s ON u.client_id = s.client_id AND u.cluster_id = s.cluster_id GROUP BY u.client_id, u.cluster_id, pos, s.size"


def local_update(spark, d) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(client_id, cluster_id, size) and (client_id, cluster_id, pos, w), what each client would send after one pass, and the centroids it got."""
    e = encoded_stored(spark, d)
    cents = start(e)
    counted = stored(K.bit_counts(K.assign(e, cents, CLUSTERS, ENC.length), ["client_id", "cluster_id"], ENC.length), "counts")
    sizes = counted.filter("pos = -1").select("client_id", "cluster_id", F.col("n").alias("size"))
    counts = counted.filter("pos >= 0").select("client_id", "cluster_id", "pos", F.col("n").alias("count"))
    return sizes, counts.join(sizes, ["client_id", "cluster_id"]).select("client_id", "cluster_id", "pos", (F.col("count") / F.col("size")).alias("w"), "size"), cents


@query(O.with_ctes("SELECT client_id, cluster_id, pos, round(w, 9) AS w, size FROM local", "enc", extra=_LOCAL))
def local_update_once(spark, d):
    return local_update(spark, d)[1].withColumn("w", F.round("w", 9))


@query(O.with_ctes("SELECT cluster_id, pos, round(sum(w) / 10, 9) AS w FROM (SELECT cluster_id, pos, w FROM local UNION ALL SELECT z.cluster_id, c0.pos, c0.w FROM (SELECT k.client_id, j.cluster_id FROM (SELECT DISTINCT client_id FROM a1) k, (SELECT DISTINCT cluster_id FROM c0) j EXCEPT SELECT client_id, cluster_id FROM sizes) z JOIN c0 USING (cluster_id)) GROUP BY 1, 2", "enc", extra=_LOCAL))
def aggregate_centroids_unweighted(spark, d):
    """Plain mean over clients; a client without members of a cluster repeats the centroid it got."""
    sizes, local, cents = local_update(spark, d)
    every = sizes.select("client_id").distinct().crossJoin(F.broadcast(cents.select("cluster_id")))
    old = long_form(cents)
    stale = every.join(sizes, ["client_id", "cluster_id"], "left_anti").join(old, "cluster_id").select("cluster_id", "pos", "w")
    return local.select("cluster_id", "pos", "w").union(stale).groupBy("cluster_id", "pos").agg(F.round(F.sum("w") / CLIENTS, 9).alias("w"))


@query(O.with_ctes("SELECT cluster_id, pos, round(sum(w) / any_value(n), 9) AS w FROM local JOIN (SELECT cluster_id, count(*) AS n FROM sizes GROUP BY 1) USING (cluster_id) GROUP BY 1, 2", "enc", extra=_LOCAL))
def aggregate_centroids_nonempty(spark, d):
    sizes, local, _ = local_update(spark, d)
    n = sizes.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"))
    return local.join(n, "cluster_id").groupBy("cluster_id", "pos").agg(F.round(F.sum("w") / F.first("n"), 9).alias("w"))


@query(O.with_ctes("SELECT cluster_id, pos, round(sum(w * local.size) / any_value(n), 9) AS w FROM local JOIN (SELECT cluster_id, sum(size) AS n FROM sizes GROUP BY 1) USING (cluster_id) GROUP BY 1, 2", "enc", extra=_LOCAL))
def aggregate_centroids_weighted(spark, d):
    sizes, local, _ = local_update(spark, d)
    n = sizes.groupBy("cluster_id").agg(F.sum("size").alias("n"))
    return local.join(n, "cluster_id").groupBy("cluster_id", "pos").agg(F.round(F.sum(F.col("w") * F.col("size")) / F.first("n"), 9).alias("w"))


@query(O.with_ctes("SELECT cluster_id, pos, round(median(w), 9) AS w FROM local GROUP BY 1, 2", "enc", extra=_LOCAL))
def aggregate_centroids_median(spark, d):
    """Median over the clients that set a position: an aggregation that one poisoned client cannot move far."""
    return local_update(spark, d)[1].groupBy("cluster_id", "pos").agg(F.round(F.median("w"), 9).alias("w"))


_EXPOSURES, _BUDGETS = (1.0, 5.0, 10.0), (1.0, 4.0, 10.0)


@query(O.with_ctes(f"SELECT client_id, n, t, e, round(t * (1 / n::DOUBLE) / e * sqrt(2 * ln(1.25 / 0.00001::DOUBLE)), 12) AS sigma FROM (SELECT client_id, count(*) AS n FROM people GROUP BY 1), (SELECT unnest({list(_EXPOSURES)}::DOUBLE[]) AS t), (SELECT unnest({list(_BUDGETS)}::DOUBLE[]) AS e)", "people"))
def gaussian_sigma(spark, d):
    """Noise scale of each client, whose sensitivity is 1 over its number of records, by exposures and budget."""
    sizes = people(spark, d).groupBy("client_id").agg(F.count(F.lit(1)).alias("n"))
    rows = sizes.withColumn("t", F.explode(F.array(*map(F.lit, _EXPOSURES)))).withColumn("e", F.explode(F.array(*map(F.lit, _BUDGETS))))
    return rows.select("client_id", "n", "t", "e", F.round(P.gaussian_sigma(F.col("t"), 1 / F.col("n").cast("double"), F.col("e"), F.lit(1e-5)), 12).alias("sigma"))


_NOISE_DIGEST = sql_digest("'noise'", "client_id", "cluster_id", "pos")


@query(O.with_ctes(f"SELECT client_id, cluster_id, pos, round(w + 0.1 * z, 8) AS w FROM (SELECT *, round(sqrt(-2 * ln(({O.quarter(_NOISE_DIGEST, 0)} + 1) / 4294967297.0::DOUBLE)) * cos({2 * math.pi!r} * {O.quarter(_NOISE_DIGEST, 1)} / 4294967296.0::DOUBLE), 6) AS z FROM local)", "enc", extra=_LOCAL))
def centroid_noise(spark, d):
    noisy = F.round(F.col("w") + 0.1 * P.gaussian("noise", F.col("client_id"), F.col("cluster_id"), F.col("pos")), 8)
    return local_update(spark, d)[1].select("client_id", "cluster_id", "pos", noisy.alias("w"))


# ---- purity

_PUR = _C0 | _REFS | {
    "ar": O.assigned_min("enc", "c0"), "adx": O.assigned_min("(SELECT client_id, ref_id, dummy_no, positions FROM dums)", "c0", "client_id, ref_id, dummy_no"),
    "rr": "SELECT client_id, ref_id, cluster_id FROM refs JOIN ar ON ar.record_id = refs.ref_id AND ar.client_id = refs.client_id",
}
_PUR["rr"] = "SELECT refs.client_id, ref_id, ar.cluster_id FROM refs JOIN ar ON ar.record_id = refs.ref_id AND ar.client_id = refs.client_id"
_PUR |= {
    "byref": """SELECT client_id, ref_id, hit, n_dum, n_c, CASE WHEN n_dum > 0 THEN hit / greatest(n_dum + n_c - hit, n_dum) END AS purity FROM (
      SELECT rr.client_id, rr.ref_id, (SELECT count(*) FROM adx x WHERE x.client_id = rr.client_id AND x.ref_id = rr.ref_id AND x.cluster_id = rr.cluster_id) AS hit,
        (SELECT count(*) FROM adx x WHERE x.client_id = rr.client_id AND x.ref_id = rr.ref_id) AS n_dum,
        (SELECT count(*) FROM ar a WHERE a.client_id = rr.client_id AND a.cluster_id = rr.cluster_id) + (SELECT count(*) FROM adx x WHERE x.client_id = rr.client_id AND x.cluster_id = rr.cluster_id) AS n_c FROM rr)""",
    "bymean": "SELECT client_id, count(purity) AS n_ref, round(avg(purity), 9) AS purity FROM byref GROUP BY 1",
    "bysum": "SELECT client_id, count(purity) AS n_ref, round(sum(purity), 9) AS purity FROM byref GROUP BY 1",
}


def by_reference(spark, d) -> DataFrame:
    e = encoded_stored(spark, d)
    c = start(e)
    records = stored(K.assign(e, c, CLUSTERS, ENC.length).select("client_id", "record_id", "cluster_id"), "records")
    refs = pick_references(e)
    dums = stored(K.assign(make_dummies(refs, FLIP), c, CLUSTERS, ENC.length, ("client_id", "ref_id", "dummy_no")).select("client_id", "ref_id", "dummy_no", "cluster_id"), "dummies")
    home = refs.select("client_id", "ref_id").join(records.select("client_id", F.col("record_id").alias("ref_id"), "cluster_id"), ["client_id", "ref_id"])
    return U.reference_purity(home, dums, records)


@query(O.with_ctes("SELECT client_id, ref_id, hit, n_dum, n_c, round(purity, 9) AS purity FROM byref", "enc", extra=_PUR))
def reference_purity(spark, d):
    return by_reference(spark, d).withColumn("purity", F.round("purity", 9))


@query(O.with_ctes("SELECT * FROM bymean", "enc", extra=_PUR))
def client_purity_mean(spark, d):
    return U.client_purity(by_reference(spark, d), "mean")


@query(O.with_ctes("SELECT * FROM bysum", "enc", extra=_PUR))
def client_purity_sum(spark, d):
    return U.client_purity(by_reference(spark, d), "sum")


@query(O.with_ctes("SELECT round(sum(n_ref * purity) / sum(n_ref), 9) AS purity FROM bymean", "enc", extra=_PUR))
def overall_purity(spark, d):
    return U.overall_purity(U.client_purity(by_reference(spark, d), "mean"))


_CURVE_SQL = "SELECT l_linenumber::INT AS grid_id, k, round(max(n) / sum(n), 9) AS purity FROM (SELECT l_linenumber, l_quantity::INT AS k, l_returnflag, count(*) AS n FROM lineitem GROUP BY ALL) GROUP BY 1, 2"


@query(f"SELECT grid_id, min(k) FILTER (purity >= best - 1e-9) AS k_star, max(purity) AS purity, count(*) FILTER (purity >= best - 1e-9) AS plateau_width, min(k) FILTER (purity >= best - 1e-9) IN (min(k), max(k)) AS k_at_edge FROM (SELECT *, max(purity) OVER (PARTITION BY grid_id) AS best FROM ({_CURVE_SQL})) GROUP BY 1")
def choose_k(spark, d):
    """The choice on curves of the line items: a curve a line number, k the quantity, purity the share of a quantity's most frequent return flag."""
    cells = load_table(spark, d, "lineitem").groupBy(F.col("l_linenumber").cast("int").alias("grid_id"), F.col("l_quantity").cast("int").alias("k"), "l_returnflag").agg(F.count(F.lit(1)).alias("n"))
    curve = cells.groupBy("grid_id", "k").agg(F.round(F.max("n") / F.sum("n"), 9).alias("purity"))
    return U.choose_k(curve, 1e-9, ("grid_id",))
