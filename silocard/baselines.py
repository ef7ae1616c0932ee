"""Baselines, measures and threat demonstrations as queries: exact counters, sketches, elbow, attacks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from silocard import oracles as O
from silocard.functions import bits
from silocard.functions import encode as E
from silocard.functions import privacy as P
from silocard.functions.prng import sql_u32, u32
from silocard.methods import ENC, EPS, encoded, encoded_stored, people, spoilt_encoded
from silocard.operators import kmeans as K
from silocard.operators.components import connected_components
from silocard.operators.estimate import near_pairs
from silocard.plans.materialize import stored
from silocard.sources.fixtures import corrupt, roster
from silocard.sources.tables import events, load_table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def count_rows() -> Column:
    return F.count(F.lit(1))


@query("SELECT count(DISTINCT l_orderkey) AS orders, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem")
def exact_distinct(spark, d):
    t = load_table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return t.agg(F.count_distinct("l_orderkey").alias("orders"), F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query(f"SELECT register, max(33 - length(bin(w))) - 0 AS rank FROM (SELECT h % 256 AS register, h // 256 AS w FROM (SELECT {sql_u32(repr('hll'), 'o_custkey')} AS h FROM orders)) GROUP BY 1")
def hll_registers(spark, d):
    """HyperLogLog registers from expressions: the last 8 bits choose one, the bits above give the rank."""
    h = u32("hll", F.col("o_custkey"))
    w = F.floor(h / 256)
    return load_table(spark, d, "orders").select((h % 256).alias("register"), (33 - F.length(F.bin(w))).cast("long").alias("rank")).groupBy("register").agg(F.max("rank").alias("rank"))


def hll_estimate(registers: DataFrame, m: int = 256) -> DataFrame:
    """Cardinality from register maxima, with the small-range correction; ranks count from bit 24 down."""
    ranked = registers.select("register", (F.col("rank") - 8).alias("rank"))
    total = ranked.agg((F.sum(F.pow(F.lit(2.0), -F.col("rank"))) + (m - count_rows())).alias("z"), (m - count_rows()).alias("empty"))
    raw = F.lit(0.7213 / (1 + 1.079 / m) * m * m) / F.col("z")
    return total.select(F.round(F.when((raw <= 2.5 * m) & (F.col("empty") > 0), m * F.log(m / F.col("empty"))).otherwise(raw), 3).alias("estimate"))


@query()
def hll_expression_estimate(spark, d):
    return hll_estimate(hll_registers(spark, d))


@query()
def hll_builtin(spark, d):
    """One sketch a silo, merged: estimate of people seen anywhere, next to the exact count."""
    r = roster(spark, d, None)
    silos = r.groupBy("client_id").agg(F.hll_sketch_agg("entity_id", F.lit(12)).alias("sketch"))
    return silos.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("estimate")).crossJoin(r.agg(F.count_distinct("entity_id").alias("exact")))


@query()
def theta_builtin(spark, d):
    r = roster(spark, d, None)
    silos = r.groupBy("client_id").agg(F.theta_sketch_agg("entity_id").alias("sketch"))
    return silos.agg(F.theta_sketch_estimate(F.theta_union_agg("sketch")).alias("estimate")).crossJoin(r.agg(F.count_distinct("entity_id").alias("exact")))


_HASHES = 16


@query("SELECT o_custkey % 10 AS silo, h, min(v) AS low FROM (SELECT DISTINCT o_custkey FROM orders), range(0, 16) u(h), LATERAL (SELECT " + sql_u32("'minhash'", "h", "o_custkey") + " AS v) GROUP BY ALL")
def minhash_signature(spark, d):
    keys = load_table(spark, d, "orders").select("o_custkey").distinct().withColumn("h", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(_HASHES - 1).cast("long"))))
    return keys.groupBy((F.col("o_custkey") % 10).alias("silo"), "h").agg(F.min(u32("minhash", F.col("h"), F.col("o_custkey"))).alias("low"))


@query("SELECT round(count(*) / sum(low / 4294967296.0::DOUBLE) - 1, 3) AS estimate FROM (SELECT h, min(" + sql_u32("'minhash'", "h", "o_custkey") + ") AS low FROM orders, range(0, 64) u(h) GROUP BY 1)")
def minhash_cardinality(spark, d):
    """Distinct count from minima of 64 hash functions: the mean minimum of n uniform draws is 1 / (n + 1)."""
    keys = load_table(spark, d, "orders").select("o_custkey").distinct().withColumn("h", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(63).cast("long"))))
    low = keys.groupBy("h").agg(F.min(u32("minhash", F.col("h"), F.col("o_custkey"))).alias("low"))
    return low.agg(F.round(count_rows() / F.sum(F.col("low") / F.lit(4294967296.0)) - 1, 3).alias("estimate"))


_CM = "SELECT l_suppkey AS item, r AS row_no, " + sql_u32("'cm'", "r", "l_suppkey") + " % 512 AS bucket FROM lineitem, range(0, 4) u(r)"


@query(f"SELECT item, min(n) AS estimate, any_value(truth) AS truth FROM (SELECT DISTINCT item, row_no, bucket FROM ({_CM})) JOIN (SELECT row_no, bucket, count(*) AS n FROM ({_CM}) GROUP BY ALL) USING (row_no, bucket) JOIN (SELECT l_suppkey AS item, count(*) AS truth FROM lineitem GROUP BY 1) USING (item) GROUP BY 1")
def count_min(spark, d):
    """Count-Min estimates of supplier frequencies, 4 rows of 512 counters, beside the truth."""
    rows = load_table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("item")).agg(count_rows().alias("truth")).withColumn("row_no", F.explode(F.sequence(F.lit(0), F.lit(3))))
    rows = rows.withColumn("bucket", u32("cm", F.col("row_no"), F.col("item")) % 512)
    counters = rows.groupBy("row_no", "bucket").agg(F.sum("truth").alias("n"))
    return rows.join(counters, ["row_no", "bucket"]).groupBy("item").agg(F.min("n").alias("estimate"), F.first("truth").alias("truth"))


@query()
def cm_builtin(spark, d):
    t = load_table(spark, d, "lineitem")
    return t.agg(F.length(F.count_min_sketch("l_suppkey", F.lit(0.01), F.lit(0.95), F.lit(7))).alias("sketch_bytes"), count_rows().alias("n"))


@query(O.with_ctes("SELECT max(own) AS low, sum(own)::BIGINT AS high, (SELECT count(DISTINCT entity_id) FROM people) AS truth FROM (SELECT client_id, count(DISTINCT entity_id) AS own FROM people GROUP BY 1)", "people"))
def naive_bounds(spark, d):
    """What the silos' own counts say about the union: between the largest and the sum."""
    r = people(spark, d).select("client_id", "entity_id").distinct()
    own = r.groupBy("client_id").agg(count_rows().alias("own"))
    return own.agg(F.max("own").alias("low"), F.sum("own").alias("high")).crossJoin(r.agg(F.count_distinct("entity_id").alias("truth")))


@query(O.with_ctes("SELECT count(DISTINCT positions) AS noisy, (SELECT count(DISTINCT positions) FROM enc) AS clean, count(DISTINCT entity_id) AS truth FROM noisy", "enc", extra={"noisy": O.ldp("enc", P.ldp_flip_p(EPS))}))
def distinct_filters(spark, d):
    """What an exact counter sees before and after local noise."""
    e = people(spark, d).select("record_id", "entity_id", E.record_positions(ENC).alias("positions"))
    noisy = P.ldp_flip(F.col("positions"), EPS, ENC.length, "ldp", F.col("record_id"))
    rows = e.select("entity_id", E.pack_bits(F.col("positions"), ENC.length).alias("clean"), E.pack_bits(noisy, ENC.length).alias("noisy"))  # words for positions: a sixteenth to shuffle
    return rows.agg(F.count_distinct("noisy").alias("noisy"), F.count_distinct("clean").alias("clean"), F.count_distinct("entity_id").alias("truth"))


@query("SELECT probe, count(*) AS unchanged FROM (SELECT p AS probe, h, min(" + sql_u32("'minhash'", "h", "o_custkey") + ") AS low FROM orders, range(0, 16) u(h), (SELECT unnest([3, 700, 100000]) AS p) GROUP BY ALL) WHERE low <= " + sql_u32("'minhash'", "h", "probe") + " GROUP BY 1")
def membership_gap(spark, d):
    """How many of 16 MinHash minima stay when a known element is added: all of them if it was in already."""
    keys = load_table(spark, d, "orders").select("o_custkey").distinct().withColumn("h", F.explode(F.sequence(F.lit(0), F.lit(15))))
    low = keys.groupBy("h").agg(F.min(u32("minhash", F.col("h"), F.col("o_custkey"))).alias("low"))
    probed = low.withColumn("probe", F.explode(F.array(*[F.lit(p) for p in (3, 700, 100000)])))
    return probed.filter(F.col("low") <= u32("minhash", F.col("h"), F.col("probe"))).groupBy("probe").agg(count_rows().alias("unchanged"))


_SEEDS = 12


@query(O.with_ctes(
    "SELECT k AS k_elbow FROM (SELECT k, lag(v) OVER (ORDER BY k) - 2 * v + lead(v) OVER (ORDER BY k) AS bend FROM curve) WHERE bend IS NOT NULL ORDER BY bend DESC, k LIMIT 1", "enc",
    extra={
        "seeds": f"SELECT (row_number() OVER (ORDER BY record_id))::INT AS i, positions FROM (SELECT * FROM enc ORDER BY record_id LIMIT {_SEEDS})",
        "near": f"SELECT e.record_id, s.i AS k, min({O.hamming('e.positions', 's.positions')}) OVER (PARTITION BY e.record_id ORDER BY s.i) AS far FROM enc e, seeds s",
        "curve": "SELECT k, sum(far)::BIGINT AS v FROM near GROUP BY 1",
    }))
def elbow_k(spark, d):
    """The elbow of the inertia over the first 1 to 12 records as centroids, over all records."""
    e = encoded_stored(spark, d)
    return elbow(prefix_inertia(e, _SEEDS))


def prefix_inertia(e: DataFrame, k: int) -> DataFrame:
    """k, inertia of ``e(record_id, positions)`` around its first 1..k records: one pass, the least distance kept as centroids come."""
    length = ENC.length
    seeds = np.zeros((k, length), np.float32)
    first = e.select("record_id", "positions").orderBy("record_id").limit(k).collect()  # k rows
    for i, r in enumerate(first):
        seeds[i, r.positions] = 1
    seeds = seeds[: len(first)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(k, np.int64)
        for batch in batches:
            for a in range(0, batch.num_rows, bits.TILE):
                x = bits.dense_of(batch.column(0)[a : a + bits.TILE], length).astype(np.float32)
                apart = (x.sum(1)[:, None] - 2 * (x @ seeds.T) + seeds.sum(1)).astype(np.int64)
                least = np.minimum.accumulate(apart, axis=1).sum(0)
                total += np.concatenate((least, np.repeat(least[-1], k - len(seeds))))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(1, k + 1, dtype=np.int32)), pa.array(total)], ["k", "far"])

    return e.select("positions").mapInArrow(run, "k int, far long").groupBy("k").agg(F.sum("far").alias("inertia"))


def elbow(curve: DataFrame) -> DataFrame:
    """The k at which an inertia curve bends most (largest second difference)."""
    w = Window.orderBy("k")
    bend = F.lag("inertia").over(w) - 2 * F.col("inertia") + F.lead("inertia").over(w)
    return curve.withColumn("bend", bend).filter("bend IS NOT NULL").orderBy(F.desc("bend"), "k").limit(1).select(F.col("k").alias("k_elbow"))


@query()
def mllib_kmeans(spark, d):
    """K-means of the library over the vector table: sizes of ten clusters and their purity against the label."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    t = load_table(spark, d, "embeddings").select("label", array_to_vector(F.col("embedding").cast("array<double>")).alias("features"))
    fitted = KMeans(k=10, seed=1, maxIter=20).fit(t).transform(t)
    counts = fitted.groupBy("prediction", "label").agg(count_rows().alias("n"))
    return counts.groupBy("prediction").agg(F.sum("n").alias("size"), F.max("n").alias("largest"))


@query(O.with_ctes("SELECT pos, count(DISTINCT token) AS tokens FROM (SELECT token, unnest(" + O.positions("token") + ") AS pos FROM (SELECT DISTINCT unnest(tokens) AS token FROM tok)) GROUP BY 1", "tok"))
def bit_collisions(spark, d):
    """How many tokens share each bit: the uncertainty that hashing alone gives."""
    tokens = people(spark, d).select(F.explode(E.tokens_of(ENC)).alias("token")).distinct()
    spread = tokens.select("token", F.explode(E.bloom_positions(F.array("token"), ENC)).alias("pos"))
    return spread.groupBy("pos").agg(F.count_distinct("token").alias("tokens"))


def _rank_sql(source: str) -> str:
    return f"SELECT pos, row_number() OVER (ORDER BY n DESC, pos) AS rank FROM (SELECT pos, count(*) AS n FROM (SELECT unnest(positions) AS pos FROM {source}) GROUP BY 1)"


@query(O.with_ctes("SELECT count(*) FILTER (a.rank = b.rank) AS same_rank, count(*) AS bits FROM ra a JOIN rb b USING (pos)", "enc",
                   extra={"noisy": O.ldp("enc", P.ldp_flip_p(EPS)), "ra": _rank_sql("enc"), "rb": _rank_sql("noisy")}))
def frequency_attack(spark, d):
    """How many bits keep their frequency rank under local noise: what a frequency attack can build on."""

    def ranks(e: DataFrame, name: str) -> DataFrame:
        n = e.select(F.explode("positions").alias("pos")).groupBy("pos").agg(count_rows().alias("n"))  # at most `length` rows
        return n.select("pos", F.row_number().over(Window.orderBy(F.desc("n"), "pos")).alias(name))

    e = encoded(spark, d)
    noisy = e.select(P.ldp_flip(F.col("positions"), EPS, ENC.length, "ldp", F.col("record_id")).alias("positions"))
    both = ranks(e, "a").join(ranks(noisy, "b"), "pos")
    return both.agg(F.sum((F.col("a") == F.col("b")).cast("int")).alias("same_rank"), count_rows().alias("bits"))


@query()
def membership_advantage(spark, d):
    """Distance to the nearest centroid of records that made the centroids and of others: their gap is what membership inference sees."""
    e = encoded_stored(spark, d)
    inside = e.filter("record_id % 2 = 0")
    seeds = K.farthest_first(inside, 8)
    c = K.centroids_from(seeds, ENC.length)
    near = K.assign(e, c, 8, ENC.length)
    return near.groupBy((F.col("record_id") % 2 == 0).alias("member")).agg(F.round(F.avg("dist"), 3).alias("mean_dist"), F.expr("percentile(dist, 0.5)").alias("median_dist"))


@query(O.with_ctes("SELECT client_id, count(*) AS records, count(DISTINCT entity_id) AS people FROM people GROUP BY 1", "people"))
def roster_truth(spark, d):
    return people(spark, d).groupBy("client_id").agg(count_rows().alias("records"), F.count_distinct("entity_id").alias("people"))


@query(O.with_ctes("SELECT coalesce(edit, 'none') AS edit, count(*) AS n, count(DISTINCT surname) AS surnames FROM spoilt GROUP BY 1", "spoilt"))
def corruption_share(spark, d):
    return corrupt(people(spark, d)).groupBy(F.coalesce("edit", F.lit("none")).alias("edit")).agg(count_rows().alias("n"), F.count_distinct("surname").alias("surnames"))


# ---- relational operators around the methods


@query(O.with_ctes("SELECT client_id, gender, count(DISTINCT entity_id) AS people, grouping_id(client_id, gender) AS level FROM people GROUP BY CUBE (client_id, gender)", "people"))
def clients_cube(spark, d):
    return people(spark, d).cube("client_id", "gender").agg(F.count_distinct("entity_id").alias("people"), F.grouping_id().alias("level"))


@query(O.with_ctes("SELECT client_id, suburb, count(DISTINCT entity_id) AS people FROM people GROUP BY ROLLUP (client_id, suburb)", "people"))
def clients_rollup(spark, d):
    return people(spark, d).rollup("client_id", "suburb").agg(F.count_distinct("entity_id").alias("people"))


@query(O.with_ctes("SELECT client_id, gender, suburb, count(*) AS n FROM people GROUP BY GROUPING SETS ((client_id), (gender, suburb), ())", "people"))
def grouping_sets(spark, d):
    return people(spark, d).groupingSets([["client_id"], ["gender", "suburb"], []], "client_id", "gender", "suburb").agg(count_rows().alias("n"))


@query(O.with_ctes("SELECT a.client_id AS a, b.client_id AS b, count(*) AS shared FROM (SELECT DISTINCT client_id, entity_id FROM people) a JOIN (SELECT DISTINCT client_id, entity_id FROM people) b ON a.entity_id = b.entity_id AND a.client_id < b.client_id GROUP BY ALL", "people"))
def overlap_matrix(spark, d):
    p = people(spark, d).select("client_id", "entity_id").distinct()
    both = p.alias("a").join(p.alias("b"), F.expr("a.entity_id = b.entity_id AND a.client_id < b.client_id"))
    return both.groupBy(F.col("a.client_id").alias("a"), F.col("b.client_id").alias("b")).agg(count_rows().alias("shared"))


@query(O.with_ctes("SELECT DISTINCT entity_id FROM people p WHERE EXISTS (SELECT 1 FROM people q WHERE q.entity_id = p.entity_id AND q.client_id <> p.client_id)", "people"))
def semi_multi_silo(spark, d):
    many = people(spark, d).groupBy("entity_id").agg(F.count_distinct("client_id").alias("n")).filter("n > 1")
    return people(spark, d).select("entity_id").join(many, "entity_id", "left_semi").distinct()


@query(O.with_ctes("SELECT DISTINCT entity_id FROM people p WHERE NOT EXISTS (SELECT 1 FROM people q WHERE q.entity_id = p.entity_id AND q.client_id <> p.client_id)", "people"))
def anti_single_silo(spark, d):
    many = people(spark, d).groupBy("entity_id").agg(F.count_distinct("client_id").alias("n")).filter("n > 1")
    return people(spark, d).select("entity_id").join(many, "entity_id", "left_anti").distinct()


@query(O.with_ctes("SELECT entity_id FROM people WHERE client_id = 0 INTERSECT SELECT entity_id FROM people WHERE client_id = 1", "people"))
def intersect_silos(spark, d):
    p = people(spark, d)
    return p.filter("client_id = 0").select("entity_id").intersect(p.filter("client_id = 1").select("entity_id"))


@query(O.with_ctes("SELECT entity_id FROM people WHERE client_id = 0 EXCEPT ALL SELECT entity_id FROM people WHERE client_id = 1", "people"))
def except_silos(spark, d):
    p = people(spark, d)
    return p.filter("client_id = 0").select("entity_id").exceptAll(p.filter("client_id = 1").select("entity_id"))


@query("SELECT day, sum(fresh) OVER (ORDER BY day)::BIGINT AS seen FROM (SELECT day, sum(f) AS fresh FROM (SELECT ts::DATE::VARCHAR AS day, (row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) = 1)::INT AS f FROM events) GROUP BY 1)")
def running_distinct(spark, d):
    """Visitors seen so far, by day: first appearances are counted once, then summed along the days."""
    first = events(spark, d).groupBy("user_id").agg(F.min("ts").alias("ts"))
    days = events(spark, d).select(F.to_date("ts").cast("string").alias("day")).distinct()
    fresh = first.groupBy(F.to_date("ts").cast("string").alias("day")).agg(count_rows().alias("fresh"))
    by_day = days.join(fresh, "day", "left")
    return by_day.select("day", F.sum(F.coalesce("fresh", F.lit(0))).over(Window.orderBy("day")).alias("seen"))


@query("WITH curve AS (SELECT *, round(abs(n / avg(n) OVER (PARTITION BY line) - 1), 9) AS e FROM (SELECT l_linenumber::INT AS line, l_quantity::DOUBLE AS p, count(*) AS n FROM lineitem GROUP BY ALL)) SELECT line, min(p) AS low, max(p) AS high, count(*) AS points FROM (SELECT line, p, i - row_number() OVER (PARTITION BY line ORDER BY p) AS island FROM (SELECT line, p, e, row_number() OVER (PARTITION BY line ORDER BY p) AS i FROM curve) WHERE e <= 0.05) GROUP BY line, island")
def optimal_window(spark, d):
    """Stretches of the quantity along which a line number's lines are as many as on average, within a twentieth."""
    counted = load_table(spark, d, "lineitem").groupBy(F.col("l_linenumber").cast("int").alias("line"), F.col("l_quantity").cast("double").alias("p")).agg(count_rows().alias("n"))
    error = F.round(F.abs(F.col("n") / F.avg("n").over(Window.partitionBy("line")) - 1), 9)
    return windows_of_good(counted.select("line", "p", error.alias("error")), 0.05, ["line"])


def windows_of_good(curve: DataFrame, tolerance: float, keys: list[str] | None = None) -> DataFrame:
    """Stretches of a parameter along which the error stays within a tolerance (gaps and islands), by ``keys``."""
    keys = keys or []
    w = Window.partitionBy(*keys).orderBy("p") if keys else Window.orderBy("p")  # a row a value of the parameter
    good = curve.withColumn("i", F.row_number().over(w)).filter(F.col("error") <= tolerance).withColumn("island", F.col("i") - F.row_number().over(w))
    return good.groupBy(*keys, "island").agg(F.min("p").alias("low"), F.max("p").alias("high"), count_rows().alias("points")).drop("island")


@query("SELECT event_id % 10 AS silo, ts::DATE::VARCHAR AS day, count(DISTINCT user_id) AS visitors FROM events GROUP BY ALL")
def visitors_daily(spark, d):
    return events(spark, d).groupBy((F.col("event_id") % 10).alias("silo"), F.to_date("ts").cast("string").alias("day")).agg(F.count_distinct("user_id").alias("visitors"))


@query("SELECT user_id, count(*) AS sessions FROM (SELECT user_id, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) WHERE gap IS NULL OR gap >= INTERVAL 30 MINUTE GROUP BY 1")
def visitors_session(spark, d):
    sessions = events(spark, d).groupBy("user_id", F.session_window("ts", "30 minutes")).agg(count_rows().alias("n"))
    return sessions.groupBy("user_id").agg(count_rows().alias("sessions"))


@query("SELECT page_id % 10 AS silo, count(DISTINCT regexp_extract(url, '://([^/?#]*)', 1)) AS hosts FROM pages GROUP BY 1")
def hosts_distinct(spark, d):
    return load_table(spark, d, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")).groupBy((F.col("page_id") % 10).alias("silo")).agg(F.count_distinct("host").alias("hosts"))


@query("SELECT count(*) AS n, count(DISTINCT text) AS texts, count(DISTINCT source) AS silos FROM documents")
def documents_exact(spark, d):
    t = load_table(spark, d, "documents")
    return t.agg(count_rows().alias("n"), F.count_distinct(F.sha2("text", 256)).alias("texts"), F.count_distinct("source").alias("silos"))


def spoilt_components(spark, d, radius: int = 45) -> DataFrame:
    """entity_id, component of every corrupted record: linkage by components of filters within ``radius`` bits."""
    e = stored(spoilt_encoded(spark, d).select("entity_id", "record_id", E.pack_bits(F.col("positions"), ENC.length).alias("words")), "encoded")  # read three times
    found = connected_components(near_pairs(e, radius, ENC.length).select("a", "b"))
    nodes = e.groupBy("words").agg(F.min("record_id").alias("node"))
    return e.join(nodes, "words").join(found, "node", "left").select("entity_id", F.coalesce("component", "node").alias("component"))


def cluster_quality(labelled: DataFrame, truth: str, label: str) -> DataFrame:
    """Pair precision, recall and F1, and purity of a clustering against the truth, from the table of both labels."""
    cells = labelled.groupBy(truth, label).agg(count_rows().alias("n"))

    def pairs(by: DataFrame, name: str) -> DataFrame:
        return by.agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).alias(name))

    by_label = cells.groupBy(label).agg(F.sum("n").alias("n"), F.max("n").alias("most"))
    totals = pairs(cells, "both").crossJoin(pairs(by_label, "found")).crossJoin(pairs(cells.groupBy(truth).agg(F.sum("n").alias("n")), "wanted"))
    totals = totals.crossJoin(by_label.agg(count_rows().alias("clusters"), (F.sum("most") / F.sum("n")).alias("purity")))
    precision, recall = F.col("both") / F.greatest("found", F.lit(1.0)), F.col("both") / F.greatest("wanted", F.lit(1.0))
    scored = totals.select("clusters", "purity", precision.alias("precision"), recall.alias("recall"))
    f1 = 2 * F.col("precision") * F.col("recall") / F.greatest(F.col("precision") + F.col("recall"), F.lit(1e-12))
    return scored.select("clusters", *[F.round(c, 6).alias(c) for c in ("purity", "precision", "recall")], F.round(f1, 6).alias("f1"))


@query()
def component_quality(spark, d):
    """How well components of corrupted filters find the people: pair precision, recall and purity over all records."""
    return cluster_quality(spoilt_components(spark, d), "entity_id", "component")


@query("SELECT a.p_partkey AS a, count(*) AS near FROM part a JOIN part b ON b.p_retailprice BETWEEN a.p_retailprice - 1 AND a.p_retailprice + 1 AND a.p_partkey <> b.p_partkey GROUP BY 1")
def range_join_prices(spark, d):
    """Parts within 1 of each other's price: an equi-join on price buckets of that width, then the exact test."""
    p = load_table(spark, d, "part").select("p_partkey", "p_retailprice").withColumn("bucket", F.floor("p_retailprice"))
    probe = p.select(F.col("p_partkey").alias("a"), F.col("p_retailprice").alias("price"), F.explode(F.array(F.col("bucket") - 1, F.col("bucket"), F.col("bucket") + 1)).alias("bucket"))
    hits = probe.join(p, "bucket").filter((F.col("p_retailprice") >= F.col("price") - 1) & (F.col("p_retailprice") <= F.col("price") + 1) & (F.col("a") != F.col("p_partkey")))
    return hits.groupBy("a").agg(count_rows().alias("near"))


@query("SELECT e.event_id, max(p.event_id) AS last_purchase FROM events e ASOF JOIN (SELECT user_id, ts, event_id FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts GROUP BY 1")
def asof_purchase(spark, d):
    """Each event with its user's latest purchase so far: one window over the log, no join."""
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return events(spark, d).withColumn("ts", F.unix_micros("ts")).select("event_id", last.alias("last_purchase")).filter("last_purchase IS NOT NULL")


@query("SELECT coalesce(a.day, b.day) AS day, a.n AS views, b.n AS buys FROM (SELECT ts::DATE::VARCHAR AS day, count(*) AS n FROM events WHERE event_type = 'view' GROUP BY 1) a FULL JOIN (SELECT ts::DATE::VARCHAR AS day, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) b ON a.day = b.day")
def outer_join_days(spark, d):
    e = events(spark, d).withColumn("day", F.to_date("ts").cast("string"))
    a, b = (e.filter(F.col("event_type") == t).groupBy("day").agg(count_rows().alias(n)) for t, n in (("view", "views"), ("purchase", "buys")))
    return a.join(b, "day", "full_outer").select("day", "views", "buys")



@query("SELECT event_type, count(*) AS n, count(DISTINCT props) AS props FROM events GROUP BY 1")
def events_props(spark, d):
    return events(spark, d).groupBy("event_type").agg(count_rows().alias("n"), F.count_distinct("props").alias("props"))


@query(O.with_ctes("SELECT client_id, count(*) FILTER (gender = 'f') AS f, count(*) FILTER (gender = 'm') AS m FROM (SELECT DISTINCT client_id, entity_id, gender FROM people) GROUP BY 1", "people"))
def gender_pivot(spark, d):
    p = people(spark, d).select("client_id", "entity_id", "gender").distinct()
    return p.groupBy("client_id").pivot("gender", ["f", "m"]).agg(count_rows()).na.fill(0)


@query("SELECT count(DISTINCT o_custkey) AS customers FROM orders")
def bitmap_distinct(spark, d):
    """An exact and mergeable distinct count of dense ids: one bitmap a bucket, joined by OR."""
    ids = load_table(spark, d, "orders").select(F.bitmap_bucket_number("o_custkey").alias("bucket"), F.bitmap_bit_position("o_custkey").alias("bit"))
    maps = ids.groupBy("bucket").agg(F.bitmap_construct_agg("bit").alias("map"))
    return maps.agg(F.sum(F.bitmap_count("map")).alias("customers"))


@query("SELECT p_name AS name, count(DISTINCT p_partkey % 10) AS silos FROM part GROUP BY 1")
def catalogue_names(spark, d):
    return load_table(spark, d, "part").groupBy(F.col("p_name").alias("name")).agg(F.count_distinct(F.col("p_partkey") % 10).alias("silos"))


@query("SELECT role AS silo, count(*) AS n, count(DISTINCT text) AS texts FROM conversations GROUP BY 1")
def text_silos(spark, d):
    return load_table(spark, d, "conversations").groupBy(F.col("role").alias("silo")).agg(count_rows().alias("n"), F.count_distinct("text").alias("texts"))


@query(O.with_ctes("SELECT edit, count(*) AS n, sum(levenshtein(p.surname, s.surname) + levenshtein(p.given, s.given) + levenshtein(p.postcode, s.postcode))::BIGINT AS edits FROM people p JOIN spoilt s USING (record_id) WHERE edit IS NOT NULL GROUP BY 1", "spoilt"))
def edit_distances(spark, d):
    """Letters that each kind of corruption changes in a record."""
    r = people(spark, d)
    before = r.select("record_id", *[F.col(c).alias(f"{c}_was") for c in ("surname", "given", "postcode")])
    both = corrupt(r).filter("edit IS NOT NULL").join(before, "record_id")
    apart = sum((F.levenshtein(F.col(c), F.col(f"{c}_was")) for c in ("surname", "given", "postcode")), F.lit(0))
    return both.groupBy("edit").agg(count_rows().alias("n"), F.sum(apart).alias("edits"))


@query(O.with_ctes("SELECT count(DISTINCT surname) AS surnames, (SELECT count(DISTINCT surname) FROM spoilt) AS spoilt FROM people", "spoilt"))
def surname_spellings(spark, d):
    r = people(spark, d)
    return r.agg(F.count_distinct("surname").alias("surnames")).crossJoin(corrupt(r).agg(F.count_distinct("surname").alias("spoilt")))


@query()
def surname_sounds(spark, d):
    """Surnames that sound alike: a phonetic key as another blocking attribute, its groups and their sizes."""
    sounds = people(spark, d).select("surname").distinct().groupBy(F.soundex("surname").alias("sound")).agg(count_rows().alias("n"))
    return sounds.agg(count_rows().alias("sounds"), F.sum("n").alias("surnames"), F.max("n").alias("largest"))


@query("SELECT event_type AS item, count(*) AS count FROM events GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 3")
def top_event_types(spark, d):
    """The three most frequent event types by the approximate top-k sketch, exact while it tracks all items."""
    return events(spark, d).agg(F.expr("approx_top_k(event_type, 3, 1000)").alias("top")).select(F.inline("top"))


@query()
def bloom_fast_fill(spark, d):
    """Share of set bits with two 64-bit hashes a token instead of md5: the same fill at a fraction of the work."""
    e = E.bloom_encode(people(spark, d), ENC, fast=True)
    return e.groupBy("client_id").agg(count_rows().alias("n"), F.round(F.avg(F.size("positions")) / ENC.length, 6).alias("fill"))
