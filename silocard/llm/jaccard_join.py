"""Exact Jaccard join of documents by parity sketches, and its connected components.

A document is its set of distinct ``k``-word shingles. Sizes fall into bands; in a
band every shingle is dealt to one of P parts by its hash, and a part's parity is
the XOR of its shingles' 64-bit hashes. A shingle that only one of two sets has
changes one part, so the number of parts that differ is at most the symmetric
difference, which the Jaccard threshold bounds by D. With more than D parts that
hold anything, some such part agrees (pigeonhole); the join is on (band, part,
parity). A document near a band's end is entered in the next band too, so every
pair within the size bound meets.

Parts that are empty, or hold nothing but very common shingles, would agree
between unrelated documents. They are left out of the join wherever the others
still number more than D, which keeps the pigeonhole argument; which shingles are
common is only a hint from a sample and cannot change the result.

In a bucket of equal keys every document is paired with three pivots (the least,
the largest, the least by hash), not with all. Pairs pass a size test, then a 512-bit parity sketch (each shingle toggles
one bit, so the Hamming distance is a lower bound of the symmetric difference),
and are verified on the whole sets. Components follow; where documents of
different components still share a bucket, those outside its largest component
are paired with all others of it that pass the same tests, and verified in a second
round. A bucket of n
copies of much the same text thus costs about n pairs, and no link between
different sets is lost: two documents either were compared, or were in one
component already.

Equal sets are one node, told by 128 bits: a node's number is 64 bits of the set, and
where two sets of one number differ in 64 further bits all nodes are numbered anew.

Defined cases: null and empty texts and texts without words are empty sets, linked
with nothing; a text of fewer than ``k`` words is one shingle; equal sets (copies
included) are one node; rows are told by id and text, so rows that repeat an id with
other texts are documents of their own, and rows that repeat both share a fate; a row
without an id links like any other and stands behind those with one; a component
of rows without ids has none; an empty table gives an empty result; further columns
are ignored by :func:`jaccard_components` and kept by :func:`keep_one`.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silocard.llm.rows import packed, unpacked
from silocard.llm.shingles import WHITE, Shingler, byte_views, mixed
from silocard.operators.components import connected_components
from silocard.plans.materialize import forget, release, stored
from silocard.plans.skew import heavy_from, met

#: Words a shingle and the threshold as a fraction, by default; ratio of a band's ends; spare parts; bits of the sketch.
K, NUM, DEN = 5, 80, 100
RATIO, SPARE, BITS = 1.5, 1.08, 512
#: Of how many documents one is looked at for common shingles, from which count there, and how many are kept.
SAMPLE, COMMON, KEPT = 16, 8, 100_000


def bands(largest: int) -> list[tuple[int, int]]:
    """[low, high) bands that cover sizes 1..largest."""
    out, low = [], 1
    while low <= largest:
        high = max(low + 1, int(low * RATIO))
        out.append((low, high))
        low = high
    return out


class Keys:
    """Join keys of a shingle set."""

    def __init__(self, num: int, den: int, common: np.ndarray) -> None:
        self.num, self.den, self.common, self.edges = num, den, common, [1]

    def band(self, size: int) -> int:
        while self.edges[-1] <= size:
            self.edges.append(max(self.edges[-1] + 1, int(self.edges[-1] * RATIO)))
        return int(np.searchsorted(self.edges, size, "right")) - 1

    def most_apart(self, size: int, other: int) -> int:
        """The largest symmetric difference of linked sets of these sizes."""
        return (size + other) * (self.den - self.num) // (self.den + self.num)

    def __call__(self, hashes: np.ndarray) -> np.ndarray:
        n = len(hashes)
        if n == 0:
            return hashes
        light = np.ones(n, bool)
        if len(self.common):
            at = np.minimum(np.searchsorted(self.common, hashes), len(self.common) - 1)
            light = self.common[at] != hashes
        partner = n * self.den // self.num
        out = []
        for band in range(self.band(n), self.band(partner) + 1):
            top = self.edges[band + 1] - 1
            parts = math.ceil((self.most_apart(top, top) + 1) * SPARE)
            part = ((hashes >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
            starts = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1])))  # sorted hashes have sorted parts
            parity = np.zeros(parts, np.uint64)
            parity[part[starts]] = np.bitwise_xor.reduceat(mixed(hashes), starts)
            good = np.zeros(parts, bool)
            good[part[starts]] = np.add.reduceat(light.astype(np.int64), starts) > 0
            if good.sum() <= self.most_apart(n, min(partner, top)):
                good[:] = True
            places = np.flatnonzero(good).astype(np.uint64)
            out.append(mixed(mixed(parity[good] + places) + np.uint64(band << 32) + places))
        return np.concatenate(out)


def node_of(hashes: np.ndarray, salt: int = 0) -> int:
    """One number for equal sets."""
    if not len(hashes):
        return 0
    total = np.add.reduce(mixed(hashes ^ mixed(np.array([0x5851F42D4C957F2D + salt], np.uint64)))) + np.uint64(len(hashes))
    return int(mixed(np.array([total]))[0].astype(np.int64))


def sketch_of(hashes: np.ndarray) -> bytes:
    count = np.bincount((hashes & np.uint64(BITS - 1)).astype(np.int64), minlength=BITS)
    return np.packbits(count & 1).tobytes()


def common_shingles(docs: DataFrame, k: int) -> list[int]:
    """Hashes of the commonest shingles in a sample of documents; a hint."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(k, WHITE)
        for batch in batches:
            for data in byte_views(batch.column(0)):
                yield pa.RecordBatch.from_arrays([pa.array(shingler.distinct(data).view(np.int64))], ["h"])

    sample = docs.filter(F.pmod(F.xxhash64("doc_id", F.lit("common")), F.lit(SAMPLE)) == 0).select("text")
    counted = sample.mapInArrow(emit, "h long").groupBy("h").count().filter(F.col("count") >= COMMON)
    return [r.h for r in counted.orderBy(F.desc("count"), "h").limit(KEPT).collect()]


def nodes_of(docs: DataFrame, k: int, salt: int = 0) -> DataFrame:
    """doc_id, text_hash, n, node, check for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(k, WHITE)
        for batch in batches:
            sets = [shingler.distinct(d) for d in byte_views(batch.column(1))]
            numbers = [pa.array(x, pa.int64()) for x in ([len(s) for s in sets], [node_of(s, salt) for s in sets], [node_of(s, -1 - salt) for s in sets])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *numbers], ["doc_id", "text_hash", "n", "node", "check"])

    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash"))
    return rows.mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, text_hash long, n long, node long, check long")


def numbered(docs: DataFrame, k: int) -> tuple[DataFrame, int]:
    """The nodes of all rows, and the salt under which no two sets share a number."""
    for salt in range(8):
        nodes = stored(nodes_of(docs, k, salt), "nodes")
        if nodes.groupBy("node").agg(F.min("check").alias("a"), F.max("check").alias("b")).filter("a <> b").isEmpty():
            return nodes, salt
        forget(nodes)
    raise RuntimeError("sets cannot be told apart by their numbers")


def keys_of(docs: DataFrame, k: int, num: int, den: int, common: list[int], salt: int) -> DataFrame:
    """(key, node) rows."""
    shared = docs.sparkSession.sparkContext.broadcast(np.sort(np.array(common, np.int64).view(np.uint64)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, keys = Shingler(k, WHITE), Keys(num, den, shared.value)
        for batch in batches:
            held, nodes, size = [], [], 0
            for data in byte_views(batch.column(0)):
                own = shingler.distinct(data)
                held.append(keys(own))
                nodes.append(np.full(len(held[-1]), node_of(own, salt), np.int64))
                size += len(nodes[-1])
                if size > 200_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(held).view(np.int64)), pa.array(np.concatenate(nodes))], ["key", "node"])
                    held, nodes, size = [], [], 0
            if size:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(held).view(np.int64)), pa.array(np.concatenate(nodes))], ["key", "node"])

    return docs.select("text").mapInArrow(run, "key long, node long")


SKETCH = [f"s{i}" for i in range(BITS // 64)]


def likely(a: str, b: str, num: int, den: int) -> F.Column:
    """Size test and parity-sketch test of two rows with n and the sketch's words, in plain expressions."""
    n = F.col(f"{a}.n") + F.col(f"{b}.n")
    apart = sum((F.bit_count(F.col(f"{a}.{s}").bitwiseXOR(F.col(f"{b}.{s}"))) for s in SKETCH), F.lit(0))
    sizes = F.least(f"{a}.n", f"{b}.n") * den >= F.greatest(f"{a}.n", f"{b}.n") * num
    return sizes & (apart * (den + num) <= n * (den - num))


def verified(pairs: DataFrame, texts: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """Of ``pairs(a, b)`` those whose sets reach the threshold; ``texts(node, n, s0.., text)`` holds each node once."""
    about = texts.select("node", "n", *SKETCH)
    close = pairs.alias("p").join(about.alias("x"), F.expr("p.a = x.node")).join(about.alias("y"), F.expr("p.b = y.node") & likely("x", "y", num, den)).select("a", "b")
    whole = texts.select("node", "text")
    rows = close.join(whole.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a").join(
        whole.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b"
    )

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(k, WHITE)
        for batch in batches:
            keep = []
            for x, y in zip(byte_views(batch.column(2)), byte_views(batch.column(3))):
                p, q = shingler.distinct(x), shingler.distinct(y)
                shared = len(np.intersect1d(p, q, assume_unique=True))
                keep.append(den * shared >= num * (len(p) + len(q) - shared))
            yield batch.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

    return rows.select("a", "b", "ta", "tb").mapInArrow(check, "a long, b long")


def with_sketch(docs: DataFrame, k: int, salt: int) -> DataFrame:
    """node, n, the sketch's words, text of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(k, WHITE)
        for batch in batches:
            sets = [shingler.distinct(d) for d in byte_views(batch.column(0))]
            words = np.frombuffer(b"".join(map(sketch_of, sets)), np.int64).reshape(len(sets), len(SKETCH))
            yield pa.RecordBatch.from_arrays(
                [pa.array([node_of(s, salt) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), *(pa.array(w) for w in words.T.copy()), batch.column(0)],
                ["node", "n", *SKETCH, "text"],
            )

    return docs.select("text").mapInArrow(run, "node long, n long, " + ", ".join(f"{s} long" for s in SKETCH) + ", text string")


def links(docs: DataFrame, nodes: DataFrame, k: int, num: int, den: int, salt: int = 0) -> DataFrame:
    """(node, component) of all nodes that are linked with another."""
    spark = docs.sparkSession
    keys = keys_of(docs, k, num, den, common_shingles(docs, k), salt)
    repeated = stored(keys.groupBy("key").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("key"), "repeated-keys")
    release(spark)  # so that the keys are on disk once at a time
    shared = stored(keys.join(repeated, "key", "left_semi").distinct(), "shared-keys")
    release(spark)
    by_hash = F.min_by("node", F.xxhash64("node")).alias("third")
    buckets = shared.groupBy("key").agg(F.min("node").alias("first"), F.max("node").alias("second"), by_hash).filter("first < second")
    members = stored(shared.join(buckets, "key"), "buckets")
    pivot = F.explode(F.array("first", "second", "third")).alias("pivot")
    star = members.select("node", pivot).filter("node <> pivot").select(F.least("node", "pivot").alias("a"), F.greatest("node", "pivot").alias("b"))
    first = stored(star.distinct(), "pairs")
    first_row = nodes.groupBy("node").agg(F.min(F.struct("doc_id", "text_hash")).alias("r"))
    wanted = members.select("node").distinct().join(first_row, "node").select("r.*")
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash")).alias("d")
    one = rows.join(wanted.alias("w"), F.expr("d.doc_id <=> w.doc_id AND d.text_hash = w.text_hash"), "left_semi")
    texts = stored(with_sketch(one, k, salt).dropDuplicates(["node"]), "texts")
    release(spark)
    edges = stored(verified(first, texts, k, num, den), "links")
    found = connected_components(edges)
    # second round: documents of different components that share a bucket
    named = members.select("key", "node").join(found, "node", "left").select("key", "node", F.coalesce("component", "node").alias("component"))
    named = stored(named, "named")
    sizes = named.groupBy("key", "component").agg(F.count(F.lit(1)).alias("n"))
    main = sizes.groupBy("key").agg(F.max(F.struct("n", "component")).alias("m"), F.count(F.lit(1)).alias("c")).filter("c > 1")
    split = named.join(main.select("key", F.col("m.component").alias("main")), "key").join(texts.select("node", "n", *SKETCH), "node")
    others = split.filter("component <> main")
    pairs = others.alias("x").join(split.alias("y"), F.expr("x.key = y.key AND x.component <> y.component") & likely("x", "y", num, den))
    pairs = pairs.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()
    more = stored(verified(pairs.join(first, ["a", "b"], "left_anti"), texts, k, num, den), "links")
    for table in (repeated, shared, members, first, texts, named):
        forget(table)
    if more.isEmpty():
        return found
    return connected_components(edges.union(more))


def placed(docs: DataFrame, k: int, num: int, den: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Nodes of all rows; doc_id, text_hash, n, component of those with words; and each component's least id and first row."""
    nodes, salt = numbered(docs, k)
    found = links(docs, nodes, k, num, den, salt)
    named = nodes.filter("n > 0").join(found, "node", "left").select("doc_id", "text_hash", "n", F.coalesce("component", "node").alias("component"))
    row = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "text_hash")
    return nodes, named, stored(named.groupBy("component").agg(F.min("doc_id").alias("component_id"), F.min(row).alias("first"), F.count(F.lit(1)).alias("rows")), "least-ids")


def led(named: DataFrame, nodes: DataFrame, least: DataFrame) -> DataFrame:
    """``named`` with its component's least id and first row; rows of very large components are dealt over many tasks."""
    return met(named, least, ["component"], least.filter(F.col("rows") > heavy_from(nodes.count())).select("component"))


def jaccard_components(docs: DataFrame, k: int = K, num: int = NUM, den: int = DEN) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of ``docs``."""
    nodes, named, least = placed(docs, k, num, den)
    linked = led(named, nodes, least).select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    return linked.union(nodes.filter("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id")))


def keep_one(docs: DataFrame, k: int = K, num: int = NUM, den: int = DEN) -> DataFrame:
    """The rows of ``docs`` that stay, the least id of each component, all columns kept."""
    nodes, named, least = placed(docs, k, num, den)
    other = led(named, nodes, least).filter(~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("text_hash") == F.col("first.text_hash"))))
    gone = stored(other.select("doc_id", "text_hash").distinct(), "near-copies")
    forget(nodes), forget(least)
    release(docs.sparkSession)
    rows = packed(docs, doc_id=F.col("doc_id"), text_hash=F.xxhash64("text")).alias("r")
    return unpacked(rows.join(gone.alias("g"), F.expr("r.doc_id <=> g.doc_id AND r.text_hash = g.text_hash"), "left_anti"), docs.columns)


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(ws) < 3 THEN array_to_string(ws, ' ') ELSE array_to_string(ws[i:i + 2], ' ') END AS g
      FROM w, unnest(range(1, greatest(len(ws) - 1, 2))) AS u(i) WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS (SELECT a, b FROM p JOIN n x ON a = x.doc_id JOIN n y ON b = y.doc_id WHERE 100 * i >= 90 * (x.n + y.n - i)),
r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a) c USING (doc_id)
"""
