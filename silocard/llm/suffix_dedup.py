"""Removal of repeated byte strings by merging Burrows-Wheeler transforms.

Every byte covered by a string of ``length`` bytes that also starts somewhere
else in the corpus goes. Texts are UTF-8 bytes and no string crosses texts. The
same machinery over words instead of bytes finds passages of ``PASSAGE`` words that
occur again; they are reported beside and remove nothing.

1. *Anchors.* A string's anchor is the ``gram``-unit substring with the least hash
   in it, the leftmost of equals. Equal strings have equal anchors at equal
   places, so strings need comparing only under one anchor. The starts that share
   an anchor are a run; a run's *region* is all units its strings cover. An anchor
   that occurs once repeats nowhere. Of regions with the same anchor and hash one
   stands for all, with their number, so a group of copies moves one of its texts.
2. *Transforms.* The letters of a region are the ``length / letters``-unit blocks at
   every place, read as as many interleaved texts, so that a string is ``letters``
   letters. The regions that meet are cut into shards; each shard's transform is
   built by itself, and the shards are merged by refining their interleave: round h
   sorts the interleave of round h-1 stably by the letters that precede its
   suffixes, which orders all suffixes by h letters, and marks where neighbours'
   h-letter prefixes differ. After ``letters`` rounds an interval without a mark is a
   set of suffixes with a common prefix of ``length`` units: a repeated interval if its
   members stand for two places. No suffix is sorted again. Keys are merged some at a time, so
   that a merge has fewer than 65,536 letters and its sorts are radix sorts; a key
   with more is merged all the same.
3. *Removal.* Repeated starts return to all texts that hold their region, as ranges.

An anchor with more than ``hot`` distinct regions is not gathered in one task: its
regions are cut into bands of ``band`` starts, and a band is an anchor of its own, told
by its distance from the first one and the units that all its strings hold, which
equal strings share. What is equal in many regions is one band then, and a band that
is still crowded is cut into single strings. Where rows meet by anchor or region, keys
that hold a large share of all rows are salted (:mod:`silocard.plans.skew`).

Defined cases: null text is empty; a text shorter than ``length`` keeps all; a
repeated row repeats all its strings; overlaps within a text count; an empty
table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from silocard.llm.shingles import WHITE, Powers, Shingler, byte_values, byte_views, mixed
from silocard.plans.materialize import forget, release, stored
from silocard.plans.skew import heavy_from, met

LENGTH, GRAM, LETTERS = 400, 100, 4
#: A passage of over 50 words: words in it, in its anchor, and letters it is cut into.
PASSAGE, PASSAGE_GRAM, PASSAGE_LETTERS = 51, 12, 3
HOT, BAND, SHARD, BATCH = 2000, 50, 16_000, 60_000
_PLACE = np.uint64((1 << 28) - 1)


def units_of(data: np.ndarray, words: Shingler | None) -> np.ndarray:
    """What strings are made of: a text's bytes, or a number for each of its words."""
    return data if words is None else words.words(data)


class Hashes:
    """64-bit hashes of all substrings of given lengths, of bytes or of numbered words."""

    def __init__(self) -> None:
        self.values, self.powers = byte_values(folded=False), Powers()

    def sums(self, units: np.ndarray) -> np.ndarray:
        return self.powers.prefix(units, self.values) if units.dtype == np.uint8 else self.powers.prefix(units)

    def of(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mixed(self.powers.between(sums, start, end) + (end - start).astype(np.uint64))

    def every(self, sums: np.ndarray, size: int) -> np.ndarray:
        n = len(sums) - size
        return mixed((sums[size:] - sums[:n]) * self.powers.down[:n] + np.uint64(size))


def window_minimum(values: np.ndarray, width: int) -> np.ndarray:
    """Least value of every window of ``width``, in log2(width) passes."""
    span, low = 1, values
    while span * 2 <= width:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    n = len(values) - width + 1
    return np.minimum(low[:n], low[width - span : width - span + n])


def anchors_of(hashes: Hashes, units: np.ndarray, length: int, gram: int):
    """Per run of strings: anchor hash, region hash, first and last start, place of the anchor."""
    sums = hashes.sums(units)
    own = hashes.every(sums, gram)
    ranked = (own & ~_PLACE) | np.arange(len(own), dtype=np.uint64)
    place = (window_minimum(ranked, length - gram + 1) & _PLACE).astype(np.int64)
    turn = np.flatnonzero(place[1:] != place[:-1])
    low, high = np.concatenate(([0], turn + 1)), np.concatenate((turn, [len(place) - 1]))
    at = place[low]
    region = mixed(hashes.of(sums, low, high + length) + (at - low).astype(np.uint64))
    return own[at], region, low, high, at


def anchor_table(docs: DataFrame, length: int, gram: int, by_words: bool) -> DataFrame:
    """fp, region, doc_id, text_hash, low, high, at: one row a run."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, words = Hashes(), Shingler(1, WHITE) if by_words else None
        for batch in batches:
            rows, held, size = [], [], 0
            views = byte_views(batch.column(1))
            for i, data in enumerate(views):
                units = units_of(data, words)
                if len(units) >= length:
                    found = anchors_of(hashes, units, length, gram)
                    held.append(found)
                    rows.append(np.full(len(found[0]), i))
                    size += len(found[0])
                if held and (size > 100_000 or i == len(views) - 1):
                    fp, region, low, high, at = (np.concatenate(c) for c in zip(*held))
                    where = pa.array(np.concatenate(rows))
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(fp.view(np.int64)), pa.array(region.view(np.int64)), batch.column(0).take(where), batch.column(2).take(where),
                         *(pa.array(x.astype(np.int32)) for x in (low, high, at))], ["fp", "region", "doc_id", "text_hash", "low", "high", "at"])
                    rows, held, size = [], [], 0

    return docs.select("doc_id", "text", "text_hash").mapInArrow(run, f"fp long, region long, doc_id {kind}, text_hash long, low int, high int, at int")


def narrow(x: np.ndarray) -> np.ndarray:
    """The same numbers in 16 bits if they fit: a stable sort of these is a radix sort."""
    return x.astype(np.uint16 if x.max(initial=0) < 1 << 16 else np.int64)


class Transform:
    """The transform of one shard: its suffixes in order of their first letters, and the letter before each."""

    def __init__(self, names: np.ndarray, place: np.ndarray, size: np.ndarray, step: int, letters: int) -> None:
        n = len(names)
        order = np.arange(n)
        for far in range((letters - 1) * step, -1, -step):
            key = np.zeros(n, names.dtype)
            key[: max(0, n - far)] = np.where(place[: max(0, n - far)] + far < size[: max(0, n - far)], names[far:], 0)
            order = order[np.argsort(key[order], kind="stable")]
        self.order = order
        self.letters = np.where(place[order] >= step, names[np.maximum(order - step, 0)], 0).astype(names.dtype)


def merged_classes(shards: list[Transform], letters: int) -> list[np.ndarray]:
    """Merge transforms; for each shard, the class of every suffix (in the shard's text order) by its first ``letters`` letters."""
    sizes = [len(s.order) for s in shards]
    source, held = narrow(np.repeat(np.arange(len(shards)), sizes)), np.concatenate([s.letters for s in shards])
    block = np.zeros(len(source), np.int64)
    mark = np.zeros(len(source), bool)
    for _ in range(letters):
        preceding = np.empty_like(held)
        preceding[np.argsort(source, kind="stable")] = held  # a shard's letters in its own order, wherever they lie now
        order = np.argsort(preceding, kind="stable")
        symbol, before = preceding[order], block[order]
        mark[1:] = (symbol[1:] != symbol[:-1]) | (before[1:] != before[:-1])
        source, block = source[order], np.cumsum(mark)
    where, out, a = np.argsort(source, kind="stable"), [], 0
    for shard, n in zip(shards, sizes):
        own = np.empty(n, np.int64)
        own[shard.order] = block[where[a : a + n]]
        out.append(own)
        a += n
    return out


def repeated_starts(hashes: Hashes, regions: list[np.ndarray], length: int, letters: int, shard: int = SHARD, copies: list[int] | None = None) -> list[np.ndarray]:
    """For each region, which of its strings of ``length`` units also start elsewhere in these regions, or in a copy of it."""
    step = length // letters
    sizes = np.array([len(r) for r in regions])
    first = np.concatenate(([0], np.cumsum(sizes + 1)))
    data = np.zeros(int(first[-1]), regions[0].dtype)
    for a, r in zip(first.tolist(), regions):
        data[a : a + len(r)] = r
    place = np.arange(len(data)) - np.repeat(first[:-1], sizes + 1)
    size = np.repeat(sizes, sizes + 1)
    sums = hashes.sums(data)
    starts = np.flatnonzero(place + step <= size)
    names = np.zeros(len(data), np.int64)
    names[starts] = np.unique(hashes.of(sums, starts, starts + step), return_inverse=True)[1] + 1
    names = narrow(names)
    cuts, at = [0], 0
    for i, n in enumerate(sizes.tolist()):
        at += n + 1
        if at >= shard or i == len(sizes) - 1:
            cuts.append(int(first[i + 1]))
            at = 0
    transforms = [Transform(names[a:b], place[a:b], size[a:b], step, letters) for a, b in zip(cuts, cuts[1:])]
    classes = np.concatenate(merged_classes(transforms, letters))
    whole = place + length <= size
    held = None if copies is None else np.repeat(np.array(copies, np.float64), sizes + 1)[whole]
    count = np.bincount(classes[whole], held, minlength=int(classes.max(initial=0)) + 1)
    again = whole & (count[classes] > 1)
    return [again[a : a + n - length + 1] for a, n in zip(first.tolist(), sizes.tolist())]


def ranges(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last index of each run of true values."""
    edge = np.diff(np.concatenate(([0], flags.astype(np.int8), [0])))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1


def flattened(column: pa.Array) -> tuple[list[int], list[np.ndarray]]:
    """Where each row's list begins and ends, and the fields of all rows' structs."""
    offsets, inner = column.offsets.to_numpy(), column.values
    return offsets.tolist(), [inner.field(i).to_numpy(zero_copy_only=False) for i in range(inner.type.num_fields)]


def with_runs(docs: DataFrame, runs: DataFrame, columns: list[str]) -> DataFrame:
    """text and its ``runs``, a list of structs of ``columns``, of every text that ``runs`` names."""
    lists = runs.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct(*columns)).alias("runs"))
    return docs.alias("d").join(lists.alias("w"), F.expr("d.doc_id <=> w.doc_id AND d.text_hash = w.text_hash")).select("d.doc_id", "d.text_hash", "text", "runs")


def regions_of(docs: DataFrame, wanted: DataFrame, length: int, by_words: bool) -> DataFrame:
    """fp, region, copies, units of the regions in ``wanted``."""
    rows = with_runs(docs, wanted, ["fp", "region", "copies", "low", "high"]).select("text", "runs")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, kinds = Shingler(1, WHITE) if by_words else None, (pa.int64(), pa.int64(), pa.int64(), pa.binary())
        for batch in batches:
            cuts, fields = flattened(batch.column(1))
            for i, data in enumerate(byte_views(batch.column(0))):
                units = units_of(data, words)
                fp, region, copies, low, high = (f[cuts[i] : cuts[i + 1]] for f in fields)
                pieces = [units[a : b + length].tobytes() for a, b in zip(low.tolist(), high.tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip((fp, region, copies, pieces), kinds)], ["fp", "region", "copies", "units"])

    return rows.mapInArrow(cut, "fp long, region long, copies long, units binary")


def banded(docs: DataFrame, crowded: DataFrame, length: int, band: int, by_words: bool) -> DataFrame:
    """The regions in ``crowded`` cut into bands, as runs under anchors of their own; ``of_fp``, ``of_region`` and ``origin`` say whence."""
    kind = dict(docs.dtypes)["doc_id"]
    rows = with_runs(docs, crowded, ["fp", "region", "copies", "low", "high", "at"])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, words = Hashes(), Shingler(1, WHITE) if by_words else None
        for batch in batches:
            cuts, fields = flattened(batch.column(3))
            for i, data in enumerate(byte_views(batch.column(2))):
                units = units_of(data, words)
                sums = hashes.sums(units)
                fp, region, copies, low, high, at = (f[cuts[i] : cuts[i + 1]] for f in fields)
                first, last = (at - high) // band, (at - low) // band
                run = np.repeat(np.arange(len(fp)), last - first + 1)
                nth = np.arange(len(run)) - np.repeat(np.cumsum(last - first + 1) - (last - first + 1), last - first + 1) + first[run]
                top = at[run].astype(np.int64) - nth * band  # the last start of the band; the first is band - 1 before
                begin, end = np.maximum(low[run], top - band + 1), np.minimum(high[run], top)
                core = hashes.of(sums, top, top - band + 1 + length)
                key = mixed(core + (nth + 1).astype(np.uint64) + fp[run].view(np.uint64))
                own = mixed(hashes.of(sums, begin, end + length) + (top - begin).astype(np.uint64) + key)
                where = pa.array(np.full(len(run), i))
                numbers = (key.view(np.int64), own.view(np.int64), copies[run], fp[run], region[run])
                places = (begin, end, top, low[run])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(where), batch.column(1).take(where), *(pa.array(x) for x in numbers), *(pa.array(x.astype(np.int32)) for x in places)],
                    ["doc_id", "text_hash", "fp", "region", "copies", "of_fp", "of_region", "low", "high", "at", "origin"])

    return rows.mapInArrow(cut, f"doc_id {kind}, text_hash long, fp long, region long, copies long, of_fp long, of_region long, low int, high int, at int, origin int")


def compared(regions: DataFrame, length: int, letters: int, by_words: bool, batch_units: int = BATCH) -> DataFrame:
    """fp, region, first, last: ranges of repeated starts in regions that meet by anchor, counted from the region's first."""
    kind = np.uint64 if by_words else np.uint8

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        held, size, last = [], 0, None

        def merge() -> pa.RecordBatch:
            flags = repeated_starts(hashes, [np.frombuffer(h[-1], kind) for h in held], length, letters, copies=[h[2] for h in held])
            out = [(fp, region, int(a), int(b)) for (fp, region, *_), f in zip(held, flags) for a, b in zip(*ranges(f))]
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
            return pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], t) for i, t in enumerate(kinds)], ["fp", "region", "first", "last"])

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if size >= batch_units and row[0] != last:  # only between anchors
                    yield merge()
                    held, size = [], 0
                held.append(row)
                size += len(row[-1]) // np.dtype(kind).itemsize
                last = row[0]
        if held:
            yield merge()

    dealt = regions.repartition("fp").sortWithinPartitions("fp", "region")
    return dealt.mapInArrow(run, "fp long, region long, first int, last int")


def settled(docs: DataFrame, runs: DataFrame, length: int, letters: int, hot: int, bands: list[int], by_words: bool) -> DataFrame:
    """``runs(fp, region, copies, low, high, at, doc_id, text_hash, ..)`` with first, last: the ranges of repeated starts in each; ``runs`` is deleted."""
    spark = docs.sparkSession
    many = heavy_from(runs.count())
    counts = stored(runs.groupBy("fp").agg(F.sum("copies").alias("n"), F.count(F.lit(1)).alias("rows")).filter("n > 1"), "counts")
    heavy = counts.filter(F.col("rows") > many).select("fp")
    repeated = stored(met(runs, counts.select("fp"), ["fp"], heavy, "left_semi"), "repeated-anchors")
    forget(runs)
    release(spark)
    one = F.min(F.struct("doc_id", "text_hash", "low", "high", "at"))
    regions = stored(repeated.groupBy("fp", "region").agg(F.sum("copies").alias("copies"), F.count(F.lit(1)).alias("rows"), one.alias("r")).select("fp", "region", "copies", "rows", "r.*"), "regions")
    crowds = stored(regions.groupBy("fp").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > hot).select("fp"), "crowds")
    crowded = bool(bands) and not crowds.isEmpty()
    calm = met(regions, crowds, ["fp"], heavy, "left_anti") if crowded else regions
    parts = stored(compared(regions_of(docs, calm, length, by_words), length, letters, by_words), "repeated-parts")
    spent = [counts, repeated, regions, crowds, parts]
    release(spark)
    if crowded:
        cut = stored(banded(docs, met(regions, crowds, ["fp"], heavy, "left_semi"), length, bands[0], by_words), "bands")
        inner = settled(docs, cut, length, letters, hot, bands[1:], by_words)
        spent.append(inner)
        parts = parts.union(inner.select(F.col("of_fp").alias("fp"), F.col("of_region").alias("region"), (F.col("first") - F.col("origin")).alias("first"), (F.col("last") - F.col("origin")).alias("last")))
    copied = regions.filter(F.col("rows") > many).select("fp", "region")
    found = met(repeated, parts, ["fp", "region"], copied, "inner")
    moved = {"first": F.col("low") + F.col("first"), "last": F.col("low") + F.col("last")}
    out = stored(found.drop("fp", "region", "high", "at").withColumns(moved).drop("low"), "repeated-starts")
    for table in spent:
        forget(table)
    release(spark)
    return out


def repeated_ranges(docs: DataFrame, length: int, gram: int, letters: int, hot: int, band: int, by_words: bool = False) -> DataFrame:
    """doc_id, text_hash, first, last: ranges of starts of strings that also start elsewhere; ``docs(doc_id, text, text_hash)``."""
    if length % letters or gram > length:
        raise ValueError("length must be a multiple of letters and no less than gram")
    anchors = stored(anchor_table(docs, length, gram, by_words).withColumn("copies", F.lit(1).cast("long")), "anchors")
    return settled(docs, anchors, length, letters, hot, [band, 1], by_words).select("doc_id", "text_hash", "first", "last")


def removed(docs: DataFrame, found: DataFrame, length: int, passage: int) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages, n_passage_words from ``found(doc_id, text_hash, in_words, first, last)``."""
    kind = dict(docs.dtypes)["doc_id"]
    lists = found.groupBy("doc_id", "text_hash").agg(F.collect_list(F.struct("in_words", "first", "last")).alias("runs"))
    rows = docs.alias("d").join(lists.alias("w"), F.expr("d.doc_id <=> w.doc_id AND d.text_hash = w.text_hash"), "left")
    rows = rows.select("d.doc_id", "text", F.coalesce("runs", F.array().cast("array<struct<in_words:boolean,first:int,last:int>>")).alias("runs"))

    def covered(size: int, first: np.ndarray, last: np.ndarray, width: int) -> np.ndarray:
        if not len(first):
            return np.zeros(size, bool)
        cover = np.bincount(first, minlength=size + 1) - np.bincount(last + width, minlength=size + 1)
        return np.cumsum(cover)[:-1] > 0

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, (cuts, (in_words, first, last)) = [], flattened(batch.column(2))
            for i, data in enumerate(byte_views(batch.column(1))):
                own = slice(cuts[i], cuts[i + 1])
                words, a, b = in_words[own], first[own], last[own]
                gone = covered(len(data), a[~words], b[~words], length)
                again = covered(int(b[words].max(initial=0)) + passage, a[words], b[words], passage)
                n_removed = int(gone.sum())
                kept = hashlib.sha256(data[~gone].tobytes() if n_removed else data).hexdigest()
                out.append((len(data), n_removed, len(ranges(gone)[0]) if n_removed else 0, kept, len(ranges(again)[0]), int(again.sum())))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64())
            columns = [pa.array([o[i] for o in out], t) for i, t in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "n_passage_words"])

    return rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passages long, n_passage_words long")


def suffix_dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, letters: int = LETTERS, hot: int = HOT, band: int = BAND, passage: int = PASSAGE) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages, n_passage_words for every row of ``docs``.

    Only strings of ``length`` bytes are removed. ``n_passages`` counts the runs of
    words covered by strings of ``passage`` words (A-Z folded, any white space
    between) that start anywhere else too, and ``n_passage_words`` their words.
    """
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("text_hash", F.xxhash64("text"))
    by_bytes = repeated_ranges(docs, length, gram, letters, hot, band)
    by_words = repeated_ranges(docs, passage, min(PASSAGE_GRAM, passage), PASSAGE_LETTERS, hot, max(1, band * passage // length), by_words=True)
    found = by_bytes.withColumn("in_words", F.lit(False)).unionByName(by_words.withColumn("in_words", F.lit(True)))
    return removed(docs, found, length, passage)
