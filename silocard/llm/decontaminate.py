"""Benchmark decontamination by size-partitioned MinHash containment search.

Both sides are sets of ``k``-word shingles. Documents fall into partitions by set
size, items likewise. Within a pair of partitions the containment threshold t
turns into the Jaccard threshold ``t / (u / q + 1 - t)`` (u: largest document, q:
smallest item), and the signature is tuned to it: with bands of one row, as many
bins as bring the chance to miss a pair at the threshold below ``miss``; what a
fuller bin hides counts. A signature is a one-permutation MinHash, the least hash
in each bin, so a long document costs one pass whatever its number of bins. A
document and an item that share a bin's value are a candidate; candidates are
verified on the whole sets. Items below ``SMALL`` shingles fill too few bins for
that chance: all their shingles are looked up among all of the document's, and
none is missed.

The items are the query side. They are read in blocks of ``block`` items, so what
is sent to the executors has a bound whatever the size of the benchmark; documents
are only scanned, never shuffled.

Words are runs of ASCII letters and digits and of non-ASCII bytes, A-Z folded.

Defined cases: null and empty texts have no shingles and match nothing; a text of
fewer than ``k`` words is one shingle; repeated items and repeated rows are
reported each, under whatever id they have, null too; item ids are of any type; an
empty table on either side gives an empty result; further
columns are ignored by the search and kept by :func:`clean`.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from silocard.llm.shingles import PUNCTUATED, Shingler, byte_views

WORDS, CONTAINMENT, MISS, BLOCK, SMALL = 5, 0.8, 1e-6, 20_000, 16


def bins_for(doc_size: int, item_size: int, threshold: float, miss: float) -> int:
    """Bins with one row a band for documents up to ``doc_size`` and items from ``item_size``."""
    jaccard = min(threshold / (doc_size / item_size + 1 - threshold), 1 - 1e-9)
    bins = max(1, math.ceil(math.log(miss) / math.log1p(-jaccard)))
    need, union = math.ceil(threshold * item_size - 1e-9), doc_size + (1 - threshold) * 2 * item_size
    # a shared shingle shows if it is the least of its bin; each of the ``need`` shared ones may be hidden by others
    while (1 + math.expm1(-union / bins) * bins / union) ** need > miss:
        bins += bins // 16 + 1
    return bins


def signature(hashes: np.ndarray, bins: int) -> np.ndarray:
    """Least hash in each of ``bins`` equal ranges, from sorted hashes: the first of each run."""
    at = (hashes >> np.uint64(32)) * np.uint64(bins) >> np.uint64(32)
    return hashes[np.concatenate(([True], at[1:] != at[:-1]))] if len(hashes) else hashes


class Search:
    """The item side of the search: a set for each item and, when first needed, its signatures."""

    def __init__(self, items: list[np.ndarray], threshold: float, miss: float) -> None:
        self.items, self.threshold, self.miss = items, threshold, miss
        self.classes: dict[int, list[int]] = {}
        for i, item in enumerate(items):
            if len(item) >= SMALL:
                self.classes.setdefault(len(item).bit_length(), []).append(i)
        self.index: dict[tuple[int, int], tuple[int, np.ndarray, np.ndarray]] = {}
        self.small = self.table([(item, i) for i, item in enumerate(items) if 0 < len(item) < SMALL])

    @staticmethod
    def table(held: list[tuple[np.ndarray, int]]) -> tuple[np.ndarray, np.ndarray]:
        """Values in order, and the item of each."""
        values = np.concatenate([np.empty(0, np.uint64), *(s for s, _ in held)])
        owners = np.concatenate([np.empty(0, np.int64), *(np.full(len(s), i) for s, i in held)])
        order = np.argsort(values, kind="stable")
        return values[order], owners[order]

    def part(self, doc_class: int, item_class: int) -> tuple[int, np.ndarray, np.ndarray]:
        key = doc_class, item_class
        if key not in self.index:
            bins = bins_for((1 << doc_class) - 1, 1 << (item_class - 1), self.threshold, self.miss)
            self.index[key] = bins, *self.table([(signature(self.items[i], bins), i) for i in self.classes[item_class]])
        return self.index[key]

    def matches(self, doc: np.ndarray) -> list[tuple[int, int]]:
        """(item, shared shingles) at or above the threshold."""
        found: set[int] = set()
        if not len(doc):
            return []
        doc_class, sides = len(doc).bit_length(), [(doc, *self.small)]
        for item_class in self.classes:
            if (1 << (item_class - 1)) * self.threshold > len(doc):
                continue
            bins, values, owners = self.part(doc_class, item_class)
            sides.append((signature(doc, bins), values, owners))
        for own, values, owners in sides:
            low, high = np.searchsorted(values, own), np.searchsorted(values, own, "right")
            for a, b in zip(low[high > low], high[high > low]):
                found.update(owners[a:b].tolist())
        out = []
        for i in sorted(found):
            item = self.items[i]
            at = np.minimum(np.searchsorted(doc, item), len(doc) - 1)
            shared = int((doc[at] == item).sum())
            if shared >= self.threshold * len(item) - 1e-9:
                out.append((i, shared))
        return out


def item_blocks(benchmark: DataFrame, block: int) -> list[tuple[list, list[bytes]]]:
    """Ids and texts of the items, ``block`` or so at a time."""
    items = benchmark.select("item_id", F.coalesce("text", F.lit("")).alias("text"))
    parts = max(1, math.ceil(items.count() / block))
    for part in range(parts):
        rows = items.filter(F.pmod(F.xxhash64("item_id"), F.lit(parts)) == part).collect()
        if rows:
            yield [r.item_id for r in rows], [r.text.encode() for r in rows]


def _search(texts: list[bytes], k: int, threshold: float, miss: float) -> tuple[Shingler, Search]:
    shingler = Shingler(k, PUNCTUATED)
    return shingler, Search([shingler.distinct(np.frombuffer(t, np.uint8)) for t in texts], threshold, miss)


def contaminated(
    docs: DataFrame, benchmark: DataFrame, k: int = WORDS, threshold: float = CONTAINMENT, miss: float = MISS, block: int = BLOCK
) -> DataFrame:
    """doc_id, item_id, n_shared, n_item, containment: every pair found and verified."""
    ids, items = dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    schema = f"doc_id {ids}, item_id {items}, n_shared long, n_item long, containment double"
    found, item_type = docs.sparkSession.createDataFrame([], schema), to_arrow_type(benchmark.schema["item_id"].dataType)
    for keys, texts in item_blocks(benchmark, block):

        def scan(batches: Iterator[pa.RecordBatch], keys=keys, texts=texts) -> Iterator[pa.RecordBatch]:
            shingler, search = _search(texts, k, threshold, miss)
            for batch in batches:
                rows, hits, shared = [], [], []
                for row, data in enumerate(byte_views(batch.column(1))):
                    for item, n in search.matches(shingler.distinct(data)):
                        rows.append(row), hits.append(item), shared.append(n)
                sizes = [len(search.items[i]) for i in hits]
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).take(pa.array(rows, pa.int64())),
                        pa.array([keys[i] for i in hits], item_type),
                        pa.array(shared, pa.int64()),
                        pa.array(sizes, pa.int64()),
                        pa.array([n / s for n, s in zip(shared, sizes)], pa.float64()),
                    ],
                    ["doc_id", "item_id", "n_shared", "n_item", "containment"],
                )

        found = found.union(docs.select("doc_id", "text").mapInArrow(scan, schema))
    return found


def clean(
    docs: DataFrame, benchmark: DataFrame, k: int = WORDS, threshold: float = CONTAINMENT, miss: float = MISS, block: int = BLOCK
) -> DataFrame:
    """The rows of ``docs`` that hold no item, all columns kept, in one scan a block of items."""
    place = docs.columns.index("text")
    for _, texts in item_blocks(benchmark, block):

        def keep(batches: Iterator[pa.RecordBatch], texts=texts) -> Iterator[pa.RecordBatch]:
            shingler, search = _search(texts, k, threshold, miss)
            for batch in batches:
                mask = [not search.matches(shingler.distinct(data)) for data in byte_views(batch.column(place))]
                yield batch.filter(pa.array(mask, pa.bool_()))

        docs = docs.mapInArrow(keep, docs.schema)
    return docs
