"""Language identification by rank-order profiles and out-of-place distance.

A profile is the ranked list of a language's ``size`` most frequent character
n-grams (n = 1 to 3, within words padded by a space, lower-cased, letters only).
A document's own ranked list, taken from its whole text, is compared with each
profile: every n-gram adds how far its rank lies from its rank there, or the
maximum if it is missing. The nearest profile wins.

Profiles are fitted on at most about ``per_language`` labelled documents of each
language, drawn by a hash of the id; every other step covers all rows.

Defined cases: null text, or one without a letter, gives ``und`` and score 0, as
does everything when no language could be learned; ties of counts fall to the
lower code points, ties of distance to the alphabetically first language; rows
with a null id are never learned from; repeated rows are judged alike; an empty
table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PROFILE_SIZE, PER_LANGUAGE, LANGUAGES, FOLDS = 300, 4000, 10_000, 5
UNKNOWN = "und"


def held_out(doc_id: Column, folds: int = FOLDS) -> Column:
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(folds)) == 0


def letter_table() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def gram_codes(text: str | None, letters: np.ndarray) -> np.ndarray:
    """Packed code points of every 1- to 3-gram of the text, unordered."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    points = np.concatenate(([32], points, [32])).astype(np.int64)
    points[~letters[points]] = 32
    gap = points == 32
    points = points[~(gap & np.concatenate(([False], gap[:-1])))]
    if len(points) < 3:
        return np.empty(0, np.int64)
    inner = points != 32
    pairs = points[:-1] << 21 | points[1:]
    triples = (points[:-2] << 42 | points[1:-1] << 21 | points[2:])[inner[1:-1]]
    return np.concatenate((points[inner], pairs, triples))


def counted(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    codes = np.sort(codes)
    starts = np.flatnonzero(np.concatenate(([True], codes[1:] != codes[:-1]))) if len(codes) else np.empty(0, np.int64)
    return codes[starts], np.diff(np.concatenate((starts, [len(codes)])))


def ranked(text: str | None, letters: np.ndarray, size: int) -> np.ndarray:
    codes, counts = counted(gram_codes(text, letters))
    return codes[np.argsort(-counts, kind="stable")[:size]]


def fit_profiles(docs: DataFrame, size: int = PROFILE_SIZE, per_language: int = PER_LANGUAGE) -> dict[str, list[int]]:
    """Ranked n-gram codes by language from ``docs(doc_id, text, lang)``, a bounded sample of each language."""
    usable = docs.filter("lang IS NOT NULL AND text IS NOT NULL AND doc_id IS NOT NULL")
    share = {r.lang: min(1.0, per_language / r["count"]) for r in usable.groupBy("lang").count().limit(LANGUAGES + 1).collect()}
    if not share:
        return {}
    if len(share) > LANGUAGES:
        raise ValueError("more languages than profiles are kept for")
    shares = F.create_map(*[F.lit(x) for pair in share.items() for x in pair])
    draw = F.pmod(F.xxhash64("doc_id", F.lit("profile")), F.lit(1 << 20)) / float(1 << 20)
    sample = usable.filter(draw < shares[F.col("lang")]).select("lang", "text")

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        letters, sums = letter_table(), {}
        for batch in batches:
            for lang, group in batch.groupby("lang"):
                parts = [sums[lang]] if lang in sums else []
                parts += [counted(gram_codes(t, letters)) for t in group.text]
                codes, where = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
                sums[lang] = codes, np.bincount(where, np.concatenate([p[1] for p in parts]), len(codes)).astype(np.int64)
        for lang, (codes, counts) in sums.items():
            yield pd.DataFrame({"lang": lang, "code": codes, "n": counts})

    totals = sample.mapInPandas(count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "code"))
    profiles: dict[str, list[int]] = {}
    for row in totals.withColumn("rank", rank).filter(F.col("rank") <= size).orderBy("lang", "rank").collect():
        profiles.setdefault(row.lang, []).append(row.code)
    return profiles


def place_table(profiles: dict[str, list[int]], size: int) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Languages, all profile codes in order, and each code's rank by language (-1: missing)."""
    langs = sorted(profiles)
    codes = np.unique(np.array([c for k in langs for c in profiles[k]], np.int64))
    ranks = np.full((len(codes) + 1, len(langs)), -1, np.int64)
    for j, lang in enumerate(langs):
        ranks[np.searchsorted(codes, profiles[lang]), j] = np.arange(len(profiles[lang]))
    return langs, codes, ranks


def nearest(own: np.ndarray, langs: list[str], codes: np.ndarray, ranks: np.ndarray, size: int) -> tuple[str, float]:
    if not len(own) or not langs:
        return UNKNOWN, 0.0
    at = np.searchsorted(codes, own)
    at[(at == len(codes)) | (codes[np.minimum(at, len(codes) - 1)] != own)] = len(codes)
    theirs = ranks[at]
    off = np.where(theirs < 0, size, np.abs(theirs - np.arange(len(own))[:, None])).sum(0)
    best = int(off.argmin())
    return langs[best], float(1 - off[best] / (size * len(own)))


def identify(docs: DataFrame, profiles: dict[str, list[int]], size: int = PROFILE_SIZE) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of ``docs(doc_id, text)``."""

    def judge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        letters, (langs, codes, ranks) = letter_table(), place_table(profiles, size)
        for batch in batches:
            found = [nearest(ranked(t, letters, size), langs, codes, ranks, size) for t in batch.text]
            yield pd.DataFrame(
                {"doc_id": batch.doc_id, "held_out": batch.held_out, "lang_pred": [f[0] for f in found], "score": [f[1] for f in found]}
            )

    rows = docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out"))
    types = dict(docs.dtypes)
    return rows.mapInPandas(judge, f"doc_id {types['doc_id']}, held_out boolean, lang_pred string, score double")


def language_id(docs: DataFrame, size: int = PROFILE_SIZE, per_language: int = PER_LANGUAGE) -> DataFrame:
    """Learn from the folds that are not held out, then judge every row."""
    return identify(docs, fit_profiles(docs.filter(~held_out(F.col("doc_id"))), size, per_language), size)
