"""Exact deduplication by skew-safe combining, in DataFrame functions only.

Three stages, each of which groups by digest *and* content, so that equal
digests of unequal texts never meet:

1. local: every task folds its own copies of a text into one row (the partial
   aggregate below the first exchange);
2. salted: rows of one digest are dealt over ``salts`` groups, so a text that a
   third of all rows hold is merged by many tasks;
3. global: the winners of the salted groups, at most ``salts`` rows a text.

Every row then takes its group's verdict by digest, the rows of groups that hold a
large share of all rows dealt over many tasks (:mod:`silocard.plans.skew`); only if some
digest turns out to have two contents does that lookup compare the content as well.

Defined cases: a null text counts as empty; a null ``doc_id`` never wins against
an id and is the ``keep_id`` only of a group that has none; rows that repeat an
id *and* a text are one record, so all of them carry ``kept``
(:func:`keep_one` returns one of them); an empty table gives an empty result;
columns besides ``doc_id`` and ``text`` are ignored here and kept by
:func:`keep_one`, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from silocard.llm.rows import packed, unpacked
from silocard.plans.materialize import stored
from silocard.plans.skew import heavy_from, met

SALTS = 16


def sha256_of(text: Column) -> Column:
    return F.sha2(F.encode(text, "UTF-8"), 256)


def groups(rows: DataFrame, salts: int = SALTS) -> DataFrame:
    """(digest, content) groups of ``rows(doc_id, content, digest)`` with their winner and size."""
    salted = (
        rows.withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
        .groupBy("digest", "salt", "content")
        .agg(F.max("doc_id").alias("best"), F.count(F.lit(1)).alias("n"))
    )
    return salted.groupBy("digest", "content").agg(F.max("best").alias("keep_id"), F.sum("n").alias("group_size"))


def exact_dedup(docs: DataFrame, salts: int = SALTS, digest=sha256_of) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    ``digest`` maps the content column to the grouping key; a weaker one costs
    time, not correctness.
    """
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("content")).withColumn("digest", digest(F.col("content")))
    won = groups(rows, salts)
    summary = stored(
        won.select("digest", sha256_of(F.col("content")).alias("text_sha256"), "keep_id", "group_size"), "exact-groups"
    )
    if summary.groupBy("digest").count().filter("count > 1").isEmpty():
        many = heavy_from(summary.agg(F.coalesce(F.sum("group_size"), F.lit(0))).first()[0])
        joined = met(rows.select("doc_id", "digest"), summary, ["digest"], summary.filter(F.col("group_size") > many).select("digest"))
    else:
        joined = rows.join(won, ["digest", "content"]).withColumn("text_sha256", sha256_of(F.col("content")))
    return joined.select(
        "doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256"
    )


def keep_one(docs: DataFrame, salts: int = SALTS) -> DataFrame:
    """The rows of ``docs`` that stay, one for each distinct text, all columns kept."""
    kept = exact_dedup(docs, salts).filter("kept").select("doc_id", F.col("text_sha256").alias("sha")).distinct()
    marked = packed(docs, doc_id=F.col("doc_id"), sha=sha256_of(F.coalesce("text", F.lit(""))))
    stay = marked.alias("m").join(kept.alias("k"), F.expr("m.doc_id <=> k.doc_id AND m.sha = k.sha"), "left_semi")
    if not docs.groupBy("doc_id").count().filter("count > 1").isEmpty():
        stay = stay.dropDuplicates(["doc_id", "sha"])  # rows that repeat id and text
    return unpacked(stay, docs.columns)


ORACLE = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id IS NOT DISTINCT FROM max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)
"""
