"""License scan: phrase places, and an exact set-similarity join of text blocks with license templates.

Only DataFrame functions. Two parts share one definition of a word, a maximal
run of ASCII letters, ASCII digits and non-ASCII characters, A-Z lower-cased:

* **places** where the words of a known phrase stand consecutively;
* **templates**: a block is a run of as many words as a template has, wherever it
  starts and across line ends (a shorter text is one block). It meets the template
  when its word set holds at least ``containment`` of the template's word set; a
  template of fewer than ``SHORT`` distinct words must be held whole, since few words
  tell such notices apart. The join is exact: template words are ordered by their
  document frequency in the whole corpus, rarest first. A block that meets a template
  of ``|T|`` words in ``c`` of them has one of the template's first ``|T| - c + 1``
  (prefix filter), so only places of such words are joined, as the rarest word of a
  block: the template words around the place must number ``c`` (length filter), those
  no rarer than it too (positional filter), and the blocks that hold the place are
  verified.

The templates are the caller's constants, so their index is of bounded size and
is broadcast; documents are never shuffled, only the ids of those that match.

Defined cases: null text is empty, with no words and no labels; a text without
separators is one word; repeated rows give repeated results; an empty table
gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What separates words, and the phrases with their labels.
SEPARATORS = r"\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F"
PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Label and wording of common license notices.
TEMPLATES = (
    ("apache-2.0", "Licensed under the Apache License, Version 2.0"),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted"),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0"),
    ("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0"),
    ("cc0", "To the extent possible under law, the author has waived all copyright and related rights to this work"),
    ("gpl-3.0", "This work is licensed under the GNU General Public License, version 3"),
    ("isc", "Permission to use, copy, modify, and distribute this software for any purpose with or without fee is hereby granted"),
    ("mit-notice", "Released under the MIT License"),
    ("mit-text", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0"),
    ("unlicense", "This is free and unencumbered software released into the public domain"),
)
#: Per cent of a template's words that a block must hold, and below how many words it must hold all.
CONTAINMENT, SHORT = 80, 10

WORD, GAP = f"[^{SEPARATORS}]", f"[{SEPARATORS}]+"


def places_pattern(phrases: dict[str, str]) -> str:
    """Finds where a phrase begins, so that places may overlap."""
    either = "|".join(GAP.join(p.split()) for p in sorted(phrases))
    return f"(?i)(?<!{WORD})(?=(?:{either})(?!{WORD}))"


def words_in(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD + "+")).cast("long")


def folded(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def _strings(values: list[str]) -> Column:
    return F.array(*[F.lit(v) for v in values]) if values else F.array().cast("array<string>")


def template_words(templates) -> list[tuple[str, list[str]]]:
    """Labels and words in order; a template may have any wording."""
    import re

    return [(label, [w for w in re.split(GAP, text.translate(str.maketrans(UPPER, LOWER))) if w]) for label, text in templates]


def least_overlap(size: int, containment: int) -> int:
    return size if size < SHORT else (containment * size + 99) // 100


def by_frequency(docs: DataFrame, vocabulary: list[str]) -> list[str]:
    """``vocabulary`` from the rarest to the commonest, by documents of the whole table that hold a word."""
    held = F.array_intersect(F.split(folded(F.col("text")), GAP), _strings(vocabulary))
    counted = docs.select(F.explode(held).alias("word")).groupBy("word").count().collect()  # at most one row a word of the vocabulary
    n = {r.word: r["count"] for r in counted}
    return sorted(vocabulary, key=lambda w: (n.get(w, 0), w))


def matches(docs: DataFrame, templates=TEMPLATES, containment: int = CONTAINMENT) -> DataFrame:
    """(doc_id, text_hash, label, overlap, size) for every row and template with a block that meets it; the best block's overlap."""
    spark = docs.sparkSession
    notices = [(label, words) for label, words in template_words(templates) if words]
    order = by_frequency(docs, sorted({w for _, words in notices for w in words}))
    rank = {w: i for i, w in enumerate(order)}
    index, reach = [], max((len(words) for _, words in notices), default=1)
    for label, words in notices:
        ranked = sorted(set(words), key=rank.get)
        need = least_overlap(len(ranked), containment)
        index += [(w, i, label, len(ranked), need, len(words), ranked) for i, w in enumerate(ranked[: len(ranked) - need + 1])]
    prefixes = spark.createDataFrame(index, "word string, at int, label string, size int, need int, span int, ranked array<string>")
    heads = sorted({row[0] for row in index})
    likely = docs.withColumn("low", folded(F.col("text"))).filter(F.arrays_overlap(F.split("low", GAP), _strings(heads)))
    worded = likely.select("doc_id", F.xxhash64("text").alias("text_hash"), F.regexp_extract_all("low", F.lit(f"({WORD}+)"), F.lit(1)).alias("ws"))
    placed = F.filter(F.transform("ws", lambda w, i: F.struct(w.alias("word"), i.alias("i"))), lambda p: p["word"].isin(heads))
    around = F.transform(placed, lambda p: F.struct(p["word"].alias("word"), F.least(p["i"], F.lit(reach - 1)).alias("o"), F.slice("ws", F.greatest(p["i"] - reach + 2, F.lit(1)), F.lit(2 * reach - 1)).alias("near")))
    probes = worded.select("doc_id", "text_hash", F.inline(around))
    joined = probes.join(F.broadcast(prefixes), "word")
    # the words that share a block of the template's length with the place, and the template words no rarer than it
    own = F.slice("near", F.greatest(F.col("o") - F.col("span") + 2, F.lit(1)), 2 * F.col("span") - 1 - F.greatest(F.col("span") - 1 - F.col("o"), F.lit(0)))
    rest = F.slice("ranked", F.col("at") + 1, F.col("size"))
    near = joined.select("doc_id", "text_hash", "label", "size", "need", "span", own.alias("own"), rest.alias("rest"))
    near = near.filter((F.size("own") >= F.col("need")) & (F.size(F.array_intersect("rest", "own")) >= F.col("need")))
    blocks = F.sequence(F.lit(1), F.greatest(F.size("own") - F.col("span") + 1, F.lit(1)))
    overlap = F.array_max(F.transform(blocks, lambda i: F.size(F.array_intersect("rest", F.slice("own", i, F.col("span"))))))
    return near.withColumn("overlap", overlap).filter(F.col("overlap") >= F.col("need")).groupBy("doc_id", "text_hash", "label").agg(
        F.max("overlap").alias("overlap"), F.first("size").alias("size")
    )


def license_scan(docs: DataFrame, phrases=PHRASES, templates=TEMPLATES, containment: int = CONTAINMENT) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score for every row of ``docs``."""
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    pattern = places_pattern(phrases)
    before = F.substring(F.col("text"), F.lit(1), F.regexp_instr("text", F.lit(pattern)) - 1)
    from_last = F.element_at(F.split("text", pattern, -1), -1)
    found = [F.when(F.col("text").rlike(places_pattern({p: label})), F.lit(label)) for p, label in phrases.items()]
    some = F.col("n_base") > 0
    base = (
        docs.withColumn("n_words", words_in(F.col("text")))
        .withColumn("n_base", F.regexp_count("text", F.lit(pattern)).cast("long"))
        .select(
            "doc_id",
            F.xxhash64("text").alias("text_hash"),
            "n_words",
            "n_base",
            F.when(some, words_in(before)).alias("first_word"),
            F.when(some, F.col("n_words") - words_in(from_last)).alias("last_word"),
            F.when(some, F.array_sort(F.array_distinct(F.array_compact(F.array(*found))))).otherwise(_strings([])).alias("base"),
        )
    )
    method = matches(docs, templates, containment).groupBy("doc_id", "text_hash").agg(
        F.collect_set("label").alias("own"), F.max(F.col("overlap") / F.col("size")).alias("best")
    )
    joined = base.alias("b").join(method.alias("m"), F.expr("b.doc_id <=> m.doc_id AND b.text_hash = m.text_hash"), "left")
    labels = F.array_sort(F.array_union("base", F.coalesce("own", _strings([]))))
    return joined.select(
        "b.doc_id", "n_words", "n_base", "first_word", "last_word",
        F.array_join("base", ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"),
        F.when(some, F.lit(1.0)).otherwise(F.coalesce(F.round("best", 6), F.lit(0.0))).alias("score"),
    )


def _oracle() -> str:
    word = f"[^{SEPARATORS}]+"
    notices = [(label, len(words), sorted(set(words))) for label, words in template_words(TEMPLATES)]
    rows = ", ".join(f"('{label}', {span}, {least_overlap(len(own), CONTAINMENT)}, [{', '.join(repr(w) for w in own)}])" for label, span, own in notices)
    starts = " UNION ALL ".join(
        f"SELECT doc_id, i - 1 AS place, '{label}' AS label FROM w, unnest(range(1, len(ws) + 1)) AS u(i) WHERE ws[i:i + {len(p.split()) - 1}] = {p.split()!r}" for p, label in PHRASES.items()
    )
    return f"""
WITH d AS (SELECT doc_id, translate(coalesce(text, ''), '{UPPER}', '{LOWER}') AS t FROM documents),
w AS MATERIALIZED (SELECT doc_id, regexp_extract_all(t, '{word}') AS ws FROM d),
p AS ({starts}),
b AS (SELECT doc_id, count(*) AS n, min(place) AS f, max(place) AS l, list_sort(list(DISTINCT label)) AS labels FROM p GROUP BY doc_id),
t(label, span, need, words) AS (VALUES {rows}),
o AS (SELECT doc_id, label, max(len(list_intersect(words, ws[i:i + span - 1]))) AS overlap, any_value(need) AS need, any_value(len(words)) AS size
      FROM w, t, unnest(range(1, greatest(len(ws) - span + 1, 1) + 1)) AS u(i) WHERE len(list_intersect(words, ws)) >= need GROUP BY ALL),
m AS (SELECT doc_id, list(DISTINCT label) AS labels, max(overlap / size) AS best FROM o WHERE overlap >= need GROUP BY doc_id)
SELECT w.doc_id, len(ws) AS n_words, coalesce(n, 0) AS n_base, f AS first_word, l AS last_word,
       coalesce(array_to_string(b.labels, ','), '') AS base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labels, []), coalesce(m.labels, [])))), ','), '') AS labels,
       CASE WHEN n > 0 THEN 1.0 ELSE coalesce(round(best, 6), 0.0) END::DOUBLE AS score
FROM w LEFT JOIN b USING (doc_id) LEFT JOIN m USING (doc_id)
"""


ORACLE = _oracle()
