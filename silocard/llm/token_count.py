"""Token counts from flat token files by a separator scan.

A flat token file is nothing but little-endian 16-bit token ids, document after
document, each closed by an end-of-document id; there is no index. It is read in
blocks of fixed size. Each block is searched for the separator in one vectorised
comparison and summed up by how many separators it has, how many ids lie before
the first, after the last, and between them. A prefix scan over these summaries,
first within runs of ``RUN`` blocks and then over the runs of a file, gives each
block the number of documents before it and the length of the document that
reaches into it, so the boundaries are stitched without reading any block twice.

:func:`write_flat` makes such files from texts; :func:`flat_blocks` cuts existing
files that Spark's binary reader can open.

Defined cases: a null or empty text is a document of 0 tokens; ids after a file's
last separator are one more document, reported with ``closed`` false; a document
may span any number of blocks; an empty file has no document; repeated rows are
counted each; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from silocard.plans.materialize import stored

VOCABULARY, END, BLOCK, RUN = "/opt/tokenizers/byte_bpe_50k.tiktoken", 50256, 1 << 19, 1024
#: Fixed value: the split pattern that goes with the vocabulary.
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def vocabulary(path: str = VOCABULARY) -> dict[bytes, int]:
    return {base64.b64decode(a): int(b) for a, b in map(bytes.split, Path(path).read_bytes().splitlines())}


def write_flat(docs: DataFrame, path: str = VOCABULARY, end: int = END, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """Tokenise ``docs(doc_id, text)`` into flat files, one a partition, kept in blocks in the shared folder.

    Returns the blocks ``(file, block, data)`` and, apart from the files, which
    document is the n-th of which file: ``(file, ordinal, doc_id)``.
    """
    ranks = docs.sparkSession.sparkContext.broadcast(vocabulary(path))
    kind = dict(docs.dtypes)["doc_id"]
    schema = f"file int, block long, data binary, first long, ids array<{kind}>"

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import tiktoken

        encoder = tiktoken.Encoding("flat", pat_str=PATTERN, mergeable_ranks=ranks.value, special_tokens={})
        file, at, held, waiting, first = TaskContext.get().partitionId(), 0, 0, [], 0
        close = np.array([end], np.uint16)

        def rows(blocks: list[bytes], ids: pa.Array | None) -> pa.RecordBatch:
            n = len(blocks) + (ids is not None)
            numbers = [*range(at, at + len(blocks)), *[None] * (ids is not None)]
            lists = pa.nulls(len(blocks), pa.list_(id_type))
            if ids is not None:
                lists = pa.concat_arrays([lists, pa.ListArray.from_arrays([0, len(ids)], ids)])
            return pa.RecordBatch.from_arrays(
                [pa.array([file] * n, pa.int32()), pa.array(numbers, pa.int64()), pa.array([*blocks, *[None] * (ids is not None)], pa.binary()),
                 pa.array([None] * len(blocks) + [first] * (ids is not None), pa.int64()), lists], ["file", "block", "data", "first", "ids"])

        for batch in batches:
            id_type = batch.column(0).type
            for text in batch.column(1):
                tokens = encoder.encode_to_numpy(text.as_py() or "", disallowed_special=()).astype(np.uint16)
                waiting += [tokens, close]
                held += len(tokens) + 1
                if held >= block:
                    flat = np.concatenate(waiting)
                    full = len(flat) // block
                    yield rows([flat[i * block : (i + 1) * block].tobytes() for i in range(full)], None)
                    at, waiting = at + full, [flat[full * block :]]
                    held = len(waiting[0])
            yield rows([], batch.column(0))
            first += len(batch)
        if held:
            yield rows([np.concatenate(waiting).tobytes()], None)

    written = stored(docs.select("doc_id", "text").mapInArrow(encode, schema), "flat-tokens")
    blocks = written.filter("block IS NOT NULL").select("file", "block", "data")
    order = written.filter("ids IS NOT NULL").select("file", "first", F.posexplode("ids").alias("i", "doc_id"))
    return blocks, order.select("file", (F.col("first") + F.col("i")).alias("ordinal"), "doc_id")


def flat_blocks(spark: SparkSession, path: str, block: int = BLOCK) -> DataFrame:
    """Blocks of existing flat files (each under 2 GB): (file string, block, data)."""
    cut = F.expr(f"transform(sequence(0L, greatest(0L, length - 1) div {2 * block}L), i -> struct(i AS block, substring(content, int(i * {2 * block}L + 1), {2 * block}) AS data))")
    return spark.read.format("binaryFile").load(path).select(F.col("path").alias("file"), F.inline(cut))


def summaries(blocks: DataFrame, end: int = END) -> DataFrame:
    """One row a block: n ids, n_sep separators, head before the first, tail after the last, inner lengths between them."""
    kind = dict(blocks.dtypes)["file"]

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for data in batch.column(2):
                ids = np.frombuffer(data.as_buffer(), "<u2") if data.is_valid else np.empty(0, "<u2")
                at = np.flatnonzero(ids == end)
                out.append((len(ids), len(at), int(at[0]) if len(at) else len(ids), int(len(ids) - at[-1] - 1) if len(at) else len(ids), np.diff(at) - 1))
            columns = [pa.array([o[i] for o in out], pa.int64()) for i in range(4)]
            inner = pa.array([o[4] for o in out], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns, inner], ["file", "block", "n", "n_sep", "head", "tail", "inner"])

    return blocks.select("file", "block", "data").mapInArrow(
        search, f"file {kind}, block long, n long, n_sep long, head long, tail long, inner array<long>"
    )


def scanned(rows: DataFrame, keys: list[str], order: str) -> DataFrame:
    """Adds ``docs_before`` and ``carry`` to rows(n_sep, tail): a prefix scan along ``order`` within ``keys``.

    ``tail`` is all of a row's ids where it has no separator, so the length that
    reaches a row is what has piled up since before the last row that had one.
    """
    before = Window.partitionBy(*keys).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    piled = rows.withColumn("docs_before", F.coalesce(F.sum("n_sep").over(before), F.lit(0))).withColumn(
        "piled", F.coalesce(F.sum("tail").over(before), F.lit(0))
    )
    floor = F.coalesce(F.max(F.when(F.col("n_sep") > 0, F.col("piled"))).over(before), F.lit(0))
    return piled.withColumn("carry", F.col("piled") - floor).drop("piled")


def separator_scan(blocks: DataFrame, end: int = END, run: int = RUN) -> DataFrame:
    """file, ordinal, n_tokens, closed: every document of every file, in the file's order."""
    local = scanned(summaries(blocks, end).withColumn("run", F.floor(F.col("block") / run)), ["file", "run"], "block")
    since = F.when(F.col("n_sep") > 0, F.col("tail")).otherwise(F.col("carry") + F.col("tail"))
    runs = local.groupBy("file", "run").agg(F.sum("n_sep").alias("n_sep"), F.max_by(since, "block").alias("tail"))
    wide = scanned(runs, ["file"], "run").select("file", "run", F.col("docs_before").alias("run_docs"), F.col("carry").alias("run_carry"))
    stitched = local.join(wide, ["file", "run"]).withColumn(
        "reach", F.when(F.col("docs_before") == 0, F.col("run_carry") + F.col("carry")).otherwise(F.col("carry"))
    )
    closed = stitched.filter("n_sep > 0").select(
        "file", (F.col("run_docs") + F.col("docs_before")).alias("base"), F.posexplode(F.concat(F.array(F.col("reach") + F.col("head")), "inner")).alias("i", "n_tokens")
    ).select("file", (F.col("base") + F.col("i")).alias("ordinal"), "n_tokens", F.lit(True).alias("closed"))
    ends = stitched.groupBy("file").agg(
        F.max_by(F.when(F.col("n_sep") > 0, F.col("tail")).otherwise(F.col("reach") + F.col("tail")), "block").alias("n_tokens"), F.sum("n_sep").alias("ordinal")
    )
    return closed.union(ends.filter("n_tokens > 0").select("file", "ordinal", "n_tokens", F.lit(False).alias("closed")))


def token_counts(docs: DataFrame, path: str = VOCABULARY, block: int = BLOCK) -> DataFrame:
    """doc_id, n_tokens for every row of ``docs``, by way of flat token files."""
    blocks, order = write_flat(docs, path, END, block)
    return order.join(separator_scan(blocks, END), ["file", "ordinal"]).select("doc_id", "n_tokens")
