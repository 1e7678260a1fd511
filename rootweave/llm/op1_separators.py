"""Token counts by a separator scan over flat, unindexed token files.

A token file is a run of fixed-width ids with an end-of-document id after each
document, kept as blocks cut anywhere. Each block is searched as one array and
gives a summary: its size, its separators, the lengths between them. An
associative prefix scan over the summaries (groups of blocks first, then blocks
within a group, so no task holds a file) says where the document that reaches into
a block began, and which number it has; so every length is whole.

A null or empty text is a document of no tokens. A text that spells the separator is
encoded as ordinary text, so only the ends of documents are separators. A file that doesn't end with a
separator ends with a document all the same, if it has tokens. An empty table gives
no files and no rows. Repeated rows are documents of their own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..sources.tables import table, workers, written
from .op5_bpe import ROOMY, merges, vocabulary_path

#: Tokens in a block, and blocks in a group.
BLOCK, GROUP = 1 << 16, 1024


def token_files(docs: DataFrame, vocabulary: str | None = None, *, key: str = "doc_id", text: str = "text", block: int = BLOCK) -> DataFrame:
    """(file, block, tokens) of the flat files, and (file, block, ids) saying whose documents they are, in order."""
    path = vocabulary or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = merges(path, ROOMY)
        end = next(iter(m.special.values()))
        kind = np.uint16 if len(m.bytes) <= 1 << 16 else np.uint32
        file, n, held, size, seen = TaskContext.get().partitionId(), 0, [], 0, 0

        def out(blocks, ids, at):
            return pa.RecordBatch.from_arrays([pa.array([file] * (len(blocks) + 1), pa.int64()), pa.array([*range(n, n + len(blocks)), at], pa.int64()), pa.array([*blocks, None], pa.binary()), pa.array([None] * len(blocks) + [ids], pa.list_(pa.int64()))], ["file", "block", "tokens", "ids"])

        for batch in batches:
            for value in batch.column(1):
                ids = m.encode(value.as_py() or "", special=False)
                ids.append(end)
                held.append(np.array(ids, kind))
                size += len(ids)
            blocks = []
            if size >= block:
                flat = np.concatenate(held)
                whole = len(flat) // block * block
                blocks = [flat[i : i + block].tobytes() for i in range(0, whole, block)]
                held, size = [flat[whole:]], len(flat) - whole
            yield out(blocks, batch.column(0).to_pylist(), seen)
            n += len(blocks)
            seen += batch.num_rows
        if size:
            yield out([np.concatenate(held).tobytes()], [], seen)

    workers(docs.sparkSession)
    return docs.select(F.col(key).cast("long"), text).mapInArrow(run, "file long, block long, tokens binary, ids array<long>")


def summaries(separator: int, width: int):
    """For mapInArrow: (file, block, tokens) in, what the prefix scan needs of each block out."""
    kind = np.uint16 if width == 2 else np.uint32

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for blob in batch.column(2):
                t = np.frombuffer(blob.as_py(), kind)
                at = np.flatnonzero(t == separator)
                rows.append((len(t), len(at), int(at[0]) if len(at) else None, int(len(t) - at[-1] - 1) if len(at) else len(t), (np.diff(at) - 1).tolist()))
            cols = list(zip(*rows, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, pa.int64()) for c in cols[:4]), pa.array(cols[4], pa.list_(pa.int64()))], ["file", "block", "size", "seps", "head", "tail", "inner"])

    return run


def scan(files: DataFrame, separator: int, width: int = 2, group: int = GROUP) -> DataFrame:
    """(file, ordinal, n_tokens) of every document in the token files."""
    workers(files.sparkSession)
    blocks = files.select("file", "block", "tokens").mapInArrow(summaries(separator, width), "file long, block long, size long, seps long, head long, tail long, inner array<long>")
    blocks = written(blocks.withColumn("grp", F.floor(F.col("block") / group)), "summaries")
    # tokens after the last separator so far: those of the blocks since, and the tail of the block that has it
    inside = Window.partitionBy("file", "grp").orderBy("block")
    before = inside.rowsBetween(Window.unboundedPreceding, -1)
    start = F.coalesce(F.sum("size").over(before), F.lit(0))
    own = blocks.withColumn("from", start)
    after = F.when(F.col("seps") > 0, F.col("from") + F.col("size") - F.col("tail"))
    own = own.withColumn("open", F.last(after, True).over(before)).withColumn("seen", F.coalesce(F.sum("seps").over(before), F.lit(0)))
    groups = own.groupBy("file", "grp").agg(F.sum("size").alias("g_size"), F.sum("seps").alias("g_seps"), F.max(after).alias("g_after"))
    outer = Window.partitionBy("file").orderBy("grp").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.withColumn("g_from", F.coalesce(F.sum("g_size").over(outer), F.lit(0)))
    groups = groups.withColumn("g_open", F.coalesce(F.last(F.when(F.col("g_seps") > 0, F.col("g_from") + F.col("g_after")), True).over(outer), F.lit(0))).withColumn("g_seen", F.coalesce(F.sum("g_seps").over(outer), F.lit(0)))
    last = blocks.groupBy("file").agg(F.max("block").alias("last"))
    got = own.join(groups.select("file", "grp", "g_from", "g_open", "g_seen"), ["file", "grp"]).join(last, "file")
    begin = F.coalesce(F.col("g_from") + F.col("open"), F.col("g_open"))
    at = F.col("g_from") + F.col("from")
    first = F.when(F.col("seps") > 0, F.array(at + F.col("head") - begin)).otherwise(F.array().cast("array<long>"))
    reach = F.when(F.col("seps") > 0, F.col("tail")).otherwise(at + F.col("size") - begin)
    rest = F.when((F.col("block") == F.col("last")) & (reach > 0), F.array(reach)).otherwise(F.array().cast("array<long>"))
    lengths = F.concat(first, F.coalesce("inner", F.array().cast("array<long>")), rest)
    return got.select("file", (F.col("g_seen") + F.col("seen")).alias("base"), F.posexplode(lengths).alias("i", "n_tokens")).select("file", (F.col("base") + F.col("i")).alias("ordinal"), "n_tokens")


def count(docs: DataFrame, vocabulary: str | None = None, *, key: str = "doc_id", text: str = "text", block: int = BLOCK) -> DataFrame:
    """(key, n_tokens, file, ordinal) by writing the documents' token files and scanning them."""
    m = merges(vocabulary or vocabulary_path())
    files = written(token_files(docs, vocabulary, key=key, text=text, block=block), "tokens")
    counts = scan(files.filter("tokens is not null"), next(iter(m.special.values())), 2 if len(m.bytes) <= 1 << 16 else 4)
    names = files.filter("tokens is null").select("file", "block", F.posexplode("ids").alias("i", key)).select("file", (F.col("block") + F.col("i")).alias("ordinal"), key)
    return names.join(counts, ["file", "ordinal"]).select(key, "n_tokens", "file", "ordinal")


def op1_separator_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count(table(spark, sf_dir, "documents")).select("doc_id", "n_tokens")


QUERIES = {"op1_separator_scan": op1_separator_scan}
ORACLES: dict[str, str] = {}
