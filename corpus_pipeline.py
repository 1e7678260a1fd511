"""A corpus pipeline of five stages over the documents table.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each
result to the shared folder and reads it back for the next. Null or empty texts
leave at the first stage, for they have no language; further columns of the input
are carried along up to the last stage. Ids may be null or repeated: rows are told
apart by id and text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from rootweave.llm import op2_secrets, op5_bpe, op8_decontamination, op9_language, op10_jaccard
from rootweave.llm.textblocks import few
from rootweave.sources.tables import table, written

#: Column that tells rows apart within a stage.
ROW = "__row"


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the documents whose language can be told."""
    got = op9_language.predict(docs, op9_language.fit(docs), keep=tuple(docs.columns))
    return got.filter("lang_pred <> 'und'").select(*docs.columns)


def keyed(docs: DataFrame) -> DataFrame:
    """With a key that is never null and that only rows of one id and one text share."""
    return docs.withColumn(ROW, F.greatest(F.xxhash64("doc_id", "text"), F.lit(op10_jaccard.NONE + 1)))


def without(rows: DataFrame, gone: DataFrame, repeated: DataFrame | None = None) -> DataFrame:
    """rows but those whose ROW is in gone; of those whose ROW is in repeated one each stays.

    Only keys travel while they are few; the texts stay where they are.
    """
    if repeated is None:
        return rows.join(few(gone), ROW, "left_anti")
    once = rows.join(few(gone.unionByName(repeated).distinct()), ROW, "left_anti")
    again = rows.join(few(repeated.join(gone, ROW, "left_anti")), ROW, "left_semi").dropDuplicates([ROW])
    return once.unionByName(again)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group: the one with the smallest id, or any if none has an id."""
    rows = keyed(docs)
    groups = op10_jaccard.groups(rows, key=ROW).groupBy(ROW).agg(F.first("component_id").alias("component_id"), F.count(F.lit(1)).alias("times"))
    groups = written(rows.select(ROW, "doc_id").distinct().join(groups, ROW), "row-groups")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", ROW)).alias("first")
    keep = groups.groupBy("component_id").agg(first).select(f"first.{ROW}")
    gone = written(groups.select(ROW).join(keep, ROW, "left_anti"), "gone")
    return without(rows, gone, written(groups.filter("times > 1").select(ROW), "repeated")).select(*docs.columns)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop the documents that hold a benchmark item."""
    rows = keyed(docs)
    found = op8_decontamination.leaks(rows, table(spark, sf_dir, "benchmark"), key=ROW)
    return without(rows, written(found.select(ROW).distinct(), "leaks")).select(*docs.columns)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Mask the secrets."""
    clean = op2_secrets.redact(docs, op2_secrets.fit(op2_secrets.labelled_findings(spark)))
    return clean.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns) if "n_chars" in docs.columns else clean


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids, their count, and digests of ids and decoded text."""
    return op5_bpe.encode(docs, keep=("doc_id", "lang", "source"))


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("secrets", secrets),
    ("tokens", tokens),
]

#: The stages learn and search with methods that SQL can't express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
