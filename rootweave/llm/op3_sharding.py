"""Sharding by weighted rendezvous hashing of stable record keys.

Each shard draws a number from the key alone; the record goes to the shard with
the best draw for its weight. A new shard takes records only into itself and a
lost one gives only its own away. Slots number each shard's records without gaps
by counts of fixed blocks of rows, so no task ever holds one shard.

Null keys draw like any other value and so share a shard; a null text counts as
empty (size 1, crc 0); repeated rows get slots of their own; an empty table gives
an empty table; further columns are left out.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from ..sources.tables import table, written

#: Rows numbered together.
BLOCK_BITS = 16


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """Index of the shard that wins the key; ties go to the smaller index."""
    draws = []
    for i, w in enumerate(weights):
        unit = (F.shiftrightunsigned(F.xxhash64(key, F.lit(i)), 11).cast("double") + 0.5) / float(1 << 53)
        draws.append(F.struct((F.log(unit) / float(w)).alias("draw"), F.lit(-i).alias("i")))
    return (-F.array_max(F.array(*draws))["i"]).cast("int")


def assign(docs: DataFrame, shards: int | Sequence[float] = 8, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, size, checksum, shard and slot of each record, and its shard were there one more of mean weight."""
    weights = [1.0] * shards if isinstance(shards, int) else [float(w) for w in shards]
    whole = F.coalesce(F.col(text), F.lit(""))
    placed = docs.select(
        F.col(key),
        (F.octet_length(whole).cast("long") + 1).alias("size"),
        F.crc32(whole.cast("binary")).alias("text_crc32"),
        rendezvous(F.col(key), weights).alias("shard"),
        rendezvous(F.col(key), [*weights, sum(weights) / len(weights)]).alias("grown_shard"),
        F.monotonically_increasing_id().alias("__row"),
    )
    rows = written(placed, "shards").withColumn("__block", F.shiftright("__row", BLOCK_BITS))
    before = Window.partitionBy("shard").orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = rows.groupBy("shard", "__block").agg(F.count(F.lit(1)).alias("__n")).select("shard", "__block", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__before"))
    within = F.row_number().over(Window.partitionBy("shard", "__block").orderBy("__row"))
    return (
        rows.withColumn("__at", within)
        .join(offsets, ["shard", "__block"])
        .select(key, "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("__before") + F.col("__at") - 1).cast("long").alias("slot"), "grown_shard")
    )


def op3_rendezvous_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return assign(table(spark, sf_dir, "documents"), 8)


QUERIES = {"op3_rendezvous_shards": op3_rendezvous_shards}
ORACLES: dict[str, str] = {}
