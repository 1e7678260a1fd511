"""Integer ids for other keys, and the way back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from ..sources.tables import written


def interleave(key: Column, side: int, sides: int = 2) -> Column:
    """Exact and reversible: ids of several integer-keyed tables side by side."""
    return key.cast("long") * sides + side


def encode(df: DataFrame, key: str, kind: str = "dense") -> DataFrame:
    """Dictionary (key, id) of a column's distinct values: dense ids by range, or 64-bit hashes checked for collisions."""
    keys = df.select(F.col(key).alias("key")).filter("key is not null").distinct()
    if kind == "hash":
        out = written(keys.select("key", F.xxhash64("key").alias("id")), "ids")
        if not out.groupBy("id").count().filter("count > 1").isEmpty():
            raise ValueError("two keys have the same hash; use dense ids")
        return out
    n = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    placed = keys.repartitionByRange(n, "key").sortWithinPartitions("key").select("key", F.monotonically_increasing_id().alias("m"))
    placed = written(placed, "ids").withColumn("part", F.shiftright("m", 33))
    counts = placed.groupBy("part").count().collect()  # one row for each partition
    at, base = {}, 0
    for r in sorted(counts):
        at[r["part"]] = base
        base += r["count"]
    offsets = F.create_map(*[F.lit(x).cast("long") for kv in at.items() for x in kv]) if at else F.create_map(F.lit(0).cast("long"), F.lit(0).cast("long"))
    return placed.select("key", (F.col("m") - F.shiftleft("part", 33) + offsets[F.col("part")]).alias("id"))
