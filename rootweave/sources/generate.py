"""Graphs of any size by rule: (src, dst) rows without storing anything."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


def _draw(text: Column) -> Column:
    """28 pseudo-random bits, the same in DuckDB."""
    return F.conv(F.substring(F.md5(text), 1, 7), 16, 10).cast("long")


def path(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(max(0, n - 1)).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))


def star(spark: SparkSession, n: int, hub: int = 0) -> DataFrame:
    return spark.range(n).filter(F.col("id") != hub).select(F.lit(hub).cast("long").alias("src"), F.col("id").alias("dst"))


def clique(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("dst")).filter("src < dst")


def lattice(spark: SparkSession, width: int, height: int, diagonal: bool = False) -> DataFrame:
    """A grid; with diagonals, a triangulation."""
    right = F.when((F.col("id") + 1) % width != 0, F.col("id") + 1)
    down = F.when(F.col("id") + width < width * height, F.col("id") + width)
    ends = [right, down] + ([F.when(((F.col("id") + 1) % width != 0) & (F.col("id") + width + 1 < width * height), F.col("id") + width + 1)] if diagonal else [])
    return spark.range(width * height).select(F.col("id").alias("src"), F.explode(F.array(*ends)).alias("dst")).filter("dst is not null")


def holes(edges: DataFrame, keep: int, salt: str = "b") -> DataFrame:
    """The edges between vertices that a hash keeps, `keep` of 100."""
    on = lambda c: _draw(F.concat(F.lit(salt), F.col(c).cast("string"))) % 100 < keep
    return edges.filter(on("src") & on("dst"))


def uniform(spark: SparkSession, n: int, m: int) -> DataFrame:
    e = F.col("id").cast("string")
    return spark.range(m).select((_draw(F.concat(F.lit("u"), e)) % n).alias("src"), (_draw(F.concat(F.lit("w"), e)) % n).alias("dst")).filter("src <> dst")


def rmat(spark: SparkSession, levels: int, m: int) -> DataFrame:
    """Recursive quadrants with shares 57, 19, 19 and 5."""
    q = [_draw(F.concat_ws(":", F.col("id").cast("string"), F.lit(str(i)))) % 100 for i in range(levels)]
    a = sum((F.when(x >= 76, 1 << i).otherwise(0) for i, x in enumerate(q)), F.lit(0)).cast("long")
    b = sum((F.when(x.between(57, 75) | (x >= 95), 1 << i).otherwise(0) for i, x in enumerate(q)), F.lit(0)).cast("long")
    return spark.range(m).select(a.alias("src"), b.alias("dst")).filter("src <> dst")


def kronecker(spark: SparkSession, levels: int, per_vertex: int = 32) -> DataFrame:
    return rmat(spark, levels, per_vertex << levels)
