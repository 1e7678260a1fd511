"""What one asks of labels (vertex, component)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F


def count(labels: DataFrame) -> DataFrame:
    return labels.agg(F.count_distinct("component").alias("n_components"))


def sizes(labels: DataFrame) -> DataFrame:
    return labels.groupBy("component").agg(F.count(F.lit(1)).alias("n"))


def histogram(labels: DataFrame) -> DataFrame:
    return sizes(labels).groupBy("n").agg(F.count(F.lit(1)).alias("components"))


def largest(labels: DataFrame, k: int = 1) -> DataFrame:
    return sizes(labels).orderBy(F.desc("n"), "component").limit(k)


def members(labels: DataFrame) -> DataFrame:
    """Members of each component, as a sorted list."""
    return labels.groupBy("component").agg(F.sort_array(F.collect_list("vertex")).alias("members"))


def same(labels: DataFrame, pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Whether both of each pair are in one component (null where one isn't a vertex)."""
    x = labels.select(F.col("vertex").alias(a), F.col("component").alias("__x"))
    y = labels.select(F.col("vertex").alias(b), F.col("component").alias("__y"))
    return pairs.join(x, a, "left").join(y, b, "left").withColumn("same", F.col("__x") == F.col("__y")).drop("__x", "__y")


def quotient(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges between components, with how many edges each stands for (none, if the labels are those of the edges)."""
    x = labels.select(F.col("vertex").alias("lo"), F.col("component").alias("a"))
    y = labels.select(F.col("vertex").alias("hi"), F.col("component").alias("b"))
    return edges.join(x, "lo").join(y, "hi").filter("a <> b").groupBy(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).agg(F.count(F.lit(1)).alias("n_edges"))


def survivors(labels: DataFrame) -> DataFrame:
    """One vertex of each component: the smallest."""
    return labels.filter("vertex = component").select("vertex")


def aggregate(labels: DataFrame, rows: DataFrame, vertex: str, **measures: Column) -> DataFrame:
    """Aggregates of any table by the component of its vertex column."""
    return rows.join(labels.withColumnRenamed("vertex", vertex), vertex).groupBy("component").agg(*[c.alias(n) for n, c in measures.items()])


def ranked(labels: DataFrame) -> DataFrame:
    """Components by size with rank, dense rank and quartile; on one row per component."""
    w = Window.orderBy(F.desc("n"), "component")
    return sizes(labels).select("component", "n", F.row_number().over(w).alias("row"), F.rank().over(Window.orderBy(F.desc("n"))).alias("rank"), F.dense_rank().over(Window.orderBy(F.desc("n"))).alias("dense"), F.ntile(4).over(w).alias("quartile"))


def checksum(labels: DataFrame) -> DataFrame:
    """Equal labelings have equal sums, whatever their order."""
    return labels.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("vertex", "component").cast("decimal(38,0)")).alias("hash_sum"), F.bit_xor(F.xxhash64("vertex", "component")).alias("hash_xor"))


def differences(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one of two labelings has."""
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def register(spark: SparkSession, labels: DataFrame) -> None:
    """SQL views components and component_sizes."""
    labels.createOrReplaceTempView("components")
    sizes(labels).createOrReplaceTempView("component_sizes")
