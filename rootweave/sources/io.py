"""Edge readers and label writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F


def edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """Two columns of ids; comment lines are skipped."""
    return spark.read.csv(path, schema="src long, dst long", sep=sep, comment=comment)


def road_lines(spark: SparkSession, path: str) -> DataFrame:
    """Lines `a <from> <to> <weight>`; all other lines are skipped."""
    f = F.split("value", r"\s+")
    return spark.read.text(path).filter(F.col("value").startswith("a ")).select(f[1].cast("long").alias("src"), f[2].cast("long").alias("dst"), f[3].cast("long").alias("weight"))


def coordinate_matrix(spark: SparkSession, path: str) -> DataFrame:
    """Coordinate format: % lines and the size line (the first other one of each file) are skipped; ids count from 1 there, from 0 here."""
    lines = spark.read.text(path, wholetext=True).select(F.posexplode(F.filter(F.split("value", r"\r?\n"), lambda x: (x != "") & ~x.startswith("%"))).alias("i", "value"))
    f = F.split(F.trim("value"), r"\s+")
    return lines.filter("i > 0").select((f[0].cast("long") - 1).alias("src"), (f[1].cast("long") - 1).alias("dst"))


def json_edges(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("src long, dst long").json(path)


def from_csr(rows: DataFrame) -> DataFrame:
    """(v, neigh) to (src, dst, pos): pos is the place in the list."""
    return rows.select(F.col("v").alias("src"), F.posexplode("neigh").alias("pos", "dst")).select("src", "dst", F.col("pos").cast("long").alias("pos"))


def to_csr(edges: DataFrame) -> DataFrame:
    """(src, dst, pos) to (v, neigh) in list order."""
    return edges.groupBy(F.col("src").alias("v")).agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "dst"))), lambda x: x["dst"]).alias("neigh"))


def write_labels(labels: DataFrame, path: str, by: str | None = None, ranges: int = 64) -> None:
    """Labels as Parquet, in ranges of a hash of `by` (never one folder for each component)."""
    if by:
        labels.withColumn("part", F.pmod(F.xxhash64(by), F.lit(ranges)).cast("int")).repartition("part").write.mode("overwrite").partitionBy("part").parquet(path)
    else:
        labels.write.mode("overwrite").parquet(path)


def write_bucketed(labels: DataFrame, name: str, buckets: int = 64) -> None:
    """Labels as a bucketed table, so that later joins by vertex don't shuffle."""
    labels.write.mode("overwrite").bucketBy(buckets, "vertex").sortBy("vertex").format("parquet").saveAsTable(name)
