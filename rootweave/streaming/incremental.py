"""Graphs that grow: labels kept up to date from a stream of edges, and graphs of time windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators.engine import connected_components
from ..operators.model import canonicalise
from ..sources.tables import shared_dir


class Incremental:
    """Insert-only components: a batch looks only at the components of its own edges.

    Each version of the labels is a whole table in the state folder, named by its
    batch: a batch that runs again starts from the version before it and overwrites
    its own, and a new run with the same folder and checkpoint goes on where the last
    one ended. Writing a version costs one pass over all labels.
    """

    def __init__(self, spark: SparkSession, state: str):
        self.spark, self.state = spark, state.rstrip("/")

    def versions(self) -> list[int]:
        """The batches whose labels are whole in the state folder, also those of earlier runs."""
        jvm = self.spark._jvm
        folder = jvm.org.apache.hadoop.fs.Path(self.state)
        fs = folder.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(folder):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(folder)]
        return sorted(int(n[1:]) for n in names if n[1:].isdigit() and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{self.state}/{n}/_SUCCESS")))

    def labels(self, before: int | None = None) -> DataFrame:
        """The labels after the last batch, or after the last one before a batch."""
        known = [v for v in self.versions() if before is None or v < before]
        if not known:
            return self.spark.createDataFrame([], "vertex long, component long")
        return self.spark.read.schema("vertex long, component long").parquet(f"{self.state}/v{known[-1]}")

    def add(self, batch: DataFrame, batch_id: int) -> DataFrame:
        """Take in a batch of edges (src, dst); returns the merges (old, new) it caused."""
        edges = canonicalise(batch)
        ends = edges.select(F.explode(F.array("lo", "hi")).alias("vertex")).distinct()
        before = self.labels(batch_id)
        known = ends.join(before, "vertex", "left").select("vertex", F.coalesce("component", "vertex").alias("component"))
        low, high = known.select(F.col("vertex").alias("lo"), F.col("component").alias("src")), known.select(F.col("vertex").alias("hi"), F.col("component").alias("dst"))
        between = edges.join(low, "lo").join(high, "hi").select("src", "dst")
        merged = connected_components(between).labels.filter("vertex <> component").select(F.col("vertex").alias("old"), F.col("component").alias("new"))
        everyone = before.unionByName(known.join(before, "vertex", "left_anti"))
        after = everyone.join(merged.withColumnRenamed("old", "component"), "component", "left").select("vertex", F.coalesce("new", "component").alias("component"))
        after.write.mode("overwrite").parquet(f"{self.state}/v{batch_id}")
        return merged

    def run(self, stream: DataFrame, checkpoint: str) -> DataFrame:
        """All that the stream has now; returns the labels after it."""
        query = stream.writeStream.foreachBatch(lambda df, i: self.add(df, i) and None).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        query.awaitTermination()
        return self.labels()


def replayed(df: DataFrame, tag: str, files: int = 4) -> DataFrame:
    """df as a stream that comes in `files` batches."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}"
    df.repartition(files).write.mode("overwrite").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def to_table(stream: DataFrame, tag: str, mode: str = "complete") -> DataFrame:
    """Run what is there and return the table that the stream's output makes."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/{tag}"
    path, how = f"{base}/out", "overwrite" if mode == "complete" else "append"
    query = stream.writeStream.outputMode(mode).foreachBatch(lambda df, i: df.write.mode(how).parquet(path)).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Session windows of a stream of (user_id, ts): start, end and events of each."""
    return events.withWatermark("ts", "1 day").groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))


def windowed_graph(events: DataFrame, width: int = 86_400) -> tuple[DataFrame, DataFrame]:
    """Users who act together (type, 300 s) as a graph within each time window: ids are window * 2^40 + user, for users from 0 to 2^40 - 1."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = events.select(F.floor(t / (width * 1_000_000)).alias("w"), F.floor(t / 300_000_000).alias("b"), "event_type", "user_id")
    rows = rows.withColumn("v", F.when(F.col("user_id").between(0, (1 << 40) - 1), F.col("w") * (1 << 40) + F.col("user_id")).otherwise(F.raise_error(F.lit("user_id out of range"))))
    first = rows.groupBy("w", "b", "event_type").agg(F.min("v").alias("src"))
    return rows.join(first, ["w", "b", "event_type"]).select("src", F.col("v").alias("dst")).distinct(), rows.select("v").distinct()


def deduplicated(events: DataFrame, *keys: str, delay: str = "3650 days") -> DataFrame:
    """Each event once, told apart by keys, within the watermark's delay of column ts."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(list(keys))


def sliding(events: DataFrame, width: str = "1 day", step: str = "12 hours") -> DataFrame:
    """(window, n): events of each sliding window."""
    return events.withWatermark("ts", "1 day").groupBy(F.window("ts", width, step)).agg(F.count(F.lit(1)).alias("n"))


def running(events: DataFrame, key: str = "user_id") -> DataFrame:
    """(key, n, last_us): state kept for each key, one row for each key of a batch."""
    import pandas as pd

    def step(k, frames, state):
        n, last = state.get if state.exists else (0, 0)
        for f in frames:
            n, last = n + len(f), max([last, *f["us"].tolist()])
        state.update((n, last))
        yield pd.DataFrame({key: [k[0]], "n": [n], "last_us": [last]})

    rows = events.select(key, F.unix_micros("ts").alias("us"))
    return rows.groupBy(key).applyInPandasWithState(step, f"{key} long, n long, last_us long", "n long, last_us long", "update", "NoTimeout")
