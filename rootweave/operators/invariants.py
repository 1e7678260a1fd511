"""What must hold of any labels, as DataFrames that are empty when it does."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def _ends(labels: DataFrame, edges: DataFrame) -> DataFrame:
    x = labels.select(F.col("vertex").alias("lo"), F.col("component").alias("a"))
    y = labels.select(F.col("vertex").alias("hi"), F.col("component").alias("b"))
    return edges.select("lo", "hi").join(x, "lo").join(y, "hi")


def torn_edges(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges whose ends have different labels."""
    return _ends(labels, edges).filter("a <> b").select("lo", "hi")


def not_smallest(labels: DataFrame) -> DataFrame:
    """Components whose label isn't their smallest vertex."""
    return labels.groupBy("component").agg(F.min("vertex").alias("least")).filter("component <> least")


def not_fixed(labels: DataFrame) -> DataFrame:
    """Labels that aren't their own label."""
    own = labels.select(F.col("vertex").alias("component"), F.col("component").alias("of_it"))
    return labels.select("component").distinct().join(own, "component", "left").filter("of_it is null or of_it <> component")


def rising(parent: DataFrame) -> DataFrame:
    """Vertices whose parent is larger."""
    return parent.filter("p > v")
