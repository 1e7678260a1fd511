"""Label propagation: every vertex takes the smallest label around it until none changes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..operators.model import both_ways
from ..sources.tables import workers, written


def _rounds(edges: DataFrame, vertices: DataFrame, *, changed_only: bool, jump: bool) -> tuple[DataFrame, int]:
    both = written(both_ways(edges), "both")
    labels = written(vertices.select("v", F.col("v").alias("l"), F.lit(True).alias("new")), "labels")
    rounds = 0
    while True:
        rounds += 1
        told = labels.filter("new") if changed_only else labels
        heard = both.join(told.select(F.col("v").alias("a"), "l"), "a").groupBy(F.col("b").alias("v")).agg(F.min("l").alias("m"))
        step = labels.join(heard, "v", "left").select("v", "l", F.least("l", F.coalesce("m", "l")).alias("n"))
        if jump:
            up = step.select(F.col("v").alias("n"), F.col("n").alias("g"))
            step = step.join(up, "n").select("v", "l", F.least("n", "g").alias("n"))
        labels = written(step.select("v", F.col("n").alias("l"), (F.col("n") < F.col("l")).alias("new")), "labels")
        if labels.filter("new").isEmpty():
            return labels.select(F.col("v").alias("vertex"), F.col("l").alias("component")), rounds


def propagate(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    return _rounds(edges, vertices, changed_only=False, jump=False)[0]


def propagate_jump(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """With parent pointers: after each round a label takes its own label's label."""
    return _rounds(edges, vertices, changed_only=False, jump=True)[0]


def propagate_delta(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Only changed labels travel."""
    return _rounds(edges, vertices, changed_only=True, jump=False)[0]


def worklist(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """A worklist of changed vertices, with a jump a round."""
    return _rounds(edges, vertices, changed_only=True, jump=True)[0]


def _tell(labels: pa.Table, edges: pa.Table) -> pa.Table:
    """Labels (v, l) of a range of vertices and the edges (a, b) out of it in; the smallest label each other end hears out."""
    v, l, a, b = (t.column(c).to_numpy() for t, c in ((labels, "v"), (labels, "l"), (edges, "a"), (edges, "b")))
    if not len(a):
        return pa.table({"v": a, "m": a})
    by = np.argsort(v)
    heard = l[by][np.searchsorted(v[by], a)]
    order = np.argsort(b, kind="stable")
    first = np.flatnonzero(np.diff(b[order], prepend=b[order[0]] - 1))
    return pa.table({"v": b[order][first], "m": np.minimum.reduceat(heard[order], first)})


def range_propagate(edges: DataFrame, vertices: DataFrame, each: int = 100_000) -> DataFrame:
    """Ranges of about `each` vertices, each one loop in a task over its vertices and all their neighbours."""
    workers(edges.sparkSession)
    n, low, high = vertices.agg(F.count("v"), F.min("v"), F.max("v")).first()
    if not n:
        return vertices.select(F.col("v").alias("vertex"), F.col("v").alias("component"))
    width = max(1, (high - low + 1) * each // n)
    at = lambda c: F.floor((F.col(c) - F.lit(low)) / F.lit(width)).alias("r")
    both = written(both_ways(edges).select("a", "b", at("a")), "both")
    labels = written(vertices.select("v", F.col("v").alias("l"), F.lit(True).alias("new"), at("v")), "labels")
    while True:
        heard = labels.select("v", "l", "r").groupBy("r").cogroup(both.groupBy("r")).applyInArrow(_tell, "v long, m long").groupBy("v").agg(F.min("m").alias("m"))
        labels = written(labels.join(heard, "v", "left").select("v", F.least("l", F.coalesce("m", "l")).alias("l"), F.coalesce(F.col("m") < F.col("l"), F.lit(False)).alias("new"), "r"), "labels")
        if labels.filter("new").isEmpty():
            return labels.select(F.col("v").alias("vertex"), F.col("l").alias("component"))
