"""What follows from hooking: spanning forests, the lightest one included."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..sources.tables import workers, written
from . import phases, vectors as near
from .engine import connected_components
from .model import canonicalise, oriented
from .vectors import by_length


def spanning_forest(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Original edges that hooked: (lo, hi), one for each vertex that stopped being a root."""
    parent = written(vertices.select("v", F.col("v").alias("p")), "parent")
    chosen = []
    live = edges.select("lo", "hi", F.col("lo").alias("x"), F.col("hi").alias("y"))
    while True:
        low, high = parent.select(F.col("v").alias("lo"), F.col("p").alias("a")), parent.select(F.col("v").alias("hi"), F.col("p").alias("b"))
        live = live.join(low, "lo").join(high, "hi").filter("a <> b")
        live = written(live.groupBy(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).agg(F.min(F.struct("x", "y")).alias("e")).select("lo", "hi", "e.x", "e.y"), "live")
        if live.isEmpty():
            break
        won = written(live.groupBy(F.col("hi").alias("v")).agg(F.min(F.struct("lo", "x", "y")).alias("e")).select("v", F.col("e.lo").alias("q"), "e.x", "e.y"), "won")
        chosen.append(won.select(F.col("x").alias("lo"), F.col("y").alias("hi")))
        hooked = parent.join(won.select("v", "q"), "v", "left").select("v", F.coalesce("q", "p").alias("p"))
        parent = phases.flatten(written(hooked, "parent"), "skip")[0]
    if not chosen:
        return edges.select("lo", "hi").limit(0)
    out = chosen[0]
    for c in chosen[1:]:
        out = out.unionByName(c)
    return out


def min_spanning_forest(edges: DataFrame, vertices: DataFrame, weight: str = "weight") -> DataFrame:
    """(lo, hi, w) of the lightest spanning forest: every component takes its lightest edge out, round by round."""
    live = written(edges.select(F.col("lo").alias("x"), F.col("hi").alias("y"), F.col(weight).alias("w"), F.col("lo").alias("a"), F.col("hi").alias("b")), "live")
    chosen = None
    while not live.isEmpty():
        ends = live.select(F.explode(F.array("a", "b")).alias("c"), F.struct("w", "x", "y").alias("e"), "a", "b")
        best = written(ends.groupBy("c").agg(F.min_by(F.struct("e", "a", "b"), "e").alias("m")).select("m.e.w", "m.e.x", "m.e.y", "m.a", "m.b").distinct(), "best")
        picked = best.select("x", "y", "w")
        chosen = picked if chosen is None else chosen.unionByName(picked)
        to = written(connected_components(best, src="a", dst="b").labels, "to")
        low, high = to.select(F.col("vertex").alias("a"), F.col("component").alias("p")), to.select(F.col("vertex").alias("b"), F.col("component").alias("q"))
        live = written(live.join(low, "a").join(high, "b").filter("p <> q").select("x", "y", "w", F.col("p").alias("a"), F.col("q").alias("b")), "live")
    if chosen is None:
        return edges.select("lo", "hi", F.col(weight).alias("w")).limit(0)
    return chosen.select(F.col("x").alias("lo"), F.col("y").alias("hi"), "w").distinct()


def lsh_pairs(vectors: DataFrame, key: str, vector: str, threshold: float, planes: int = 5, bands: int = 32, seed: int = 1) -> DataFrame:
    """Pairs of vectors of cosine >= threshold that share a band of sign hashes; exact check, approximate search.

    Signs agree with odds p = 1 - acos(cosine) / pi, so a pair is found with odds
    1 - (1 - p ** planes) ** bands: by default at least 0.95 from cosine 0.38 on.
    """
    rng = np.random.default_rng(seed)
    width = vectors.select(F.max(F.size(vector))).first()[0] or 0
    # the draws of a plane follow one another, planes in order of (band, sign)
    normal = rng.standard_normal((bands * planes, width))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = np.zeros((batch.num_rows, bands), np.int64)
            for rows, x in by_length(batch.column(1)).values():
                signs = ~(x @ normal[:, : x.shape[1]].T < 0)
                h[rows] = (signs.reshape(len(rows), bands, planes) << np.arange(planes)).sum(axis=2) + (np.arange(bands) << planes)
            flat = pa.array(h.reshape(-1))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.ListArray.from_arrays(pa.array(np.arange(len(h) + 1, dtype=np.int32) * bands), flat)], ["v", "x", "bands"])

    workers(vectors.sparkSession)
    kept = vectors.filter(F.col(key).isNotNull() & F.forall(vector, lambda c: c.isNotNull())).select(F.col(key).cast("long").alias("v"), F.col(vector).cast("array<double>").alias("x"))
    banded = written(kept.mapInArrow(run, "v long, x array<double>, bands array<long>"), "bands")
    most = banded.select(F.explode("bands").alias("g")).groupBy("g").count().agg(F.max("count")).first()[0] or 0
    return near.pairs(banded, "v", "x", threshold, F.col("bands"), most).distinct()


def start_depths(parent: DataFrame) -> DataFrame:
    """(v, depth): steps from each vertex to its root, by doubling."""
    table_ = parent.select("v", "p", F.when(F.col("v") == F.col("p"), 0).otherwise(1).cast("long").alias("depth"))
    while True:
        up = table_.select(F.col("v").alias("p"), F.col("p").alias("g"), F.col("depth").alias("more"))
        step = written(table_.join(up, "p").select("v", F.col("g").alias("p"), (F.col("depth") + F.col("more")).alias("depth"), (F.col("more") > 0).alias("moved")), "depth")
        if step.filter("moved").isEmpty():
            return step.select("v", "depth")
        table_ = step.select("v", "p", "depth")


def degrees(vertices: DataFrame, rows: DataFrame, kind: str = "edges") -> DataFrame:
    """(v, d, own) of the vertices (v) and of all ends: a vertex, its degree, and whether it is listed.

    kind says what the rows are: "edges" (src, dst) in any form, "pairs" (src, dst) that
    hold every undirected edge once, or "degrees" (v, d), perhaps in parts.
    """
    listed = vertices.select(F.col("v").cast("long").alias("v"), F.lit(0).cast("long").alias("d"), F.lit(True).alias("own"))
    if kind == "degrees":
        ends = rows.select("v", "d")
    else:
        pairs = canonicalise(rows) if kind == "edges" else oriented(rows)
        ends = pairs.select(F.explode(F.array("lo", "hi")).alias("v"), F.lit(1).cast("long").alias("d"))
    return listed.unionAll(ends.withColumn("own", F.lit(False))).groupBy("v").agg(F.sum("d").alias("d"), F.max("own").alias("own"))


def profile(degrees: DataFrame) -> DataFrame:
    """Over the listed vertices n, directed m, smallest, mean and largest degree, isolated vertices."""
    return degrees.filter("own").agg(F.count(F.lit(1)).alias("n"), F.sum("d").alias("m"), F.min("d").alias("d_min"), F.round(F.avg("d"), 4).alias("d_avg"), F.max("d").alias("d_max"), F.count_if(F.col("d") == 0).alias("isolated"))
