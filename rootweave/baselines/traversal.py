"""Traversals: in one task, and breadth-first over DataFrames."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..operators.engine import with_vertices
from ..operators.kernel import Scalar, columns
from ..operators.model import both_ways
from ..sources.tables import workers, written
from .propagation import propagate


#: See reached.
WIDE = 14


def _one_task(edges: DataFrame, vertices: DataFrame, label) -> DataFrame:
    """label(n, lo, hi) -> array of the smallest member of each vertex's set, on dense ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = columns(batches, "lo", "hi")
        ids, at = np.unique(np.concatenate([lo, hi]), return_inverse=True)
        p = ids[np.asarray(label(len(ids), at[: len(lo)], at[len(lo) :]), np.int64)] if len(ids) else ids
        yield pa.RecordBatch.from_arrays([pa.array(ids[p != ids]), pa.array(p[p != ids])], ["v", "p"])

    workers(edges.sparkSession)
    return with_vertices(edges.select("lo", "hi").coalesce(1).mapInArrow(run, "v long, p long"), vertices)


def traverse_serial(edges: DataFrame, vertices: DataFrame, order: str = "bfs", layout: str = "lists") -> DataFrame:
    """From every vertex not yet seen, in order of id, mark all it reaches; no recursion."""

    def label(n, lo, hi):
        ends = np.concatenate([lo, hi])
        others = np.concatenate([hi, lo])
        by = np.argsort(ends, kind="stable")
        first = np.searchsorted(ends[by], np.arange(n + 1)).tolist()
        flat = others[by].tolist()
        near = (lambda v: flat[first[v] : first[v + 1]]) if layout == "csr" else [flat[first[v] : first[v + 1]] for v in range(n)].__getitem__
        out = [-1] * n
        for s in range(n):
            if out[s] < 0:
                out[s] = s
                todo = deque([s])
                take = todo.popleft if order == "bfs" else todo.pop
                while todo:
                    for v in near(take()):
                        if out[v] < 0:
                            out[v] = s
                            todo.append(v)
        return out

    return _one_task(edges, vertices, label)


def disjoint_sets(edges: DataFrame, vertices: DataFrame, link: str = "size") -> DataFrame:
    """One union per edge with full path shortening; linked by size or by id."""

    def label(n, lo, hi):
        p, size = list(range(n)), [1] * n

        def root(v):
            r = v
            while p[r] != r:
                r = p[r]
            while p[v] != r:
                p[v], v = r, p[v]
            return r

        for a, b in zip(lo.tolist(), hi.tolist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                if (size[a] < size[b]) if link == "size" else (a > b):
                    a, b = b, a
                p[b] = a
                size[a] += size[b]
        roots = np.array([root(v) for v in range(n)])
        least = np.full(n, n)
        np.minimum.at(least, roots, np.arange(n))
        return least[roots]

    return _one_task(edges, vertices, label)


def edge_once_serial(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Each edge once, in one task: own ids at first, every path straight to its root."""

    def label(n, lo, hi):
        k = Scalar("own_id", "full", "full")
        k.add(n, lo.tolist(), hi.tolist())
        return k.flatten()

    return _one_task(edges, vertices, label)


def reached(both: DataFrame, source: DataFrame, direction: str = "push", tag: str = "bfs") -> DataFrame:
    """(v) of all vertices that the sources reach, by frontiers.

    push: the frontier's edges; pull: the edges of all unseen vertices; auto: pull
    while the frontier holds more than 1/WIDE of all vertices.
    """
    seen = front = written(source.select("v"), tag)
    n = both.select("a").distinct().count() if direction == "auto" else 0
    while (size := front.count()):
        if direction == "pull" or size * WIDE > n > 0:
            step = both.join(seen.select(F.col("v").alias("b")), "b", "left_anti").join(front.select(F.col("v").alias("a")), "a", "left_semi").select(F.col("b").alias("v")).distinct()
        else:
            step = both.join(front.select(F.col("v").alias("a")), "a").select(F.col("b").alias("v")).distinct().join(seen, "v", "left_anti")
        front = written(step, tag)
        seen = seen.unionByName(front)
    return seen


def bfs_components(edges: DataFrame, vertices: DataFrame, direction: str = "push") -> DataFrame:
    """Breadth-first searches from the smallest vertices that are left: all of them at once that no smaller neighbour precedes.

    A search that meets one from a smaller vertex gives way to it, so each component
    ends with the search from its smallest vertex, as it would one search after the
    other; the number of steps does not grow with the number of components.
    push: the frontier's edges; pull: the edges of all vertices that the frontier may
    change; auto: pull while the frontier holds more than 1/WIDE of all vertices.
    """
    both = written(both_ways(edges), "both")
    least = both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m"))
    all_ = vertices.select("v").unionByName(least.select("v")).distinct()
    at = written(all_.join(least, "v", "left").select("v", F.when(F.col("m") < F.col("v"), F.lit(None)).otherwise(F.col("v")).alias("s")), "bfs")
    front = at.filter("s is not null")
    n = at.count() if direction == "auto" else 0
    while size := front.count():
        far = front.select(F.col("v").alias("a"), "s")
        if direction == "pull" or size * WIDE > n > 0:
            free = at.select(F.col("v").alias("b"), F.col("s").alias("held"))
            lowest = front.agg(F.min("s")).first()[0]
            met = both.join(free.filter(F.col("held").isNull() | (F.col("held") > lowest)).select("b"), "b", "left_semi").join(far, "a")
        else:
            met = both.join(far, "a")
        met = met.groupBy(F.col("b").alias("v")).agg(F.min("s").alias("t"))
        step = written(at.join(met, "v", "left").select("v", F.least("s", "t").alias("s"), F.coalesce(F.col("t") < F.coalesce("s", F.col("t") + 1), F.lit(False)).alias("new")), "bfs")
        at, front = step.select("v", "s"), step.filter("new").select("v", "s")
    return at.select(F.col("v").alias("vertex"), F.col("s").alias("component"))


def giant_then_propagate(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Search from the vertex of most neighbours, then propagate labels over what is left."""
    both = written(both_ways(edges), "both")
    hub = both.groupBy(F.col("a").alias("v")).count().orderBy(F.desc("count"), "v").limit(1)
    giant = written(reached(both, hub), "giant")
    own = giant.crossJoin(giant.agg(F.min("v").alias("component"))).select(F.col("v").alias("vertex"), "component") if not giant.isEmpty() else None
    left = edges.join(giant.select(F.col("v").alias("lo")), "lo", "left_anti")
    rest = propagate(left, vertices.join(giant, "v", "left_anti"))
    return rest if own is None else rest.unionByName(own)
