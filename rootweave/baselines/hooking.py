"""Hook-and-jump methods that go over their edges round by round."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..operators import phases
from ..operators.engine import merge_tree, relational, with_vertices
from ..operators.phases import hook, relabel, start
from ..sources.tables import workers, written


def _named(parent: DataFrame) -> DataFrame:
    return phases.flatten(parent, "single")[0].select(F.col("v").alias("vertex"), F.col("p").alias("component"))


def hook_jump_classic(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """All edges every round: hook the larger root of each to the smaller label, then one jump."""
    parent = written(start(edges, vertices, "own_id"), "parent")
    while True:
        live = written(relabel(edges, parent), "live")
        after = written(phases.jump(hook(parent, live)), "parent")
        moved = after.join(parent.select("v", F.col("p").alias("q")), "v").filter("p <> q")
        if live.isEmpty() and moved.isEmpty():
            return _named(after)
        parent = after


def absorb(parent: DataFrame, edges: DataFrame) -> DataFrame:
    """Hook these edges until none lives; trees are flat before and after."""
    while True:
        edges = written(relabel(edges, parent), "live")
        if edges.isEmpty():
            return parent
        parent = phases.flatten(written(hook(parent, edges), "parent"), "skip")[0]


def segments(edges: DataFrame, vertices: DataFrame, k: int = 3) -> DataFrame:
    """One segment of the edges after the other, jumps in between; no outer iteration."""
    parent = written(start(edges, vertices, "own_id"), "parent")
    for i in range(k):
        parent = absorb(parent, edges.filter(F.pmod("lo", F.lit(k)) == i))
    return _named(parent)


def frontier_filter(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Hook, filter the edges inside one tree, jump in full; edges keep their own ends."""
    parent, live = written(start(edges, vertices, "own_id"), "parent"), edges.select("lo", "hi")
    while True:
        low, high = parent.select(F.col("v").alias("lo"), F.col("p").alias("a")), parent.select(F.col("v").alias("hi"), F.col("p").alias("b"))
        live = written(live.join(low, "lo").join(high, "hi").filter("a <> b"), "live")
        if live.isEmpty():
            return _named(parent)
        roots = live.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi"))
        parent = phases.flatten(written(hook(parent, roots), "parent"), "skip")[0]
        live = live.select("lo", "hi")


def root_edges_full_jump(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Edges between roots, retired when equal, with full jumping."""
    return relational(edges, vertices, "own_id", "full", "full", False, None, 32, 64).labels


def edge_once(edges: DataFrame, vertices: DataFrame, mode: str = "async", blocks: int = 3) -> DataFrame:
    """Each edge once from one side: in forests that merge, in rounds, or block by block."""
    workers(edges.sparkSession)
    if mode == "async":
        return with_vertices(merge_tree(edges, ("own_id", "full", "full")), vertices)
    if mode == "sync":
        return relational(edges, vertices, "own_id", "single", "full", False, None, 32, 64).labels
    parent = written(start(edges, vertices, "own_id"), "parent")
    for i in range(blocks):
        parent = absorb(parent, edges.filter(F.pmod(F.xxhash64("hi"), F.lit(blocks)) == i))
    return _named(parent)
