"""The three phases over DataFrames: start values, jump and hook, flatten.

A parent table has one row (v, p) for each vertex; p <= v, and p = v at roots. The
tables are immutable: a round reads one version and makes the next, so there are
no races, and what a lost swap is elsewhere is here an edge that lost the election
of its larger root and stays for the next round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..sources.tables import written


def start(edges: DataFrame, vertices: DataFrame, kind: str = "first_smaller") -> DataFrame:
    """Each vertex points to itself, to its smallest neighbour or to its first smaller one.

    First means smallest pos; without list order the smallest neighbour is the first.
    """
    if kind == "own_id":
        return vertices.select("v", F.col("v").alias("p"))
    first = F.min_by("lo", F.struct("pos", "lo")) if kind == "first_smaller" and "pos" in edges.columns else F.min("lo")
    given = edges.groupBy(F.col("hi").alias("v")).agg(first.alias("p"))
    return vertices.join(given, "v", "left").select("v", F.coalesce("p", "v").alias("p"))


def jump(parent: DataFrame) -> DataFrame:
    """Every vertex to its grandparent: one self-join."""
    up = parent.select(F.col("v").alias("p"), F.col("p").alias("g"))
    return parent.join(up, "p").select("v", F.col("g").alias("p"))


def unsettled(parent: DataFrame) -> int:
    """Vertices whose parent isn't a root."""
    inner = parent.filter("p <> v").select(F.col("v").alias("p"))
    return parent.filter("p <> v").join(inner, "p", "left_semi").count()


def flatten(parent: DataFrame, kind: str = "single", tag: str = "flat") -> tuple[DataFrame, int]:
    """Every vertex to its root; and how many self-joins that took.

    skip and full double whole paths; single carries on with the unfinished rows only.
    """
    joins = 0
    if kind != "single":
        while unsettled(parent):
            parent = written(jump(parent), tag)
            joins += 1
        return parent, joins
    done, rest = None, parent
    while True:
        up = rest.select(F.col("v").alias("p"), F.col("p").alias("g"))
        if done is not None:
            up = up.unionByName(done.select(F.col("v").alias("p"), F.col("p").alias("g")))
        stepped = written(rest.join(up, "p").select("v", F.col("g").alias("p"), (F.col("g") == F.col("p")).alias("fixed")), tag)
        joins += 1
        fixed = stepped.filter("fixed").select("v", "p")
        done = fixed if done is None else done.unionByName(fixed)
        rest = stepped.filter("not fixed").select("v", "p")
        if rest.isEmpty():
            return done, joins


def climb(edges: DataFrame, parent: DataFrame) -> tuple[DataFrame, int]:
    """(v, p): the root of every end of the edges, and how many joins the walk took; the parent table stays as it is."""
    at, joins = edges.select(F.explode(F.array("lo", "hi")).alias("v")).distinct().select("v", F.col("v").alias("r")), 0
    up = parent.select(F.col("v").alias("r"), F.col("p").alias("g"))
    while True:
        at, joins = written(at.join(up, "r").select("v", F.col("g").alias("r"), (F.col("g") != F.col("r")).alias("moved")), "walk"), joins + 1
        if at.filter("moved").isEmpty():
            return at.select("v", F.col("r").alias("p")), joins
        at = at.select("v", "r")


def pointed(parent: DataFrame, roots: DataFrame) -> DataFrame:
    """The parent table with the vertices of roots (v, p) pointing straight at their root."""
    return parent.join(roots.withColumnRenamed("p", "r"), "v", "left").select("v", F.coalesce("r", "p").alias("p"))


def relabel(edges: DataFrame, parent: DataFrame) -> DataFrame:
    """Edges between the parents of their ends; those inside one tree are retired."""
    low, high = parent.select(F.col("v").alias("lo"), F.col("p").alias("a")), parent.select(F.col("v").alias("hi"), F.col("p").alias("b"))
    got = edges.select("lo", "hi").join(low, "lo").join(high, "hi").filter("a <> b")
    return got.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).distinct()


def elect(edges: DataFrame) -> DataFrame:
    """For each larger end the smallest smaller end: (v, q)."""
    return edges.groupBy(F.col("hi").alias("v")).agg(F.min("lo").alias("q"))


def hook(parent: DataFrame, edges: DataFrame, won: DataFrame | None = None) -> DataFrame:
    """Point each larger root to the smaller end that won it; other parents never change here."""
    return parent.join(elect(edges) if won is None else won, "v", "left").select("v", F.when(F.col("p") == F.col("v"), F.coalesce("q", "p")).otherwise(F.col("p")).alias("p"))
