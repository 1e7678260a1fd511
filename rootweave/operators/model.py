"""The graph as DataFrames: canonical edges, vertices, and the checks at the door."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.types import IntegralType


class BadGraph(ValueError):
    """The input can't be read as a graph of integer ids."""


@dataclass
class Result:
    """Labels (vertex, component), the rounds taken and what was counted in each."""

    labels: DataFrame
    rounds: int = 0
    metrics: list[dict] = field(default_factory=list)


def check(df: DataFrame, *names: str) -> None:
    """Each name is a column of integer ids."""
    for n in names:
        if n not in df.columns:
            raise BadGraph(f"no column {n} among {df.columns}")
        if not isinstance(df.schema[n].dataType, IntegralType):
            raise BadGraph(f"{n} is {df.schema[n].dataType.simpleString()}, not an integer; see ids.encode")


def oriented(edges: DataFrame, src: str = "src", dst: str = "dst", pos: str | None = None) -> DataFrame:
    """Every edge from its smaller to its larger end, row by row; loops and edges without an end go, repeats stay."""
    check(edges, src, dst)
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    pairs = edges.select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi"), a.alias("a"), b.alias("b"), *([F.col(pos).cast("long").alias("pos")] if pos else []))
    return pairs.filter("a <> b").drop("a", "b")


def canonicalise(edges: DataFrame, src: str = "src", dst: str = "dst", pos: str | None = None) -> DataFrame:
    """Each undirected edge once, from the smaller to the larger end.

    With pos, each edge keeps its smallest place in the list order.
    """
    pairs = oriented(edges, src, dst, pos)
    return pairs.groupBy("lo", "hi").agg(F.min("pos").alias("pos")) if pos else pairs.distinct()


def vertices_of(edges: DataFrame, vertices: DataFrame | None = None, name: str = "v") -> DataFrame:
    """All vertices: those given, or else the ends of the edges."""
    if vertices is not None:
        name = name if name in vertices.columns else vertices.columns[0]
        check(vertices, name)
        return vertices.select(F.col(name).cast("long").alias("v")).filter("v is not null").distinct()
    return edges.select(F.explode(F.array("lo", "hi")).alias("v")).distinct()


def both_ways(edges: DataFrame) -> DataFrame:
    """Two directed rows for each edge, as traversals and propagation need them."""
    return edges.select(F.explode(F.array(F.struct(F.col("lo").alias("a"), F.col("hi").alias("b")), F.struct(F.col("hi").alias("a"), F.col("lo").alias("b")))).alias("e")).select("e.a", "e.b")


def induce(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """The edges that have both ends among the vertices."""
    return edges.join(vertices.select(F.col("v").alias("lo")), "lo", "left_semi").join(vertices.select(F.col("v").alias("hi")), "hi", "left_semi").select("lo", "hi")


def where(edges: DataFrame, condition: Column | str) -> DataFrame:
    return edges.filter(condition)
