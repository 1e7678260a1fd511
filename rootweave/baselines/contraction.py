"""Contraction methods: the graph shrinks, and what its vertices became is kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..operators.model import both_ways
from ..sources.tables import written


def _smallest(groups: DataFrame) -> DataFrame:
    """(v, g) to (vertex, component): each group named by its smallest vertex."""
    least = groups.groupBy("g").agg(F.min("v").alias("component"))
    return groups.join(least, "g").select(F.col("v").alias("vertex"), "component")


def contract(edges: DataFrame, into: DataFrame) -> DataFrame:
    """Edges between what their ends (v) became (g)."""
    low, high = into.select(F.col("v").alias("lo"), F.col("g").alias("a")), into.select(F.col("v").alias("hi"), F.col("g").alias("b"))
    return edges.join(low, "lo").join(high, "hi").filter("a <> b").select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).distinct()


def _compose(known: DataFrame, into: DataFrame) -> DataFrame:
    then = into.select(F.col("v").alias("g"), F.col("g").alias("h"))
    return known.join(then, "g", "left").select("v", F.coalesce("h", "g").alias("g"))


def two_star(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """Alternating large-star and small-star rounds until the edges are stars."""
    edges, before = written(edges.select("lo", "hi"), "star"), None
    while True:
        both = both_ways(edges)
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.filter("b > a").join(least, "a").select(F.col("m").alias("lo"), F.col("b").alias("hi")).filter("lo <> hi").distinct()
        low = large.groupBy("hi").agg(F.min("lo").alias("m"))
        pairs = large.join(low, "hi")
        small = pairs.select(F.col("m").alias("lo"), F.col("lo").alias("hi")).unionByName(pairs.select(F.col("m").alias("lo"), "hi")).filter("lo <> hi").distinct()
        edges = written(small, "star")
        mark = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("lo", "hi").cast("decimal(38,0)"))).first()
        if mark == before:
            break
        before = mark
    names = edges.select(F.col("hi").alias("v"), "lo")
    return vertices.join(names, "v", "left").select(F.col("v").alias("vertex"), F.coalesce("lo", "v").alias("component"))


def random_contract(edges: DataFrame, vertices: DataFrame, seed: int = 5) -> DataFrame:
    """Every vertex joins the one around it (or itself) that a hash of the round ranks first."""
    known, r = vertices.select("v", F.col("v").alias("g")), 0
    edges = edges.select("lo", "hi")
    while not edges.isEmpty():
        r += 1
        both = both_ways(edges)
        rank = lambda c: F.struct(F.xxhash64(F.col(c), F.lit(seed), F.lit(r)).alias("r"), F.col(c).alias("g"))
        best = both.groupBy(F.col("a").alias("v")).agg(F.min(rank("b")).alias("best")).withColumn("own", rank("v"))
        into = best.select("v", F.when(F.col("own") < F.col("best"), F.col("own")).otherwise(F.col("best"))["g"].alias("g"))
        into = written(into, "into")
        edges, known = written(contract(edges, into), "contracted"), written(_compose(known, into), "known")
    return _smallest(known)


def decompose_contract(edges: DataFrame, vertices: DataFrame, beta: float = 1.0, mode: str = "hybrid", seed: int = 3) -> DataFrame:
    """Balls grown from randomly delayed centres, contracted, and so on with what is left.

    A vertex that several balls reach in the same round takes the smallest centre
    (det), or one that a hash picks (nondet); hybrid does the first on the whole
    graph and the second on contracted ones.
    """
    known, level = vertices.select("v", F.col("v").alias("g")), 0
    edges = written(edges.select("lo", "hi"), "contracted")
    while not edges.isEmpty():
        level += 1
        both = written(both_ways(edges), "both")
        unit = (F.shiftrightunsigned(F.xxhash64("v", F.lit(seed), F.lit(level)), 11).cast("double") + 1.0) / float((1 << 53) + 1)
        free = both.select(F.col("a").alias("v")).distinct().withColumn("shift", -F.log(unit) / beta)
        free = written(free.withColumn("turn", F.floor(free.agg(F.max("shift")).first()[0] - F.col("shift"))).drop("shift"), "free")
        hashed = mode == "nondet" or mode == "hybrid" and level > 1
        order = F.struct(F.xxhash64("g", F.lit(seed)), "g") if hashed else F.col("g")
        balls, front, turn = None, None, 0
        while not free.isEmpty():
            centres = free.filter(F.col("turn") <= turn).select("v", F.col("v").alias("g"))
            if front is not None:
                grown = both.join(front.select(F.col("v").alias("a"), "g"), "a").join(free.select(F.col("v").alias("b")), "b", "left_semi").groupBy(F.col("b").alias("v")).agg(F.min_by("g", order).alias("g"))
                centres = centres.join(grown, "v", "left_anti").unionByName(grown)
            front = written(centres, "front")
            balls = front if balls is None else balls.unionByName(front)
            free = written(free.join(front, "v", "left_anti"), "free")
            turn += 1
        edges, known = written(contract(edges, balls), "contracted"), written(_compose(known, balls), "known")
    return _smallest(known)


#: Session setting that ends a recursive query with an error beyond so many rows; -1: never.
ROW_LIMIT = "spark.sql.cteRecursionRowLimit"


def _unbounded(labels: DataFrame) -> DataFrame:
    """The walk's labels as a table; its rows grow with the graph, so only their depth bounds them, not the session's row limit."""
    conf = labels.sparkSession.conf
    before = conf.get(ROW_LIMIT)
    conf.set(ROW_LIMIT, "-1")
    try:
        return written(labels, "walk")
    finally:
        conf.set(ROW_LIMIT, before)


def recursive_sql(edges: DataFrame, vertices: DataFrame, depth: int = 12) -> DataFrame:
    """A recursive query over falling labels, of `depth` hops at a time and again until no edge joins two labels."""
    spark = edges.sparkSession
    both = both_ways(edges)
    start = vertices.select("v", F.col("v").alias("l"))
    while True:
        labels = spark.sql(
            f"""WITH RECURSIVE walk(v, l, d) AS (
              SELECT v, l, 0 FROM {{start}}
              UNION ALL
              SELECT e.b, w.l, w.d + 1 FROM walk w JOIN {{both}} e ON e.a = w.v WHERE w.l < e.b AND w.d < {int(depth)})
            SELECT v, min(l) AS l FROM walk GROUP BY v""",
            start=start,
            both=both,
        )
        start = _unbounded(labels)
        low, high = start.select(F.col("v").alias("lo"), F.col("l").alias("x")), start.select(F.col("v").alias("hi"), F.col("l").alias("y"))
        if edges.join(low, "lo").join(high, "hi").filter("x <> y").isEmpty():
            return start.select(F.col("v").alias("vertex"), F.col("l").alias("component"))
