"""Load balance by degree: low, mid and high bins, salted and broadcast joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .model import both_ways

LOW, HIGH = 16, 352
#: Hubs whose parents may be broadcast, 16 bytes each.
MOST_HUBS = 200_000


def degrees(edges: DataFrame) -> DataFrame:
    return both_ways(edges).groupBy(F.col("a").alias("v")).agg(F.count(F.lit(1)).alias("degree"))


def worklist(edges: DataFrame, bins: tuple[int, int] = (LOW, HIGH)) -> DataFrame:
    """(v, degree, bin): one table that every bin filters."""
    kind = F.when(F.col("degree") <= bins[0], "low").when(F.col("degree") <= bins[1], "mid").otherwise("high")
    return degrees(edges).withColumn("bin", kind)


def three_lists(edges: DataFrame, bins: tuple[int, int] = (LOW, HIGH)) -> DataFrame:
    """The same from three separate lists (the older way)."""
    d = degrees(edges)
    parts = [d.filter(F.col("degree") <= bins[0]).withColumn("bin", F.lit("low")), d.filter(F.col("degree").between(bins[0] + 1, bins[1])).withColumn("bin", F.lit("mid")), d.filter(F.col("degree") > bins[1]).withColumn("bin", F.lit("high"))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def salted_min(edges: DataFrame, salt: int) -> DataFrame:
    """Smallest lower end of each vertex, in two stages over (hi, salt)."""
    salted = edges.withColumn("s", F.pmod(F.xxhash64("lo"), F.lit(salt)))
    return salted.groupBy("hi", "s").agg(F.min("lo").alias("lo")).groupBy(F.col("hi").alias("v")).agg(F.min("lo").alias("q"))


def lookup(edges: DataFrame, end: str, parent: DataFrame, out: str, hubs: DataFrame, few: bool, salt: int) -> DataFrame:
    """Join an end of the edges with its parent: hubs by broadcast while they are few, else salted."""
    p = parent.select(F.col("v").alias(end), F.col("p").alias(out))
    hub = hubs.select(F.col("v").alias(end))
    if few:
        hub = F.broadcast(hub)
    cold = edges.join(hub, end, "left_anti").join(p, end)
    warm = edges.join(hub, end, "left_semi")
    their = p.join(hub, end, "left_semi")
    if few:
        return cold.unionByName(warm.join(F.broadcast(their), end))
    salts = their.withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    return cold.unionByName(warm.withColumn("s", F.pmod(F.xxhash64("lo", "hi"), F.lit(salt)).cast("int")).join(salts, [end, "s"]).drop("s"))


def relabel(edges: DataFrame, parent: DataFrame, bins: tuple[int, int], salt: int) -> DataFrame:
    """As phases.relabel, with the vertices of the high bin handled apart."""
    hubs = worklist(edges, bins).filter("bin = 'high'").select("v")
    few = hubs.count() <= MOST_HUBS
    got = lookup(lookup(edges.select("lo", "hi"), "lo", parent, "a", hubs, few, salt), "hi", parent, "b", hubs, few, salt).filter("a <> b")
    return got.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).distinct()
