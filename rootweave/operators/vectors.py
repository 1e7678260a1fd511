"""Pairs of vectors by cosine: blocks of vectors meet in tasks, as matrices.

Products of matrices of single precision rule pairs out; those that they can't, and
vectors without a finite length, are decided by sums of doubles in the order of the
components, as a SQL expression over the arrays decides them.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, functions as F

from ..sources.tables import workers

#: Vectors of a block, and numbers of a product that are held at once.
BLOCK, HELD = 2048, 1 << 17


def by_length(column: pa.Array) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Of each length the rows and their vectors as a matrix."""
    size = pc.list_value_length(column).to_numpy(zero_copy_only=False)
    flat, begin = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64), np.cumsum(size) - size
    return {d: (rows, flat[begin[rows][:, None] + np.arange(d)]) for d in np.unique(size).tolist() if len(rows := np.flatnonzero(size == d))}


def in_order(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Inner products of rows, summed in the order of the components."""
    out = np.zeros(len(x))
    for a, b in zip(x.T, y.T, strict=True):
        out += a * b
    return out


def met(v: np.ndarray, x: np.ndarray, w: np.ndarray, y: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (smaller id, larger id) of vectors x of ids v and y of ids w of at least that cosine."""
    n, m = np.sqrt(in_order(x, x)), np.sqrt(in_order(y, y))
    left, right = (x / n[:, None]).astype(np.float32), np.ascontiguousarray((y / m[:, None]).astype(np.float32).T)
    least = np.float32(threshold - 1e-5 - 4e-7 * x.shape[1])  # beyond the error of such a product
    out: list[list[np.ndarray]] = [[], []]
    step = max(1, HELD // max(1, len(w)))
    for k in range(0, len(v), step):
        low = left[k : k + step] @ right < least
        i, j = np.divmod(np.flatnonzero(~low), max(1, len(w)))
        i += k
        ok = v[i] != w[j]
        i, j = i[ok], j[ok]
        dot, first = in_order(x[i], y[j]), v[i] < w[j]
        bar = threshold * np.where(first, n[i], m[j]) * np.where(first, m[j], n[i])
        sure = (dot >= bar) | np.isnan(dot)  # SQL has NaN above all numbers
        a, b = v[i[sure]], w[j[sure]]
        out[0].append(np.minimum(a, b))
        out[1].append(np.maximum(a, b))
    return tuple(np.concatenate(o) if o else np.zeros(0, np.int64) for o in out)


def meet(threshold: float):
    """For applyInArrow: (v, x, side) of a cell in; its pairs (lo, hi) out, of sides 0 and 1, or among those of side 2."""

    def run(cell: pa.Table) -> pa.Table:
        v, side = (cell.column(c).to_numpy() for c in ("v", "side"))
        lo, hi = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        with np.errstate(all="ignore"):
            for rows, x in by_length(cell.column("x").combine_chunks()).values():
                for one, other in ((0, 1), (2, 2)):
                    a, b = (side[rows] == s for s in (one, other))
                    if not a.any() or not b.any():
                        continue
                    p, q = met(v[rows][a], x[a], v[rows][b], x[b], threshold)
                    if one == other:  # each pair was met twice
                        p, q = np.unique(np.stack([p, q]), axis=1) if len(p) else (p, q)
                    lo.append(p)
                    hi.append(q)
        return pa.table({"lo": np.concatenate(lo), "hi": np.concatenate(hi)})

    return run


def pairs(vectors: DataFrame, key: str, vector: str, threshold: float, within: Column | None = None, most: int | None = None) -> DataFrame:
    """(lo, hi) of vectors of cosine >= threshold; within: only of those that share an element of this array.

    most: how many vectors at most share an element (by default, all). Vectors that are
    null or hold a null have no pair, nor have vectors of different lengths.
    """
    workers(vectors.sparkSession)
    rows = vectors.filter(F.col(key).isNotNull() & F.col(vector).isNotNull() & F.forall(vector, lambda c: c.isNotNull()))
    blocks = (rows.count() if most is None else most) // BLOCK + 1
    if within is None:
        blocks = max(blocks, 6)  # more cells than cores
    rows = rows.select(F.col(key).cast("long").alias("v"), F.col(vector).alias("x"), (F.lit(0).cast("long") if within is None else F.explode(within)).alias("g"))
    rows = rows.withColumn("own", F.pmod(F.xxhash64("v"), F.lit(blocks)))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("other")
    side = F.when(F.col("own") < F.col("other"), 0).when(F.col("own") > F.col("other"), 1).otherwise(2).alias("side")
    cells = rows.select("*", other).select("v", "x", side, "g", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    n = min(4096, 2 * blocks * (blocks + 1)) if within is None else None
    dealt = cells.repartition(n, "g", "i", "j") if n else cells.repartition(max(64, int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "g", "i", "j")
    return dealt.groupBy("g", "i", "j").applyInArrow(meet(threshold), "lo long, hi long")
