"""Exact top-k inner products by block-at-a-time pruning.

Vectors become integers and lie in blocks of neighbouring ids. A block keeps, for
each dimension, its largest and smallest component; a query's bound for a block is
the sum over dimensions of the larger product. Each task holds some blocks as
forward indexes (matrices), orders them by bound for each query and scores block
after block until the bound falls below the query's k-th score there; partial
lists meet per query.

The queries travel in packed chunks to the groups of blocks, so rows stay few: one
for each chunk and group.

Vectors that are null or empty, or hold null or non-finite components, take no
part. A vector with a length other than the query's is scored over the shorter.
A repeated id counts as another row; a query's own rows are never its candidates.
Ties go to the smaller id. Components whose products could pass 2^53 are scored
with 64-bit integers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..sources.tables import plan_bytes, table, workers
from .textblocks import pack, unpack

#: Vectors in a block and queries in a chunk.
BLOCK, CHUNK = 256, 1024
#: File bytes of vectors in a group of blocks that a task holds.
GROUP = 4 << 20


def quantised(vectors: DataFrame, key: str, vector: str, scale: int) -> DataFrame:
    """(id, x): integer vectors of the rows that take part."""
    v = F.col(vector)
    finite = F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf"))), F.lit(False))
    return vectors.filter(F.col(key).isNotNull() & finite & (F.size(v) > 0)).select(F.col(key).cast("long").alias("id"), F.transform(v, lambda x: F.floor(x.cast("double") * scale)).alias("x"))


def matrix(lists: pa.Array) -> np.ndarray:
    """Rows padded with zeros to one width."""
    size = np.diff(lists.offsets.to_numpy())
    out = np.zeros((len(lists), size.max(initial=0)), np.int64)
    at = np.arange(out.shape[1])[None, :] < size[:, None]
    out[at] = lists.flatten().to_numpy(zero_copy_only=False)
    return out


def packed(rows: int, group: int):
    """For mapInArrow: (id, x) in, (bucket, part) out: chunks of rows as matrices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, rows):
                part = batch.slice(i, rows)
                x = matrix(part.column(1))
                ids = part.column(0).to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array([int(ids[0]) // rows % group]), pa.array([pack(ids, np.array(x.shape), narrow(x))], pa.binary())], ["bucket", "part"])

    return run


def narrow(x: np.ndarray) -> np.ndarray:
    """x in the narrowest integers that hold it."""
    low, high = int(x.min(initial=0)), int(x.max(initial=0))
    return x.astype(next(k for k in (np.int8, np.int16, np.int32, np.int64) if np.iinfo(k).min <= low and high <= np.iinfo(k).max))


def opened(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    ids, shape, x = unpack(blob)
    shape = np.frombuffer(shape, np.int64)
    return np.frombuffer(ids, np.int64), np.frombuffer(x, f"i{len(x) // max(1, int(shape.prod()))}" if len(x) else np.int8).reshape(shape)


def width(x: np.ndarray, d: int) -> np.ndarray:
    return x if x.shape[1] == d else np.pad(x, ((0, 0), (0, d - x.shape[1])))


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    return np.lexsort((ids, -scores))[:k]


class Blocks:
    """Vectors in order of id, in blocks with the largest and smallest component of each dimension."""

    def __init__(self, ids: np.ndarray, data: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.data = ids[order], data[order]
        self.cuts = np.arange(0, len(ids), BLOCK)
        self.top, self.low = np.maximum.reduceat(self.data, self.cuts), np.minimum.reduceat(self.data, self.cuts)
        self.largest = max(abs(int(self.top.max(initial=0))), abs(int(self.low.min(initial=0))))
        self.visited = 0
        self.held: dict = {}

    def of(self, kind: type, d: int) -> list[np.ndarray]:
        """The vectors and bounds as numbers of a kind, `d` wide; made once."""
        if (kind, d) not in self.held:
            self.held = {(kind, d): [width(m, d).astype(kind) for m in (self.data, self.top, self.low)]}
        return self.held[kind, d]

    def best(self, q_ids: np.ndarray, q: np.ndarray, k: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The ids and scores of each query's k best: block after block by bound, until the bound falls below the k-th score."""
        d = max(self.data.shape[1], q.shape[1])
        q = width(q, d)
        most = max(abs(int(q.max(initial=0))), abs(int(q.min(initial=0))))
        kind = np.float64 if most * self.largest * d < 2**53 else np.int64
        x, hi, lo = self.of(kind, d)
        q = q.astype(kind)
        bound = np.maximum(q, 0) @ hi.T + np.minimum(q, 0) @ lo.T
        visit = np.argsort(-bound, axis=1, kind="stable")
        for i in range(len(q)):
            kth, got_ids, got, at = None, np.zeros(0, np.int64), np.zeros(0, kind), 0
            turn = visit[i]
            while at < len(turn) and (kth is None or bound[i, turn[at]] >= kth):
                blocks = [b for b in turn[at : at + 4] if kth is None or bound[i, b] >= kth]
                self.visited += len(blocks)
                at += 4
                take = np.concatenate([np.arange(self.cuts[b], min(self.cuts[b] + BLOCK, len(self.ids))) for b in blocks])
                take = take[self.ids[take] != q_ids[i]]
                got_ids, got = np.concatenate([got_ids, self.ids[take]]), np.concatenate([got, x[take] @ q[i]])
                if len(got) > k:
                    keep = best(got_ids, got, k)
                    got_ids, got = got_ids[keep], got[keep]
                if len(got) == k:
                    kth = got.min()
            yield got_ids, got.astype(np.int64)


def search(k: int):
    """For cogrouped applyInArrow: chunks of queries and blocks of vectors in, each query's k best of these blocks out."""

    def run(asked: pa.Table, held: pa.Table) -> pa.Table:
        out: list[list[np.ndarray]] = [[np.zeros(0, np.int64)] for _ in range(3)]
        parts = [opened(p.as_py()) for p in held.column("part")]
        if parts:
            d = max(x.shape[1] for _, x in parts)
            blocks = Blocks(np.concatenate([i for i, _ in parts]), np.concatenate([width(x, d) for _, x in parts]))
        for chunk in asked.column("part") if parts else []:
            q_ids, q = opened(chunk.as_py())
            for query, (ids, scores) in zip(q_ids.tolist(), blocks.best(q_ids, q, k), strict=True):
                for to, v in zip(out, (np.full(len(ids), query), ids, scores), strict=True):
                    to.append(v)
        return pa.table({n: np.concatenate(x) for n, x in zip(("query_id", "vec_id", "score"), out, strict=True)})

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, *, key: str = "vec_id", vector: str = "embedding", scale: int = 64) -> DataFrame:
    """(query_id, rank, vec_id, score): exact, for every query against all rows."""
    workers(vectors.sparkSession)
    n = max(1, min(1 << 16, plan_bytes(vectors) // GROUP + 8))
    held = quantised(vectors, key, vector, scale).repartitionByRange(n, "id").sortWithinPartitions("id").mapInArrow(packed(BLOCK, n), "bucket long, part binary")
    asked = quantised(queries, key, vector, scale).mapInArrow(packed(CHUNK, 1), "bucket long, part binary")
    asked = asked.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("bucket"), "part")
    found = asked.groupBy("bucket").cogroup(held.groupBy("bucket")).applyInArrow(search(k), "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.select("query_id", rank.alias("rank"), "vec_id", "score").filter(F.col("rank") <= k)


def op6_block_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return top_k(rows, rows.filter(F.col("vec_id") % 20 == 0), 20)


QUERIES = {"op6_block_topk": op6_block_topk}
ORACLES = {
    "op6_block_topk": """
WITH x AS (SELECT vec_id, list_transform(embedding, lambda c: floor(64 * c::DOUBLE)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c::DOUBLE))) = 0)
SELECT * FROM (
  SELECT q.vec_id AS query_id, (row_number() OVER (PARTITION BY q.vec_id ORDER BY list_inner_product(q.v, d.v) DESC, d.vec_id))::INTEGER AS rank, d.vec_id AS vec_id, list_inner_product(q.v, d.v)::BIGINT AS score
  FROM x q JOIN x d ON q.vec_id <> d.vec_id WHERE q.vec_id % 20 = 0)
WHERE rank <= 20
""",
}
