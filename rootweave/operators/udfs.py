"""SQL and grouped surfaces of the kernel."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T
from pyspark.sql.functions import pandas_udf, udtf

from ..sources.tables import workers
from .kernel import contract


def component_of_group(edges: DataFrame, group: str) -> DataFrame:
    """Components within each group (a user, a conversation): (group, vertex, component)."""
    workers(edges.sparkSession)

    def run(key: tuple, rows: pa.Table) -> pa.Table:
        ids, root = contract(rows.column("lo").to_numpy(), rows.column("hi").to_numpy())
        return pa.table({group: pa.array([key[0].as_py()] * len(ids), rows.schema.field(group).type), "vertex": ids, "component": root})

    kind = edges.schema[group].dataType.simpleString()
    return edges.select(group, "lo", "hi").groupBy(group).applyInArrow(run, f"{group} {kind}, vertex long, component long")


def merge_forests(a: DataFrame, b: DataFrame, bucket: str = "bucket") -> DataFrame:
    """Two forests, bucket by bucket, into one of each bucket."""
    workers(a.sparkSession)
    a, b = (f.select(*[F.col(c).alias(c) for c in (bucket, "lo", "hi")]) for f in (a, b))  # the two may share columns

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        lo, hi = (np.concatenate([t.column(n).to_numpy() for t in (x, y)]) for n in ("lo", "hi"))
        ids, root = contract(lo, hi)
        return pa.table({"lo": root[root != ids], "hi": ids[root != ids]})

    return a.groupBy(bucket).cogroup(b.groupBy(bucket)).applyInArrow(run, "lo long, hi long")


@pandas_udf(T.ArrayType(T.StructType([T.StructField("lo", T.LongType()), T.StructField("hi", T.LongType())])))
def forest_agg(lo: pd.Series, hi: pd.Series) -> list:
    """A forest of a group's edges, as an aggregate. A group is held whole: for small ones only."""
    ids, root = contract(lo.to_numpy(), hi.to_numpy())
    return [{"lo": int(a), "hi": int(b)} for a, b in zip(root, ids, strict=True) if a != b]


@udtf(returnType="vertex: bigint, component: bigint")
class LocalComponents:
    """cc_local(TABLE(edges) PARTITION BY ...): components of each partition's edges (lo, hi)."""

    def __init__(self):
        self.parent: dict[int, int] = {}

    def root(self, v: int) -> int:
        p = self.parent
        p.setdefault(v, v)
        while p[v] != v:
            p[v] = v = p[p[v]]
        return v

    def eval(self, row):
        a, b = self.root(row["lo"]), self.root(row["hi"])
        self.parent[max(a, b)] = min(a, b)

    def terminate(self):
        for v in sorted(self.parent):
            yield v, self.root(v)


def register(spark: SparkSession) -> None:
    workers(spark)
    spark.udtf.register("cc_local", LocalComponents)


def local_by_udtf(edges: DataFrame, bucket: str) -> DataFrame:
    register(edges.sparkSession)
    return edges.sparkSession.sql(f"SELECT t.vertex, t.component FROM cc_local(TABLE(SELECT lo, hi, {bucket} FROM {{edges}}) PARTITION BY {bucket}) t", edges=edges)
