"""Pairs of vectors: every pair that the SQL has, also of odd vectors, and no rows of pairs in joins."""

import random

from rootweave.operators import extensions, vectors
from rootweave.sources.workloads import SPARK, WORKLOADS, rendered

NAN, INF = float("nan"), float("inf")
ODD = [(900, None), (901, [1.0, None, 0.0]), (902, [0.0, 0.0, 0.0]), (903, [NAN, 1.0, 0.0]), (904, [INF, 1.0, 0.0]), (905, [1.0, 0.0]), (906, [2.0, 0.1]), (None, [1.0, 0.0, 0.0]), (907, [0.380001, 0.9249845, 0.0]), (908, [1.0, 0.0, 0.0])]


def rows(n=60):
    rng = random.Random(4)
    return [*((i, [rng.gauss(0, 1) for _ in range(3)]) for i in range(n)), *ODD]


def test_pairs_are_those_of_the_sql(spark, monkeypatch):
    monkeypatch.setattr(vectors, "BLOCK", 7)
    df = spark.createDataFrame(rows(), "vec_id long, embedding array<float>")
    want = spark.sql(rendered(WORKLOADS["similarity"].edges, SPARK), embeddings=df).collect()
    got = vectors.pairs(df, "vec_id", "embedding", 0.380001).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))
    assert len(got) > 100


def test_lsh_pairs_join_no_pairs(spark):
    df = spark.createDataFrame(rows(), "vec_id long, embedding array<float>")
    got = extensions.lsh_pairs(df, "vec_id", "embedding", 0.380001)
    assert "Join" not in got._jdf.queryExecution().optimizedPlan().toString()
    found, every = {tuple(r) for r in got.collect()}, {tuple(r) for r in vectors.pairs(df, "vec_id", "embedding", 0.380001).collect()}
    assert found <= every
    assert len(found) > 0.9 * len(every)


def test_similarity_workload_has_no_join(spark, sf):
    assert "Join" not in WORKLOADS["similarity"].graph(spark, sf)[0]._jdf.queryExecution().optimizedPlan().toString()
