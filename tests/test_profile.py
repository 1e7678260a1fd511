"""Degrees of all workloads without tables in between, and the edges that arrays give instead of SQL expressions."""

import hashlib
import random
from datetime import datetime, timedelta

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from rootweave.functions import digests
from rootweave.operators import extensions, needles
from rootweave.sources import workloads
from rootweave.sources.tables import TABLES
from rootweave.sources.workloads import WORKLOADS


def connection(folder, tables=TABLES):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet')")
    return con


def against_sql(spark, folder, name, con):
    df = entry.queries()[name](spark, str(folder))
    cols = sorted(df.columns)
    want = con.sql(entry.oracle_sql()[name]).select(*[f'"{c}"' for c in cols]).fetchall()
    assert sorted(map(repr, map(tuple, df.select(*cols).collect()))) == sorted(map(repr, want))
    return want


@pytest.mark.parametrize("name", ["graph_profile", "measure_spreads"])
def test_no_tables_in_between(spark, sf, name, monkeypatch):
    def refuse(*_):
        raise AssertionError("a table was written")

    monkeypatch.setattr("rootweave.registry.written", refuse)
    against_sql(spark, sf, name, connection(sf))


def test_hash7_is_md5():
    numbers = np.array([0, 9, 10, 12345, 10**9, 2**62, -1, -(2**63), 2**63 - 1])
    around = [("", ":0"), ("", ":16"), ("u", ""), ("abcd", ""), ("abc", "defgh"), ("", "x" * 50)]
    for (head, tail), got in zip(around, digests.hash7(numbers, around), strict=True):
        assert got.tolist() == [int(hashlib.md5(f"{head}{x}{tail}".encode()).hexdigest()[:7], 16) for x in numbers.tolist()]


def test_needles_are_all_found(monkeypatch):
    monkeypatch.setattr(needles, "HELD", 64)
    rng = random.Random(1)
    for _ in range(30):
        texts = [bytes(rng.choice(b"ab") for _ in range(rng.choice([0, 3, 20, 90, 300]))) for _ in range(20)]
        asked = [b"", b"a", (texts[3] + texts[4])[-60:], *(t[s : s + n] for n in (5, 8, 12, 16, 30, 48, 60) for t in texts for s in [rng.randrange(5)])]
        rows, which = needles.finder(asked)(np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)]))
        assert sorted(zip(rows.tolist(), which.tolist(), strict=True)) == [(i, j) for i, t in enumerate(texts) for j, x in enumerate(asked) if x in t]


@pytest.mark.parametrize("key", ["contamination", "rmat", "kron", "random"])
def test_edges_of_arrays_are_those_of_the_sql(spark, sf, key):
    got = WORKLOADS[key].graph(spark, sf)[0]
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "md5" not in plan and "Join" not in plan
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, WORKLOADS[key].spark(spark, sf, "edges").collect()))
    assert not got.isEmpty()


def test_contamination_of_odd_texts(spark, tmp_path):
    long = "a passage of a benchmark that is longer than sixty characters, and é too"
    items = [(1, long), (2, ""), (3, None), (4, "é"), (5, long), (None, "short")]
    texts = [(1, "x" + long[:60]), (2, long[:59]), (3, None), (4, ""), (5, "é short"), (None, long), (1, long * 2)]
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    w = WORKLOADS["contamination"]
    want = sorted(map(repr, w.spark(spark, str(tmp_path), "edges").collect()))
    assert sorted(map(repr, w.graph(spark, str(tmp_path))[0].collect())) == want
    assert len(want) > 10


def near(spark, folder, rows):
    spark.createDataFrame(rows, "event_id long, ts timestamp, event_type string").write.mode("overwrite").parquet(f"{folder}/events.parquet")
    vertices, found, kind = WORKLOADS["intervals"].degrees(spark, str(folder))
    edges = WORKLOADS["intervals"].spark(spark, str(folder), "edges")
    got, want = (sorted(map(repr, extensions.degrees(vertices, *x).collect())) for x in ((found, kind), (edges, "edges")))
    assert got == want
    return kind, {r.v: r.d for r in extensions.degrees(vertices, found, kind).collect()}


def test_intervals_count_without_pairs(spark, tmp_path):
    at = datetime(2024, 1, 1)
    micro, ten = timedelta(microseconds=1), timedelta(minutes=10)
    times = [at, at + ten, at + ten + micro, at + 2 * ten, at - ten, at - ten - micro, at, at + ten - micro, None]
    rng = random.Random(3)
    times += [at + timedelta(seconds=rng.randrange(4000)) for _ in range(60)]
    rows = [(i, t, None if i == 20 else rng.choice("ab") if i > 9 else "a") for i, t in enumerate(times)]
    kind, d = near(spark, tmp_path, [*rows, (None, at, "a")])
    assert kind == "degrees" and d[8] == d[20] == 0 and d[0] > 5


def test_intervals_with_repeated_ids_take_pairs(spark, tmp_path):
    at = datetime(2024, 1, 1)
    assert near(spark, tmp_path, [(1, at, "a"), (1, at, "a"), (2, at, "a"), (2, at, "b")])[0] == "edges"


def odd_tables(sf, folder):
    """The given tables, but for parts that aren't listed, and no event."""
    con = connection(sf)
    for t in TABLES:
        but = " WHERE p_partkey % 3 <> 0" if t == "part" else " LIMIT 0" if t == "events" else ""
        con.execute(f"COPY (SELECT * FROM {t}{but}) TO '{folder}/{t}.parquet' (FORMAT parquet)")
    return connection(folder)


def test_unlisted_ends_and_empty_graphs(spark, sf, tmp_path):
    con = odd_tables(sf, tmp_path)
    rows = against_sql(spark, tmp_path, "graph_profile", con)
    assert sum(r[5] == 0 for r in rows) == 6  # n, of the graphs of events
    against_sql(spark, tmp_path, "measure_spreads", con)


def test_many_items_take_the_sql(spark, sf, monkeypatch):
    monkeypatch.setattr(workloads, "MOST_NEEDLES", 3)
    plan = WORKLOADS["contamination"].graph(spark, sf)[0]._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" in plan
