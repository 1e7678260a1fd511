"""Graphs on the given tables, each defined once in SQL that Spark and DuckDB share.

Tables stand in braces. A few constructs that the two spell differently are
macros: HASH7[s] and HASH15[s] (leading hex digits of md5 as a number), US[t]
(microseconds), LINES[s], HREFS[s], JSONK[s], UPTO[n], ENDS[levels], DOT[x], NORM[x]. String ends of edges (hosts, hrefs)
become numbers by HASH15.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.digests import hash7
from ..operators import vectors
from ..operators.needles import holders
from .tables import TABLES, table, workers

SPARK = {
    "HASH7": "CAST(conv(substr(md5(%s), 1, 7), 16, 10) AS BIGINT)",
    "HASH15": "CAST(conv(substr(md5(%s), 1, 15), 16, 10) AS BIGINT)",
    "US": "unix_micros(CAST(%s AS TIMESTAMP))",
    "LINES": "explode(split(%s, '\\\\n'))",
    "HREFS": "explode(regexp_extract_all(%s, 'href=\"([^\"]*)\"', 1))",
    "JSONK": "CAST(get_json_object(%s, '$.k') AS BIGINT)",
    "UPTO": "explode(sequence(0, %s))",
    "ENDS": "inline(array(aggregate(transform(sequence(0, CAST(%s AS INT) - 1), i -> _Q_ % 100), named_struct('src', 0L, 'dst', 0L, 'bit', 1L), (s, q) -> named_struct('src', s.src + CASE WHEN q >= 76 THEN s.bit ELSE 0L END, 'dst', s.dst + CASE WHEN q BETWEEN 57 AND 75 OR q >= 95 THEN s.bit ELSE 0L END, 'bit', s.bit * 2))))",
    "DOT": "aggregate(zip_with(a.embedding, b.embedding, (x, y) -> CAST(x AS DOUBLE) * CAST(y AS DOUBLE)), 0D, (s, x) -> s + x) /* %s */",
    "NORM": "sqrt(aggregate(%s, 0D, (s, x) -> s + CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))",
}
DUCK = {
    "HASH7": "('0x' || substr(md5(%s), 1, 7))::BIGINT",
    "HASH15": "('0x' || substr(md5(%s), 1, 15))::BIGINT",
    "US": "epoch_us(%s)",
    "LINES": "unnest(string_split(%s, chr(10)))",
    "HREFS": "unnest(regexp_extract_all(%s, 'href=\"([^\"]*)\"', 1))",
    "JSONK": "CAST(json_extract_string(%s, '$.k') AS BIGINT)",
    "UPTO": "unnest(range(0, %s + 1))",
    "ENDS": "list_sum(list_transform(_D_, lambda x, i: CASE WHEN x >= 76 THEN 1::BIGINT << (i - 1)::INT ELSE 0 END)) AS src, list_sum(list_transform(_D_, lambda x, i: CASE WHEN x BETWEEN 57 AND 75 OR x >= 95 THEN 1::BIGINT << (i - 1)::INT ELSE 0 END)) AS dst".replace("_D_", "list_transform(range(0, %s), lambda i: _Q_ % 100)"),
    "DOT": "list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) /* %s */",
    "NORM": "sqrt(list_inner_product(%s::DOUBLE[], %s::DOUBLE[]))",
}


#: The ends of an edge e by one draw for each level. In Spark a generator holds them, so that they are computed once.
for _m in (SPARK, DUCK):
    _m["ENDS"] = _m["ENDS"].replace("_Q_", _m["HASH7"].replace("%s", "CAST(e AS VARCHAR(20)) || ':' || CAST(i AS VARCHAR(3))"))


def rendered(sql: str, macros: dict[str, str]) -> str:
    for name, form in macros.items():
        sql = re.sub(rf"\b{name}\[([^\]]*)\]", lambda m, form=form: form.replace("%s", m[1]), sql)
    return sql


@dataclass(frozen=True)
class Workload:
    """A query key, the SQL of its vertices (v) and of its edges (src, dst and perhaps pos).

    single: the SQL gives no undirected edge twice.
    """

    key: str
    vertices: str
    edges: str
    pos: bool = False
    single: bool = False

    def duck(self, what: str) -> str:
        return re.sub(r"\{(\w+)\}", r"\1", rendered(getattr(self, what), DUCK))

    def spark(self, spark: SparkSession, sf_dir: str, what: str) -> DataFrame:
        sql = rendered(getattr(self, what), SPARK)
        used = {t: table(spark, sf_dir, t) for t in TABLES if "{%s}" % t in sql}
        return spark.sql(sql, **used)

    def graph(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        workers(spark)
        edges = SPARK_EDGES[self.key](spark, sf_dir) if self.key in SPARK_EDGES else self.spark(spark, sf_dir, "edges")
        return edges, self.spark(spark, sf_dir, "vertices")

    def degrees(self, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, str]:
        """Vertices, rows that tell their degrees, and what these rows are (see extensions.degrees)."""
        if self.key in SPARK_DEGREES and (rows := SPARK_DEGREES[self.key](spark, sf_dir)) is not None:
            return self.spark(spark, sf_dir, "vertices"), rows, "degrees"
        edges, vertices = self.graph(spark, sf_dir)
        return vertices, edges, "pairs" if self.single else "edges"


N = "(SELECT count(*) FROM {orders})"
W = "(SELECT CAST(floor(sqrt(count(*))) AS BIGINT) FROM {orders})"
ORDERS = "SELECT o_orderkey AS v FROM {orders}"
PARTS = "SELECT p_partkey AS v FROM {part}"
LATTICE = f"""SELECT o_orderkey AS src, o_orderkey + 1 AS dst FROM {{orders}} WHERE (o_orderkey + 1) % {W} <> 0 AND o_orderkey + 1 < {N}
UNION ALL SELECT o_orderkey, o_orderkey + {W} FROM {{orders}} WHERE o_orderkey + {W} < {N}"""
BLOB = "HASH7['b' || CAST(%s AS VARCHAR(20))] %% 100 < 60"
EVENTS = "SELECT event_id AS v FROM {events}"
DOCS = "SELECT doc_id AS v FROM {documents}"
HOST = "split_part(url, '/', 3)"


def _together(key: str, other: str, table_: str, by: str, least: int | None, pos: bool = False) -> str:
    own = f"SELECT DISTINCT {by} AS g, {key} AS k FROM {{{table_}}}" + (f" WHERE l_quantity >= {least}" if least else "")
    return f"SELECT a.k AS src, b.k AS dst{', min(a.g) AS pos' if pos else ''} FROM ({own}) a JOIN ({own}) b ON a.g = b.g AND a.k < b.k GROUP BY a.k, b.k"


def _pairs(left: str, right: str, table_: str, condition: str = "") -> str:
    return f"SELECT DISTINCT {left} AS src, {right} AS dst FROM {{{table_}}} {condition}"


def _both(a: str, b: str) -> str:
    return f"{a} UNION ALL {b}"


def _chain(id_: str, by: str, order: str, table_: str) -> str:
    return f"SELECT src, dst FROM (SELECT {id_} AS src, lead({id_}) OVER (PARTITION BY {by} ORDER BY {order}) AS dst FROM {{{table_}}}) WHERE dst IS NOT NULL"


def _bits(edges: str, levels: str) -> str:
    """Ends whose bits a hash of (edge, level) puts in the quadrants of shares 57, 19, 19 and 5."""
    return f"SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst FROM (SELECT ENDS[n] FROM (SELECT e, CAST({levels} AS INT) AS n FROM ({edges}))) WHERE src <> dst"


LOG = "(SELECT CAST(floor(log2(count(*))) AS INT) FROM {orders})"
QUADS = "SELECT 4 * o_orderkey + i AS e FROM (SELECT o_orderkey, UPTO[3] AS i FROM {orders})"
EIGHTS = "SELECT 8 * o_orderkey + i AS e FROM (SELECT o_orderkey, UPTO[7] AS i FROM {orders})"

WORKLOADS = {
    w.key: w
    for w in (
        Workload("lattice", ORDERS, LATTICE),
        Workload("triangulation", ORDERS, _both(LATTICE, f"SELECT o_orderkey, o_orderkey + {W} + 1 FROM {{orders}} WHERE (o_orderkey + 1) % {W} <> 0 AND o_orderkey + {W} + 1 < {N}")),
        Workload("blobs", f"{ORDERS} WHERE {BLOB % 'o_orderkey'}", f"SELECT src, dst FROM ({LATTICE}) WHERE {BLOB % 'src'} AND {BLOB % 'dst'}"),
        Workload("copurchase", PARTS, _together("l_partkey", "", "lineitem", "l_orderkey", 42, True), True, True),
        Workload("copurchase_full", PARTS, _together("l_partkey", "", "lineitem", "l_orderkey", None), single=True),
        Workload("cosupply", "SELECT s_suppkey AS v FROM {supplier}", _together("l_suppkey", "", "lineitem", "l_partkey", 45), single=True),
        Workload("supply", _both("SELECT 2 * p_partkey AS v FROM {part}", "SELECT 2 * s_suppkey + 1 FROM {supplier}"), _pairs("2 * l_partkey", "2 * l_suppkey + 1", "lineitem"), single=True),
        Workload("order_part", _both("SELECT 2 * p_partkey AS v FROM {part}", "SELECT 2 * o_orderkey + 1 FROM {orders}"), _pairs("2 * l_partkey", "2 * l_orderkey + 1", "lineitem"), single=True),
        Workload("sparse_bipartite", _both("SELECT 2 * p_partkey AS v FROM {part}", "SELECT 2 * o_orderkey + 1 FROM {orders}"), _pairs("2 * l_partkey", "2 * l_orderkey + 1", "lineitem", "WHERE l_quantity >= 49"), single=True),
        Workload("cust_order", _both("SELECT 2 * c_custkey AS v FROM {customer}", "SELECT 2 * o_orderkey + 1 FROM {orders}"), _pairs("2 * o_custkey", "2 * o_orderkey + 1", "orders"), single=True),
        Workload(
            "islands",
            "SELECT 4 * c_custkey AS v FROM {customer} UNION ALL SELECT CAST(4 * n_nationkey + 1 AS BIGINT) FROM {nation} UNION ALL SELECT CAST(4 * r_regionkey + 2 AS BIGINT) FROM {region} UNION ALL SELECT 4 * s_suppkey + 3 FROM {supplier}",
            "SELECT 4 * c_custkey AS src, CAST(4 * c_nationkey + 1 AS BIGINT) AS dst FROM {customer} UNION ALL SELECT 4 * s_suppkey + 3, CAST(4 * s_nationkey + 1 AS BIGINT) FROM {supplier} UNION ALL SELECT CAST(4 * n_nationkey + 1 AS BIGINT), CAST(4 * n_regionkey + 2 AS BIGINT) FROM {nation}",
        ),
        Workload("chain", ORDERS, _chain("o_orderkey", "o_custkey", "o_orderdate, o_orderkey", "orders")),
        Workload("eventchain", EVENTS, _chain("event_id", "user_id", "ts, event_id", "events")),
        Workload("sessions", EVENTS, "SELECT src, dst FROM (SELECT event_id AS src, US[ts] AS t, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, lead(US[ts]) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS u FROM {events}) WHERE u - t <= 21600000000"),
        Workload("longpath", EVENTS, "SELECT a.event_id AS src, b.event_id AS dst FROM {events} a JOIN {events} b ON b.event_id = a.event_id + 1 AND CAST(a.ts AS DATE) = CAST(b.ts AS DATE)"),
        Workload(
            "intervals",
            EVENTS,
            _both(*(f"SELECT a.event_id AS src, b.event_id AS dst FROM (SELECT event_id, event_type, US[ts] AS t, CAST(floor(US[ts] / 600000000) AS BIGINT) AS g FROM {{events}}) a JOIN (SELECT event_id, event_type, US[ts] AS t, CAST(floor(US[ts] / 600000000) AS BIGINT) AS g FROM {{events}}) b ON a.event_type = b.event_type AND b.g = a.g + {i} AND abs(b.t - a.t) <= 600000000 AND a.event_id <> b.event_id" for i in (0, 1))),
        ),
        Workload("community", "SELECT DISTINCT user_id AS v FROM {events}", _together("user_id", "", "events", "event_type || CAST(CAST(floor(US[ts] / 300000000) AS BIGINT) AS VARCHAR(20))", None), single=True),
        Workload("json", "SELECT DISTINCT 2 * user_id AS v FROM {events} UNION ALL SELECT DISTINCT 2 * JSONK[props] + 1 FROM {events} WHERE value >= 60", _pairs("2 * user_id", "2 * JSONK[props] + 1", "events", "WHERE value >= 60"), single=True),
        Workload("turns", "SELECT conv_id * 1048576 + turn AS v FROM {conversations}", _chain("conv_id * 1048576 + turn", "conv_id", "turn", "conversations")),
        Workload("dedup_exact", DOCS, "SELECT doc_id AS src, first AS dst FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY md5(text)) AS first FROM {documents}) WHERE first <> doc_id"),
        Workload("citation", DOCS, "SELECT DISTINCT doc_id AS src, first AS dst FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY md5(line)) AS first FROM (SELECT doc_id, LINES[text] AS line FROM {documents}) WHERE length(line) >= 40) WHERE first <> doc_id"),
        Workload("hosts", f"SELECT 2 * page_id AS v FROM {{pages}} UNION ALL SELECT DISTINCT 2 * HASH15[{HOST}] + 1 FROM {{pages}}", f"SELECT 2 * page_id AS src, 2 * HASH15[{HOST}] + 1 AS dst FROM {{pages}}"),
        Workload("topology", "SELECT 2 * page_id AS v FROM {pages} UNION ALL SELECT DISTINCT 2 * HASH15[href] + 1 FROM (SELECT HREFS[html] AS href FROM {pages})", "SELECT DISTINCT 2 * page_id AS src, 2 * HASH15[href] + 1 AS dst FROM (SELECT page_id, HREFS[html] AS href FROM {pages})", single=True),
        Workload(
            "web",
            f"SELECT 3 * page_id AS v FROM {{pages}} UNION ALL SELECT DISTINCT 3 * HASH15[{HOST}] + 1 FROM {{pages}} UNION ALL SELECT DISTINCT 3 * HASH15[href] + 2 FROM (SELECT HREFS[html] AS href FROM {{pages}})",
            f"SELECT 3 * page_id AS src, 3 * HASH15[{HOST}] + 1 AS dst FROM {{pages}} UNION ALL SELECT DISTINCT 3 * page_id, 3 * HASH15[href] + 2 FROM (SELECT page_id, HREFS[html] AS href FROM {{pages}})",
        ),
        Workload("similarity", "SELECT vec_id AS v FROM {embeddings}", "SELECT a.vec_id AS src, b.vec_id AS dst FROM (SELECT vec_id, embedding, NORM[embedding] AS norm FROM {embeddings}) a JOIN (SELECT vec_id, embedding, NORM[embedding] AS norm FROM {embeddings}) b ON a.vec_id < b.vec_id AND DOT[a] >= 0.380001 * a.norm * b.norm"),
        Workload("contamination", _both("SELECT 2 * doc_id AS v FROM {documents}", "SELECT 2 * item_id + 1 FROM {benchmark}"), "SELECT 2 * doc_id AS src, 2 * item_id + 1 AS dst FROM {documents} d JOIN {benchmark} b ON contains(d.text, substr(b.text, 1, 60))"),
        Workload("rmat", f"{ORDERS} WHERE o_orderkey < power(2, {LOG})", _bits(QUADS, LOG)),
        Workload("kron", f"{ORDERS} WHERE o_orderkey < power(2, {LOG} - 2)", _bits(EIGHTS, f"{LOG} - 2")),
        Workload("random", ORDERS, f"SELECT src, dst FROM (SELECT HASH7['u' || CAST(e AS VARCHAR(20))] % {N} AS src, HASH7['w' || CAST(e AS VARCHAR(20))] % {N} AS dst FROM ({QUADS})) WHERE src <> dst"),
    )
}


def _similar(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = vectors.pairs(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", 0.380001)
    return got.select(F.col("lo").alias("src"), F.col("hi").alias("dst"))


def quadrants(e: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ends that ENDS gives: a draw for each of n levels puts a bit in src, dst, both or none."""
    src, dst = np.zeros(len(e), np.int64), np.zeros(len(e), np.int64)
    for level, h in enumerate(hash7(e, [("", f":{i}") for i in range(max(0, n.max()))])):
        q, bit = h % 100, (level < n) * np.int64(1 << level)
        src += bit * (q >= 76)
        dst += bit * ((q >= 57) & (q <= 75) | (q >= 95))
    return src, dst


def anywhere(e: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two ends below n."""
    src, dst = hash7(e, [("u", ""), ("w", "")])
    return src % n, dst % n


def _drawn(draws: str, size: str, ends: Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]):
    """Ends by draws of HASH7, computed over arrays; orders are dealt out first, as one file holds few splits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in gathered(batches, 1 << 16):
            src, dst = ends(rows.column("e").to_numpy(), rows.column("n").to_numpy())
            kept = src != dst
            yield pa.RecordBatch.from_arrays([pa.array(src[kept]), pa.array(dst[kept])], ["src", "dst"])

    def edges(spark: SparkSession, sf_dir: str) -> DataFrame:
        orders = table(spark, sf_dir, "orders").select("o_orderkey")
        tasks = max(24, int(spark.conf.get("spark.sql.shuffle.partitions")))
        sql = rendered(f"SELECT e, CAST({size} AS BIGINT) AS n FROM ({draws.replace('{orders}', '{dealt}')}) WHERE e IS NOT NULL", SPARK)
        return spark.sql(sql, orders=orders, dealt=orders.repartition(tasks, "o_orderkey")).mapInArrow(run, "src long, dst long")

    return edges


def gathered(batches: Iterator[pa.RecordBatch], least: int) -> Iterator[pa.Table]:
    """Batches put together to tables of at least so many rows, but for the last."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(map(len, held)) >= least:
            yield pa.Table.from_batches(held)
            held = []
    if sum(map(len, held)):
        yield pa.Table.from_batches(held)


def _held(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Beyond MOST_NEEDLES items the SQL does it."""
    needles = table(spark, sf_dir, "benchmark").selectExpr("2 * item_id + 1 AS id", "substr(text, 1, 60) AS text").filter("text IS NOT NULL")
    some = needles.limit(MOST_NEEDLES + 1).collect()
    if len(some) > MOST_NEEDLES:
        return WORKLOADS["contamination"].spark(spark, sf_dir, "edges")
    texts = table(spark, sf_dir, "documents").select((2 * F.col("doc_id")).alias("src"), "text")
    return texts.mapInArrow(holders([tuple(r) for r in some]), "src long, dst long")


#: Items that every task may hold.
MOST_NEEDLES = 20000
#: Edges that Spark gets by another way than their SQL; the rows are the same.
SPARK_EDGES = {"similarity": _similar, "contamination": _held, "rmat": _drawn(QUADS, LOG, quadrants), "kron": _drawn(EIGHTS, f"{LOG} - 2", quadrants), "random": _drawn(QUADS, N, anywhere)}


NEAR = """WITH e AS (SELECT event_id AS v, event_type AS k, US[ts] AS t, CAST(floor(US[ts] / 600000000) AS BIGINT) AS g FROM {events} WHERE event_id IS NOT NULL),
r AS (SELECT v, k, g + side AS cell, t + side * 600000000 AS t, side FROM (SELECT *, explode(array(-1, 0, 1)) AS side FROM e WHERE k IS NOT NULL AND t IS NOT NULL)),
c AS (SELECT v, side, count_if(side = 0) OVER (PARTITION BY k, cell ORDER BY t, side) AS upto, count_if(side = 0) OVER (PARTITION BY k, cell) AS whole FROM r)
SELECT v, CASE side WHEN 0 THEN whole - 1 WHEN 1 THEN upto ELSE whole - upto END AS d FROM c"""


def _near(spark: SparkSession, sf_dir: str) -> DataFrame | None:
    """Parts of the degrees of intervals without its pairs: an event counts its own cell of ten minutes, the next one up to its time, the last one from its time on.

    None if an id repeats, or times are beyond the whole numbers of a double.
    """
    events = table(spark, sf_dir, "events")
    checked = "SELECT count(event_id) = count(DISTINCT event_id) AND coalesce(max(abs(US[ts])) < 9007199254740992, true) AS fits FROM {events}"
    fits = spark.sql(rendered(checked, SPARK), events=events).first().fits
    return spark.sql(rendered(NEAR, SPARK), events=events) if fits else None


#: Degrees (v, d), perhaps in parts, that Spark gets without the edges.
SPARK_DEGREES = {"intervals": _near}
