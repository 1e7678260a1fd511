"""Queries by name, and the DuckDB SQL that gives the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.types import StringType, StructField, StructType

from . import baselines
from .operators import extensions, invariants, kernel, phases, skew, udfs, views
from .operators.engine import connected_components, counters
from .operators.model import Result, canonicalise, vertices_of
from .sources.tables import table, workers, written
from .sources.workloads import WORKLOADS
from .streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]


def components(spark: SparkSession, sf_dir: str, key: str, **options) -> Result:
    edges, vertices = WORKLOADS[key].graph(spark, sf_dir)
    return connected_components(edges, vertices, pos="pos" if WORKLOADS[key].pos else None, **options)


def labels(spark: SparkSession, sf_dir: str, key: str, **options) -> DataFrame:
    return components(spark, sf_dir, key, **options).labels


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return labels(spark, sf_dir, "order_part")


def canonical(spark: SparkSession, sf_dir: str, key: str) -> tuple[DataFrame, DataFrame]:
    """Canonical edges and vertices of a workload, as tables."""
    edges, vertices = WORKLOADS[key].graph(spark, sf_dir)
    return written(canonicalise(edges, pos="pos" if WORKLOADS[key].pos else None), "edges"), written(vertices_of(edges, vertices), "vertices")


# ---- SQL of the oracles ----


def graph_sql(key: str) -> str:
    """CTEs vs (v), es (lo, hi[, pos]) and both (a, b) of a workload."""
    w = WORKLOADS[key]
    pos = ", min(pos)::BIGINT AS pos" if w.pos else ""
    return f"""vs AS MATERIALIZED (SELECT DISTINCT v::BIGINT AS v FROM ({w.duck("vertices")})),
es AS MATERIALIZED (SELECT least(src, dst)::BIGINT AS lo, greatest(src, dst)::BIGINT AS hi{pos} FROM ({w.duck("edges")}) WHERE src <> dst GROUP BY ALL),
ds AS MATERIALIZED (SELECT lo AS a, hi AS b FROM es UNION ALL SELECT hi, lo FROM es)"""


def keyed(ctes: str, tail: str, seed: str = "SELECT v, v FROM vs", edges: str = "ds") -> str:
    """Smallest reachable id by a recursion that keeps one row for each vertex: cc (v, lab)."""
    return f"""WITH RECURSIVE {ctes},
cc(v, lab) USING KEY (v) AS ({seed} UNION
  SELECT e.b, min(cc.lab) FROM cc JOIN {edges} e ON e.a = cc.v JOIN recurring.cc AS own ON own.v = e.b WHERE cc.lab < own.lab GROUP BY e.b)
{tail}"""


def cc_sql(key: str, tail: str = "SELECT v AS vertex, lab AS component FROM cc") -> str:
    return keyed(graph_sql(key), tail)


#: Workloads whose component is a group key.
CLOSED = {
    "lattice": "SELECT o_orderkey AS vertex, 0::BIGINT AS component FROM orders",
    "triangulation": "SELECT o_orderkey AS vertex, 0::BIGINT AS component FROM orders",
    "chain": "SELECT o_orderkey AS vertex, min(o_orderkey) OVER (PARTITION BY o_custkey) AS component FROM orders",
    "eventchain": "SELECT event_id AS vertex, min(event_id) OVER (PARTITION BY user_id) AS component FROM events",
    "longpath": "SELECT event_id AS vertex, min(event_id) OVER (PARTITION BY ts::DATE) AS component FROM events",
    "turns": "SELECT (conv_id * 1048576 + turn)::BIGINT AS vertex, min((conv_id * 1048576 + turn)::BIGINT) OVER (PARTITION BY conv_id) AS component FROM conversations",
    "dedup_exact": "SELECT doc_id AS vertex, min(doc_id) OVER (PARTITION BY md5(text)) AS component FROM documents",
    "hosts": "SELECT v AS vertex, min(v) OVER (PARTITION BY h) AS component FROM (SELECT 2 * page_id AS v, split_part(url, '/', 3) AS h FROM pages UNION SELECT (2 * ('0x' || substr(md5(split_part(url, '/', 3)), 1, 15))::BIGINT + 1)::BIGINT, split_part(url, '/', 3) FROM pages)",
    "sessions": """SELECT event_id AS vertex, min(event_id) OVER (PARTITION BY user_id, g) AS component FROM (
  SELECT event_id, user_id, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
    SELECT event_id, user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) <= 21600000000 THEN 0 ELSE 1 END AS f FROM events))""",
    "intervals": """SELECT event_id AS vertex, min(event_id) OVER (PARTITION BY event_type, g) AS component FROM (
  SELECT event_id, event_type, sum(f) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS g FROM (
    SELECT event_id, event_type, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY event_type ORDER BY ts, event_id)) <= 600000000 THEN 0 ELSE 1 END AS f FROM events))""",
}


def labels_sql(key: str) -> str:
    return CLOSED.get(key) or cc_sql(key)


def over_labels(key: str, tail: str) -> str:
    """tail over a table l (vertex, component)."""
    if key in CLOSED:
        return f"WITH l AS ({CLOSED[key]}) {tail}"
    return cc_sql(key, tail.replace(" l ", " (SELECT v AS vertex, lab AS component FROM cc) l ").replace(" l)", " (SELECT v AS vertex, lab AS component FROM cc) l)"))


QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


# ---- every workload: labels, count, sizes, histogram ----

for _k in WORKLOADS:
    query(f"cc_labels_w_{_k}", labels_sql(_k))(lambda s, d, k=_k: labels(s, d, k))
    query(f"cc_count_w_{_k}", over_labels(_k, "SELECT count(DISTINCT component) AS n_components FROM l "))(lambda s, d, k=_k: views.count(labels(s, d, k)))
    query(f"cc_sizes_w_{_k}", over_labels(_k, "SELECT component, count(*) AS n FROM l GROUP BY component"))(lambda s, d, k=_k: views.sizes(labels(s, d, k)))
    query(f"cc_size_hist_w_{_k}", over_labels(_k, "SELECT n, count(*) AS components FROM (SELECT count(*) AS n FROM l GROUP BY component) GROUP BY n"))(lambda s, d, k=_k: views.histogram(labels(s, d, k)))

# ---- the phases ----

_G = graph_sql("copurchase")
_CHAIN = graph_sql("chain")
_SMALL = "(SELECT v, least(v, coalesce(q, v)) AS p FROM vs LEFT JOIN (SELECT hi, min(lo) AS q FROM es GROUP BY hi) ON hi = v)"
_ROOTS = f"par AS MATERIALIZED {_SMALL}, up(v, p) AS (SELECT v, p FROM par UNION ALL SELECT up.v, par.p FROM up JOIN par ON par.v = up.p WHERE par.p <> up.p), root AS MATERIALIZED (SELECT v, min(p) AS r FROM up GROUP BY v)"
_STARTS = {
    "own_id": "SELECT v, v AS p FROM vs",
    "smallest": "SELECT v, coalesce(q, v) AS p FROM vs LEFT JOIN (SELECT hi, min(lo) AS q FROM es GROUP BY hi) ON hi = v",
    "first_smaller": "SELECT v, coalesce(q, v) AS p FROM vs LEFT JOIN (SELECT hi, first(lo ORDER BY pos, lo) AS q FROM es GROUP BY hi) ON hi = v",
}
for _s, _sql in _STARTS.items():
    query(f"start_{_s}", f"WITH {_G} {_sql}")(lambda s, d, kind=_s: phases.start(*canonical(s, d, "copurchase"), kind))


def chain_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return written(phases.start(*canonical(spark, sf_dir, "chain"), "smallest"), "parent")


@query("jump_skip_once", f"WITH {_CHAIN}, par AS {_SMALL} SELECT x.v AS v, y.p AS p FROM par x JOIN par y ON y.v = x.p")
def jump_skip_once(spark, sf_dir):
    return phases.jump(chain_parent(spark, sf_dir))


@query("jump_full", f"WITH RECURSIVE {_CHAIN}, {_ROOTS} SELECT v, r AS p FROM root")
def jump_full(spark, sf_dir):
    return phases.flatten(chain_parent(spark, sf_dir), "full")[0]


@query("jump_single", f"WITH RECURSIVE {_CHAIN}, {_ROOTS} SELECT v, CASE WHEN v % 2 = 1 THEN r ELSE p END AS p FROM root JOIN par USING (v)")
def jump_single(spark, sf_dir):
    """Only the odd vertices ask."""
    parent = chain_parent(spark, sf_dir)
    flat = phases.flatten(parent, "single")[0].filter("v % 2 = 1")
    return parent.filter("v % 2 <> 1").unionByName(flat)


@query("jump_none", f"WITH {_CHAIN} SELECT v, p FROM {_SMALL}")
def jump_none(spark, sf_dir):
    return chain_parent(spark, sf_dir)


@query("hook_election", f"WITH {_G}, par AS {_SMALL}, live AS (SELECT least(x.p, y.p) AS lo, greatest(x.p, y.p) AS hi FROM es JOIN par x ON x.v = lo JOIN par y ON y.v = hi WHERE x.p <> y.p) SELECT hi AS v, min(lo) AS q FROM live GROUP BY hi")
def hook_election(spark, sf_dir):
    edges, vertices = canonical(spark, sf_dir, "copurchase")
    return phases.elect(phases.relabel(edges, phases.start(edges, vertices, "smallest")))


for _f in kernel.FINALS:
    query(f"final_{_f}", f"WITH RECURSIVE {_CHAIN}, {_ROOTS} SELECT v, r AS p FROM root")(lambda s, d, kind=_f: phases.flatten(chain_parent(s, d), kind)[0])

for _s in kernel.STARTS:
    for _j in ("full", "single", "none", "skip"):
        for _f in kernel.FINALS:
            query(f"variant_{_s}_{_j}_{_f}", cc_sql("citation"))(lambda s, d, a=_s, b=_j, c=_f: labels(s, d, "citation", engine="local", start=a, jump=b, final=c))
for _s in kernel.STARTS:
    for _j in ("full", "single", "none", "skip"):
        query(f"hybrid_{_s}_{_j}", cc_sql("citation"))(lambda s, d, a=_s, b=_j: labels(s, d, "citation", engine="hybrid", start=a, jump=b))
query("variant_first_smaller_alternate_single", cc_sql("citation"))(lambda s, d: labels(s, d, "citation", engine="local", jump="alternate"))
for _j in ("full", "single", "skip", "none"):
    query(f"relational_{_j}", cc_sql("dedup_exact"))(lambda s, d, j=_j: labels(s, d, "dedup_exact", engine="relational", jump=j, settle=False))

for _e in ("relational", "forest", "hybrid", "star", "local"):
    query(f"engine_{_e}", cc_sql("sparse_bipartite"))(lambda s, d, e=_e: labels(s, d, "sparse_bipartite", engine=e))
query("engine_relational_bins", cc_sql("supply"))(lambda s, d: labels(s, d, "supply", engine="relational", bins=(16, 352)))
query("order_reversed", CLOSED["longpath"])(lambda s, d: reordered(s, d))


def reordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The long paths with their ids turned round, and the answer turned back."""
    edges, vertices = WORKLOADS["longpath"].graph(spark, sf_dir)
    got = connected_components(edges.select((-F.col("src")).alias("src"), (-F.col("dst")).alias("dst")), vertices.select((-F.col("v")).alias("v"))).labels
    least = got.groupBy("component").agg((-F.max("vertex")).alias("least"))
    return got.join(least, "component").select((-F.col("vertex")).alias("vertex"), F.col("least").alias("component"))


for _c, _b in baselines.ALL.items():
    _w = "turns" if _c == "X3" else "copurchase"
    query(f"base_{_c}", cc_sql(_w))(lambda s, d, b=_b, w=_w: b(*canonical(s, d, w)))
for _c, _b in baselines.MODES.items():
    query(f"base_{_c}", cc_sql("copurchase"))(lambda s, d, b=_b: b(*canonical(s, d, "copurchase")))

# ---- extensions, load balance, measures ----


@query("ext_spanning_forest_size", cc_sql("copurchase", "SELECT count(*) - count(DISTINCT lab) AS n_edges FROM cc"))
def forest_size(spark, sf_dir):
    return extensions.spanning_forest(*canonical(spark, sf_dir, "copurchase")).agg(F.count(F.lit(1)).alias("n_edges"))


@query("ext_msf_weight")
def forest_weight(spark, sf_dir):
    edges, vertices = canonical(spark, sf_dir, "copurchase")
    return extensions.min_spanning_forest(edges, vertices, "pos").agg(F.count(F.lit(1)).alias("n_edges"), F.sum("w").alias("weight"))


_DEG = "deg AS (SELECT a AS v, count(*) AS degree FROM ds GROUP BY a)"
_BIN = "CASE WHEN degree <= 16 THEN 'low' WHEN degree <= 352 THEN 'mid' ELSE 'high' END"


@query("bins_profile", f"WITH {graph_sql('supply')}, {_DEG} SELECT {_BIN} AS bin, count(*) AS n, max(degree) AS d_max FROM deg GROUP BY ALL")
def bins_profile(spark, sf_dir):
    return skew.worklist(canonical(spark, sf_dir, "supply")[0]).groupBy("bin").agg(F.count(F.lit(1)).alias("n"), F.max("degree").alias("d_max"))


query("bin_worklist", f"WITH {graph_sql('supply')}, {_DEG} SELECT v, degree, {_BIN} AS bin FROM deg")(lambda s, d: skew.worklist(canonical(s, d, "supply")[0]))
query("bin_three_lists", f"WITH {graph_sql('supply')}, {_DEG} SELECT v, degree, {_BIN} AS bin FROM deg")(lambda s, d: skew.three_lists(canonical(s, d, "supply")[0]))
query("salted_election", f"WITH {graph_sql('supply')} SELECT hi AS v, min(lo) AS q FROM es GROUP BY hi")(lambda s, d: skew.salted_min(canonical(s, d, "supply")[0], 32))

PROFILED = tuple(WORKLOADS)
#: Workloads that are measured at once; more of them cost the driver memory.
AT_ONCE = 2


@query(
    "graph_profile",
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {graph_sql(k)}, d AS (SELECT v, count(a)::BIGINT AS d FROM vs LEFT JOIN ds ON a = v GROUP BY v) SELECT '{k}' AS workload, count(*) AS n, sum(d)::BIGINT AS m, min(d) AS d_min, round(avg(d), 4) AS d_avg, max(d) AS d_max, count(*) FILTER (d = 0) AS isolated FROM d)"
        for k in PROFILED
    ),
)
def graph_profile(spark, sf_dir):
    return measured(spark, sf_dir, extensions.profile)


def measured(spark: SparkSession, sf_dir: str, measure: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The row that measure makes of each workload's degrees, a few workloads at a time.

    One plan of them all would be planned anew after each of its hundred stages.
    """

    def row(key: str) -> tuple[StructType, tuple]:
        got = measure(extensions.degrees(*WORKLOADS[key].degrees(spark, sf_dir)))
        return got.schema, (*got.first(), key)

    with ThreadPoolExecutor(AT_ONCE) as pool:
        found = list(pool.map(inheritable_thread_target(spark)(row), PROFILED))
    return spark.createDataFrame([r for _, r in found], StructType([*(StructField(f.name, f.dataType) for f in found[0][0]), StructField("workload", StringType())]))


@query(
    "measure_spreads",
    "WITH "
    + ", ".join(f"p_{k} AS (WITH {graph_sql(k)} SELECT (SELECT count(*) FROM vs)::DOUBLE AS n, (SELECT count(*) FROM ds)::DOUBLE AS m)" for k in WORKLOADS)
    + f", p AS ({' UNION ALL '.join(f'SELECT n, m, m / n AS d FROM p_{k}' for k in WORKLOADS)}) SELECT round(max(n) / min(n), 4) AS n_spread, round(max(m) / min(m), 4) AS m_spread, round(max(d) / min(d), 4) AS degree_spread FROM p WHERE m > 0",
)
def measure_spreads(spark, sf_dir):
    """How far the graphs differ: the largest over the smallest number of vertices, edges and mean degree."""
    p = measured(spark, sf_dir, lambda d: d.agg(F.count_if("own").alias("n"), F.sum("d").alias("m"))).filter("m > 0")
    spread = lambda c, name: F.round(F.max(c) / F.min(c), 4).alias(name)
    return p.agg(spread(F.col("n").cast("double"), "n_spread"), spread(F.col("m").cast("double"), "m_spread"), spread(F.col("m") / F.col("n"), "degree_spread"))


@query("path_length_stats", f"WITH RECURSIVE {_CHAIN}, par AS MATERIALIZED {_SMALL}, up(v, p, d) AS (SELECT v, p, CASE WHEN v = p THEN 0 ELSE 1 END FROM par UNION ALL SELECT up.v, par.p, d + 1 FROM up JOIN par ON par.v = up.p WHERE par.p <> up.p) SELECT round(avg(d), 6) AS mean, max(d)::BIGINT AS longest FROM (SELECT v, max(d) AS d FROM up GROUP BY v)")
def path_length_stats(spark, sf_dir):
    return extensions.start_depths(chain_parent(spark, sf_dir)).agg(F.round(F.avg("depth"), 6).alias("mean"), F.max("depth").alias("longest"))


@query("measure_kernel_counters")
def measure_counters(spark, sf_dir):
    """Parent reads and writes, path lengths, links and retries for every way of shortening."""
    edges, _ = canonical(spark, sf_dir, "citation")
    workers(spark)
    out = None
    for j in kernel.JUMPS:
        row = counters(edges, jump=j).withColumn("jump", F.lit(j))
        out = row if out is None else out.unionByName(row)
    return out


@query("measure_reads_per_write")
def measure_reads_per_write(spark, sf_dir):
    """(jump, reads_per_write, path_mean, path_max) of the edge-by-edge kernel."""
    return measure_counters(spark, sf_dir).groupBy("jump").pivot("name", ["reads", "writes", "path_mean", "path_max"]).agg(F.first("value")).select("jump", F.round(F.col("reads") / F.col("writes"), 4).alias("reads_per_write"), F.round("path_mean", 4).alias("path_mean"), "path_max")


@query("measure_rounds")
def measure_rounds(spark, sf_dir):
    """(jump, rounds, visits_per_edge, self_joins, lost) of the relational engine."""
    edges, vertices = canonical(spark, sf_dir, "sparse_bipartite")
    m = max(1, edges.count())
    rows = []
    for j in ("full", "single", "none", "skip"):
        got = connected_components(edges, vertices, src="lo", dst="hi", engine="relational", jump=j, settle=False)
        total = lambda name, got=got: float(sum(x["value"] for x in got.metrics if x["name"] == name))
        rows.append((j, got.rounds, round((m + total("live_edges")) / m, 4), int(total("self_joins")), int(total("lost"))))
    return spark.createDataFrame(rows, "jump string, rounds int, visits_per_edge double, self_joins long, lost long")


_HOOKS = "live AS (SELECT DISTINCT least(x.p, y.p) AS lo, greatest(x.p, y.p) AS hi FROM es JOIN par x ON x.v = lo JOIN par y ON y.v = hi WHERE x.p <> y.p)"


@query("measure_first_round", f"WITH {_G}, par AS {_SMALL}, {_HOOKS} SELECT (SELECT count(*) FROM es) AS m, (SELECT count(*) FROM live) AS live_edges, (SELECT count(DISTINCT hi) FROM live) AS hooks, (SELECT count(*) - count(DISTINCT hi) FROM live) AS lost")
def measure_first_round(spark, sf_dir):
    """Edges that live after the first relabelling, the hooks that win and those that lose."""
    edges, vertices = canonical(spark, sf_dir, "copurchase")
    live = written(phases.relabel(edges, phases.start(edges, vertices, "smallest")), "live")
    count = F.count(F.lit(1))
    return live.agg(F.lit(edges.count()).cast("long").alias("m"), count.alias("live_edges"), F.count_distinct("hi").alias("hooks"), (count - F.count_distinct("hi")).alias("lost"))


# ---- invariants: a row count that must be 0, or two counts that must agree ----

_ZERO = "SELECT 0::BIGINT AS faults"
_faults = lambda df: df.agg(F.count(F.lit(1)).alias("faults"))
query("inv_edges_same_label", _ZERO)(lambda s, d: _faults(invariants.torn_edges(labels(s, d, "order_part"), canonicalise(WORKLOADS["order_part"].graph(s, d)[0]))))
query("inv_label_is_min", _ZERO)(lambda s, d: _faults(invariants.not_smallest(labels(s, d, "order_part"))))
query("inv_label_fixed_point", _ZERO)(lambda s, d: _faults(invariants.not_fixed(labels(s, d, "order_part"))))


@query("inv_count_equals_n_minus_links", cc_sql("copurchase", "SELECT count(DISTINCT lab)::BIGINT AS n_components, (count(*) - count(DISTINCT lab))::BIGINT AS links FROM cc"))
def count_and_links(spark, sf_dir):
    edges, vertices = canonical(spark, sf_dir, "copurchase")
    links = extensions.spanning_forest(edges, vertices).count()
    return vertices.agg((F.count(F.lit(1)) - links).alias("n_components"), F.lit(links).cast("long").alias("links"))


# ---- uses ----

query("sessions_as_components", f"SELECT component, count(*) AS n FROM ({CLOSED['sessions']}) GROUP BY component")(lambda s, d: views.sizes(labels(s, d, "sessions")))


@query(
    "sessions_window",
    """SELECT user_id, epoch_us(min(ts))::BIGINT AS first_us, count(*) AS n FROM (
  SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
    SELECT event_id, user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 21600000000 THEN 0 ELSE 1 END AS f FROM events)) GROUP BY user_id, g""",
)
def sessions_window(spark, sf_dir):
    events = table(spark, sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return events.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.min(F.unix_micros("ts")).alias("first_us"), F.count(F.lit(1)).alias("n")).select("user_id", "first_us", "n")


query("intervals_overlap_components", f"SELECT component, count(*) AS n FROM ({CLOSED['intervals']}) GROUP BY component")(lambda s, d: views.sizes(labels(s, d, "intervals")))
query("dedup_exact_keep", f"SELECT DISTINCT component AS vertex FROM ({CLOSED['dedup_exact']})")(lambda s, d: views.survivors(labels(s, d, "dedup_exact")))
query("dedup_near_keep", cc_sql("citation", "SELECT DISTINCT lab AS vertex FROM cc"))(lambda s, d: views.survivors(labels(s, d, "citation")))


@query("lsh_similarity_components")
def lsh_similarity(spark, sf_dir):
    """Components over the pairs that sign hashes find (a part of the exact ones)."""
    rows = table(spark, sf_dir, "embeddings")
    pairs = extensions.lsh_pairs(rows, "vec_id", "embedding", 0.380001)
    return connected_components(pairs, rows.select(F.col("vec_id").alias("v")), src="lo", dst="hi").labels


_LINES = "FROM lineitem JOIN (SELECT v AS vertex, lab AS component FROM cc) l ON vertex = l_partkey"


@query("component_revenue", cc_sql("copurchase", f"SELECT component, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) AS n_lines {_LINES} GROUP BY component"))
def component_revenue(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select("l_partkey", "l_extendedprice", "l_discount")
    return views.aggregate(labels(spark, sf_dir, "copurchase"), rows, "l_partkey", revenue=F.round(F.sum(F.expr("l_extendedprice * (1 - l_discount)")), 2), n_lines=F.count(F.lit(1)))


_CUST = "FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN (SELECT v AS vertex, lab AS component FROM cc) l ON vertex = 4 * c_custkey"


def _islands(spark, sf_dir):
    nation = F.broadcast(table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey"))
    rows = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment").join(nation, "c_nationkey").withColumn("vertex", 4 * F.col("c_custkey"))
    return rows.join(labels(spark, sf_dir, "islands"), "vertex")


_MEASURES = "count(DISTINCT component) AS n_components, count(*) AS n"
for _kind in ("rollup", "cube"):
    query(f"{_kind}_components", cc_sql("islands", f"SELECT c_mktsegment, n_regionkey, {_MEASURES} {_CUST} GROUP BY {_kind.upper()} (c_mktsegment, n_regionkey)"))(
        lambda s, d, kind=_kind: getattr(_islands(s, d), kind)("c_mktsegment", "n_regionkey").agg(F.count_distinct("component").alias("n_components"), F.count(F.lit(1)).alias("n"))
    )
query("topk_components", cc_sql("sparse_bipartite", "SELECT lab AS component, count(*) AS n FROM cc GROUP BY lab ORDER BY n DESC, component LIMIT 10"))(lambda s, d: views.largest(labels(s, d, "sparse_bipartite"), 10))
query("rank_components", cc_sql("islands", "SELECT component, n, row_number() OVER (ORDER BY n DESC, component) AS row, rank() OVER (ORDER BY n DESC) AS rank, dense_rank() OVER (ORDER BY n DESC) AS dense, ntile(4) OVER (ORDER BY n DESC, component) AS quartile FROM (SELECT lab AS component, count(*) AS n FROM cc GROUP BY lab)"))(lambda s, d: views.ranked(labels(s, d, "islands")).select("component", "n", *[F.col(c).cast("long").alias(c) for c in ("row", "rank", "dense", "quartile")]))
query("members_components", cc_sql("turns", "SELECT lab AS component, list(v ORDER BY v) AS members FROM cc GROUP BY lab"))(lambda s, d: views.members(labels(s, d, "turns")))


@query("pivot_variants", cc_sql("dedup_exact", "SELECT n, count(*) AS local, count(*) AS hybrid FROM (SELECT count(*) AS n FROM cc GROUP BY lab) GROUP BY n"))
def pivot_variants(spark, sf_dir):
    """Component sizes by engine, side by side."""
    rows = [views.histogram(labels(spark, sf_dir, "dedup_exact", engine=e)).withColumn("engine", F.lit(e)) for e in ("local", "hybrid")]
    return rows[0].unionByName(rows[1]).groupBy("n").pivot("engine", ["local", "hybrid"]).agg(F.sum("components"))


query("except_partitions", _ZERO)(lambda s, d: _faults(views.differences(labels(s, d, "sparse_bipartite", engine="forest"), labels(s, d, "sparse_bipartite", engine="local"))))
query("semi_active", f"WITH {graph_sql('sparse_bipartite')} SELECT v FROM vs SEMI JOIN ds ON a = v")(lambda s, d: _active(s, d, "left_semi"))
query("anti_isolated", f"WITH {graph_sql('sparse_bipartite')} SELECT v FROM vs ANTI JOIN ds ON a = v")(lambda s, d: _active(s, d, "left_anti"))


def _active(spark, sf_dir, how):
    from .operators.model import both_ways

    edges, vertices = canonical(spark, sf_dir, "sparse_bipartite")
    return vertices.join(both_ways(edges).select(F.col("a").alias("v")), "v", how)


query("json_bipartite", f"WITH {graph_sql('json')} SELECT lo, hi FROM es")(lambda s, d: canonicalise(WORKLOADS["json"].graph(s, d)[0]))


@query("udtf_local", CLOSED["turns"])
def udtf_local(spark, sf_dir):
    """Components within each conversation by the table function; lone turns complete them."""
    edges, vertices = WORKLOADS["turns"].graph(spark, sf_dir)
    e = canonicalise(edges).withColumn("bucket", F.shiftright("lo", 20))
    return vertices.select(F.col("v").alias("vertex")).join(udfs.local_by_udtf(e, "bucket"), "vertex", "left").select("vertex", F.coalesce("component", "vertex").alias("component"))


@query("grouped_local", cc_sql("turns", "SELECT v AS vertex, lab AS component FROM cc SEMI JOIN ds ON a = v"))
def grouped_local(spark, sf_dir):
    e = canonicalise(WORKLOADS["turns"].graph(spark, sf_dir)[0]).withColumn("bucket", F.shiftright("lo", 20))
    return udfs.component_of_group(e, "bucket").select("vertex", "component")


@query("merge_forests", cc_sql("sparse_bipartite"))
def merge_forests(spark, sf_dir):
    """Components of what is left when two halves of the edges are merged bucket by bucket."""
    edges, vertices = canonical(spark, sf_dir, "sparse_bipartite")
    halves = edges.select("lo", "hi", F.pmod("hi", F.lit(16)).alias("bucket"), F.pmod(F.col("lo") + F.col("hi"), F.lit(2)).alias("half"))
    merged = udfs.merge_forests(halves.filter("half = 0"), halves.filter("half = 1"))
    return connected_components(merged, vertices, src="lo", dst="hi").labels


@query("forest_agg", CLOSED["turns"])
def forest_agg(spark, sf_dir):
    """Components from one forest for each conversation."""
    workers(spark)
    edges, vertices = canonical(spark, sf_dir, "turns")
    forests = edges.groupBy(F.shiftright("lo", 20).alias("bucket")).agg(udfs.forest_agg("lo", "hi").alias("f"))
    return connected_components(forests.select(F.inline("f")), vertices, src="lo", dst="hi").labels


# ---- streams, run to what is there now ----


@query("stream_incremental", CLOSED["chain"].replace("FROM orders", "FROM orders QUALIFY count(*) OVER (PARTITION BY o_custkey) > 1"))
def stream_incremental(spark, sf_dir):
    from .sources.tables import shared_dir

    tag = f"stream-{uuid.uuid4().hex}"
    stream = incremental.replayed(WORKLOADS["chain"].graph(spark, sf_dir)[0], f"{tag}/in")
    return incremental.Incremental(spark, f"{shared_dir(spark)}/{tag}/state").run(stream, f"{shared_dir(spark)}/{tag}/checkpoint")


@query("stream_sessions", ORACLES["sessions_window"].replace("epoch_us(min(ts))::BIGINT AS first_us", "epoch_us(min(ts))::BIGINT AS first_us"))
def stream_sessions(spark, sf_dir):
    tag = f"stream-{uuid.uuid4().hex}"
    rows = table(spark, sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    got = incremental.to_table(incremental.sessions(incremental.replayed(rows, f"{tag}/in", 1)), tag)
    return got.select("user_id", F.unix_micros(F.col("session_window.start")).alias("first_us"), "n")


def _events(spark, sf_dir, *names: str) -> DataFrame:
    return table(spark, sf_dir, "events").select(*names, F.col("ts").cast("timestamp").alias("ts"))


@query("stream_deduplicated", "SELECT DISTINCT user_id, event_type, epoch_us(ts)::BIGINT AS us FROM events")
def stream_deduplicated(spark, sf_dir):
    """Every event comes twice, in other batches, and stays once."""
    tag, rows = f"stream-{uuid.uuid4().hex}", _events(spark, sf_dir, "user_id", "event_type")
    got = incremental.deduplicated(incremental.replayed(rows.unionByName(rows), f"{tag}/in"), "user_id", "event_type", "ts")
    return incremental.to_table(got, tag, "append").select("user_id", "event_type", F.unix_micros("ts").alias("us"))


@query("stream_sliding_counts", "SELECT (s * 43200000000)::BIGINT AS start_us, count(*) AS n FROM (SELECT unnest([epoch_us(ts) // 43200000000, epoch_us(ts) // 43200000000 - 1]) AS s FROM events) GROUP BY s")
def stream_sliding_counts(spark, sf_dir):
    tag = f"stream-{uuid.uuid4().hex}"
    got = incremental.to_table(incremental.sliding(incremental.replayed(_events(spark, sf_dir), f"{tag}/in", 1)), tag)
    return got.select(F.unix_micros("window.start").alias("start_us"), "n")


@query("stream_running_state", "SELECT user_id, count(*) AS n, max(epoch_us(ts))::BIGINT AS last_us FROM events GROUP BY user_id")
def stream_running_state(spark, sf_dir):
    """The last row of each user's state."""
    workers(spark)
    tag = f"stream-{uuid.uuid4().hex}"
    got = incremental.to_table(incremental.running(incremental.replayed(_events(spark, sf_dir, "user_id"), f"{tag}/in")), tag, "update")
    return got.groupBy("user_id").agg(F.max("n").alias("n"), F.max("last_us").alias("last_us"))


@query("stream_static_join", keyed(graph_sql("community"), "SELECT lab AS component, count(*) AS n FROM events JOIN cc ON v = user_id GROUP BY lab"))
def stream_static_join(spark, sf_dir):
    """Events of a stream beside the components of a table."""
    tag = f"stream-{uuid.uuid4().hex}"
    known = written(labels(spark, sf_dir, "community"), "known").withColumnRenamed("vertex", "user_id")
    rows = incremental.replayed(_events(spark, sf_dir, "user_id"), f"{tag}/in").join(known, "user_id")
    return incremental.to_table(rows.select("component"), tag, "append").groupBy("component").agg(F.count(F.lit(1)).alias("n"))


_WINDOWED = """t AS (SELECT CAST(floor(epoch_us(ts) / 86400000000) AS BIGINT) AS w, CAST(floor(epoch_us(ts) / 300000000) AS BIGINT) AS b, event_type, CAST(floor(epoch_us(ts) / 86400000000) AS BIGINT) * 1099511627776 + user_id AS v FROM events),
vs AS MATERIALIZED (SELECT DISTINCT v FROM t),
es AS (SELECT DISTINCT v AS x, min(v) OVER (PARTITION BY w, b, event_type) AS y FROM t),
ds AS MATERIALIZED (SELECT x AS a, y AS b FROM es WHERE x <> y UNION SELECT y, x FROM es WHERE x <> y)"""


@query("stream_tumbling_counts", keyed(_WINDOWED, "SELECT (v // 1099511627776)::BIGINT AS window_day, count(DISTINCT lab) AS n_components FROM cc GROUP BY ALL"))
def stream_tumbling_counts(spark, sf_dir):
    """Components of each day's graph of users who act together, from a stream of events."""
    tag = f"stream-{uuid.uuid4().hex}"
    rows = table(spark, sf_dir, "events").select("user_id", "event_type", "ts")
    seen = incremental.to_table(incremental.replayed(rows, f"{tag}/in"), tag, "append")
    edges, vertices = incremental.windowed_graph(seen)
    got = connected_components(edges, vertices).labels
    return got.groupBy(F.shiftright("vertex", 40).alias("window_day")).agg(F.count_distinct("component").alias("n_components"))


def queries() -> dict[str, Query]:
    return QUERIES


def oracle_sql() -> dict[str, str]:
    return ORACLES
