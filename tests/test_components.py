"""Engines and phases over DataFrames."""

import pytest
from pyspark.sql import functions as F

from rootweave import registry
from rootweave.functions.ids import encode, interleave
from rootweave.operators import extensions, invariants, phases, skew, views
from rootweave.operators.engine import connected_components
from rootweave.operators.model import BadGraph, canonicalise
from rootweave.plans import inspect
from rootweave.sources import generate, tables
from tests.fixtures import GRAPHS, brute


def frames(spark, name):
    vertices, edges = GRAPHS[name]
    return spark.createDataFrame(edges, "src long, dst long"), spark.createDataFrame([(v,) for v in vertices], "v long")


def as_dict(labels):
    rows = labels.collect()
    assert len(rows) == len({r.vertex for r in rows})
    return {r.vertex: r.component for r in rows}


@pytest.mark.parametrize("name", GRAPHS)
def test_hand_graphs_with_the_default_engine(spark, name):
    assert as_dict(connected_components(*frames(spark, name)).labels) == brute(*GRAPHS[name])


@pytest.mark.parametrize("engine", ["relational", "forest", "star", "local"])
@pytest.mark.parametrize("name", ["loop_and_repeat", "big_ids", "bridge"])
def test_engines_agree(spark, engine, name):
    assert as_dict(connected_components(*frames(spark, name), engine=engine).labels) == brute(*GRAPHS[name])


@pytest.mark.parametrize(("start", "jump", "settle"), [("own_id", "skip", False), ("smallest", "full", False), ("first_smaller", "single", False), ("own_id", "none", False)])
def test_relational_variants(spark, start, jump, settle):
    got = connected_components(*frames(spark, "two_triangles"), engine="relational", start=start, jump=jump, settle=settle)
    assert as_dict(got.labels) == brute(*GRAPHS["two_triangles"])
    assert got.rounds >= 1


def test_hybrid_goes_on_by_joins_above_its_limit(spark):
    edges, vertices = frames(spark, "path_up")
    got = connected_components(edges, vertices, local_limit=10)
    assert as_dict(got.labels) == brute(*GRAPHS["path_up"])


def test_edges_are_contracted_before_anything_shuffles(spark):
    from rootweave.operators.engine import contracted
    from rootweave.operators.model import oriented

    plan = contracted(oriented(spark.range(100).selectExpr("id AS src", "id + 1 AS dst")))._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "Exchange" not in plan


@pytest.mark.parametrize(("engine", "options"), [("hybrid", {"bins": (16, 352)}), ("star", {"jump": "full"}), ("forest", {"settle": True}), ("relational", {"jump": "alternate"})])
def test_options_that_an_engine_lacks_are_refused(spark, engine, options):
    with pytest.raises(ValueError, match="has no choice of"):
        connected_components(*frames(spark, "bridge"), engine=engine, **options)


def test_the_last_task_of_the_merge_tree_has_a_limit(spark):
    with pytest.raises(ValueError, match="last task"):
        connected_components(*frames(spark, "path_up"), engine="forest", local_limit=10)


def test_single_points_asking_vertices_to_their_roots(spark):
    from rootweave.operators import phases

    parent = spark.createDataFrame([(0, 0), (1, 0), (2, 1), (3, 2), (4, 3), (9, 9)], "v long, p long")
    roots, joins = phases.climb(spark.createDataFrame([(4, 9)], "lo long, hi long"), parent)
    assert {tuple(r) for r in roots.collect()} == {(4, 0), (9, 9)} and joins == 5
    assert {tuple(r) for r in phases.pointed(parent, roots).collect()} == {(0, 0), (1, 0), (2, 1), (3, 2), (4, 0), (9, 9)}


def test_local_refuses_what_is_too_large(spark):
    with pytest.raises(ValueError, match="too many for one task"):
        connected_components(*frames(spark, "clique"), engine="local", local_limit=10)


def test_bins_and_salts(spark):
    edges = generate.star(spark, 354).unionByName(generate.star(spark, 17, 0).select((F.col("src") + 1000).alias("src"), (F.col("dst") + 1000).alias("dst")))
    canon = canonicalise(edges)
    kinds = {r.v: (r.degree, r.bin) for r in skew.worklist(canon).collect()}
    assert (kinds[0], kinds[1000], kinds[5]) == ((353, "high"), (16, "low"), (1, "low"))
    got = as_dict(connected_components(edges, engine="relational", bins=(16, 352), salt=4).labels)
    assert set(got.values()) == {0, 1000} and len(got) == 354 + 17
    hub = canon.filter("lo = 0")
    few = skew.lookup(hub, "lo", canon.select(F.col("lo").alias("v"), F.col("lo").alias("p")).distinct(), "a", hub.select(F.col("lo").alias("v")).distinct(), False, 4)
    assert few.count() == hub.count()


def test_election_and_hooks(spark):
    live = spark.createDataFrame([(2, 9), (4, 9), (4, 7)], "lo long, hi long")
    parent = spark.createDataFrame([(v, v) for v in (2, 4, 7, 9)], "v long, p long")
    after = phases.hook(parent, live)
    assert {tuple(r) for r in after.collect()} == {(2, 2), (4, 4), (7, 4), (9, 2)}
    assert {tuple(r) for r in phases.relabel(live, after).collect()} == {(2, 4)}
    nonroot = spark.createDataFrame([(9, 6), (6, 6), (3, 3)], "v long, p long")
    edge = spark.createDataFrame([(3, 9)], "lo long, hi long")
    assert (9, 6) in {tuple(r) for r in phases.hook(nonroot, edge).collect()}
    assert {tuple(r) for r in phases.relabel(edge, nonroot).collect()} == {(3, 6)}


def test_bad_input_is_refused(spark):
    with pytest.raises(BadGraph):
        connected_components(spark.createDataFrame([("a", "b")], "src string, dst string"))
    with pytest.raises(ValueError, match="no such engine"):
        connected_components(*frames(spark, "lonely"), engine="magic")
    assert canonicalise(spark.createDataFrame([(1, None), (None, 2), (3, 3), (5, 4)], "src long, dst long")).collect() == [(4, 5)]


def test_views_and_invariants(spark):
    edges, vertices = frames(spark, "two_triangles")
    labels = connected_components(edges, vertices).labels
    canon = canonicalise(edges)
    assert {tuple(r) for r in views.sizes(labels).collect()} == {(0, 3), (3, 3)}
    assert views.histogram(labels).collect() == [(3, 2)]
    assert [list(r.members) for r in views.members(labels).orderBy("component").collect()] == [[0, 1, 2], [3, 4, 5]]
    pairs = spark.createDataFrame([(0, 2), (0, 3), (0, 77)], "a long, b long")
    assert {(r.a, r.b, r.same) for r in views.same(labels, pairs).collect()} == {(0, 2, True), (0, 3, False), (0, 77, None)}
    for broken in (invariants.torn_edges(labels, canon), invariants.not_smallest(labels), invariants.not_fixed(labels), views.quotient(labels, canon)):
        assert broken.isEmpty()
    wrong = labels.withColumn("component", F.lit(9))
    assert not invariants.not_smallest(wrong).isEmpty() and not invariants.not_fixed(wrong).isEmpty()


def test_forests(spark):
    edges = spark.createDataFrame([(0, 1, 5), (1, 2, 1), (0, 2, 2), (3, 4, 7)], "src long, dst long, w long")
    canon = edges.select(F.col("src").alias("lo"), F.col("dst").alias("hi"), F.col("w").alias("weight"))
    vertices = spark.range(6).withColumnRenamed("id", "v")
    assert extensions.spanning_forest(canon, vertices).count() == 3
    assert {tuple(r) for r in extensions.min_spanning_forest(canon, vertices).collect()} == {(1, 2, 1), (0, 2, 2), (3, 4, 7)}


def test_lsh_finds_nine_tenths_of_the_pairs(spark, sf):
    import numpy as np

    rows = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet").select("vec_id", "embedding")
    ids, x = zip(*[(r.vec_id, r.embedding) for r in rows.collect()], strict=True)
    x = np.array(x, float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    a, b = np.nonzero(np.triu(x @ x.T >= 0.380001, 1))
    want = {tuple(sorted((ids[i], ids[j]))) for i, j in zip(a, b, strict=True)}
    got = {tuple(r) for r in extensions.lsh_pairs(rows, "vec_id", "embedding", 0.380001).collect()}
    print("recall", len(got & want), len(want), "extra", len(got - want))
    assert len(got - want) <= 2 and len(got & want) >= 0.9 * len(want)


def test_ids(spark):
    df = spark.createDataFrame([("b",), ("a",), ("b",), (None,), ("c",)], "k string")
    assert {(r.key, r.id) for r in encode(df, "k").collect()} == {("a", 0), ("b", 1), ("c", 2)}
    assert encode(df, "k", "hash").count() == 3
    assert spark.range(3).select(interleave(F.col("id"), 1)).collect()[2][0] == 5


def test_plans_have_no_product_and_no_single_partition(spark, sf):
    labels = registry.labels(spark, sf, "order_part")
    assert inspect.faults(labels) == []
    parent = spark.range(1000).select(F.col("id").alias("v"), (F.col("id") / 2).cast("long").alias("p"))
    assert inspect.exchanges(phases.jump(parent)) <= 2


def test_flagship_has_28_components(spark, sf):
    labels = registry.flagship(spark, sf)
    assert labels.count() == 1700 and views.count(labels).first()[0] == 28


@pytest.mark.parametrize("code", ["T1", "T2", "T3", "T4", "T5", "G2", "G3", "G5", "P2", "P3", "P4", "P5", "P6", "S1", "S4", "X1", "X2", "X3"])
def test_baselines(spark, code):
    from rootweave import baselines

    graph = ([*range(9), 20], [(0, 1), (1, 2), (2, 0), (3, 7), (7, 5), (8, 6)])
    canon = canonicalise(spark.createDataFrame(graph[1], "src long, dst long"))
    vertices = spark.createDataFrame([(v,) for v in graph[0]], "v long")
    assert as_dict(baselines.ALL[code](canon, vertices)) == brute(*graph)


def test_recursive_walks_go_on_past_their_depth(spark):
    from rootweave import baselines

    graph = ([*range(30), 40], [(i, i + 1) for i in range(29)])
    canon = canonicalise(spark.createDataFrame(graph[1], "src long, dst long"))
    vertices = spark.createDataFrame([(v,) for v in graph[0]], "v long")
    assert as_dict(baselines.ALL["X3"](canon, vertices)) == brute(*graph)


def test_members_of_large_components(spark):
    labels = spark.range(1500).select(F.col("id").alias("vertex"), F.when(F.col("id") < 1200, 0).otherwise(F.col("id")).cast("long").alias("component"))
    got = {r.component: list(r.members) for r in views.members(labels).collect()}
    assert len(got) == 301 and got[0] == list(range(1200))


def test_incremental_batches_in_any_split(spark, tmp_path):
    from rootweave.streaming.incremental import Incremental

    edges = [(1, 2), (4, 5), (2, 4), (8, 9), (5, 1)]
    state = Incremental(spark, f"file://{tmp_path}")
    for i, batch in enumerate(([edges[0], edges[1]], [edges[2]], [edges[3], edges[4]], [edges[0]])):
        state.add(spark.createDataFrame(batch, "src long, dst long"), i)
    assert as_dict(state.labels()) == brute([], edges)


def test_incremental_goes_on_after_a_restart(spark, tmp_path):
    from rootweave.streaming.incremental import Incremental

    edges = [(1, 2), (4, 5), (2, 4)]
    frame = lambda part: spark.createDataFrame(part, "src long, dst long")
    Incremental(spark, f"file://{tmp_path}").add(frame(edges[:2]), 0)
    for _ in range(2):  # the second time as a batch that runs again
        Incremental(spark, f"file://{tmp_path}").add(frame(edges[2:]), 1)
    again = Incremental(spark, f"file://{tmp_path}")
    assert again.versions() == [0, 1]
    assert as_dict(again.labels()) == brute([], edges)


def test_sources_and_sinks(spark, tmp_path):
    from rootweave.sources import io

    (tmp_path / "e.txt").write_text("# comment\n1\t2\n2\t3\n")
    (tmp_path / "r.gr").write_text("c x\np sp 3 2\na 1 2 7\na 2 3 9\n")
    (tmp_path / "m.mtx").write_text("%%Matrix\n% c\n3 3 2\n1 2\n2 3\n")
    (tmp_path / "e.json").write_text('{"src": 1, "dst": 2}\n')
    at = f"file://{tmp_path}"
    assert {tuple(r) for r in io.edge_list(spark, f"{at}/e.txt").collect()} == {(1, 2), (2, 3)}
    assert {tuple(r) for r in io.road_lines(spark, f"{at}/r.gr").collect()} == {(1, 2, 7), (2, 3, 9)}
    assert {tuple(r) for r in io.coordinate_matrix(spark, f"{at}/m.mtx").collect()} == {(0, 1), (1, 2)}
    assert io.json_edges(spark, f"{at}/e.json").collect() == [(1, 2)]
    csr = spark.createDataFrame([(7, [9, 5, 2]), (1, [4, 8])], "v long, neigh array<long>")
    assert {(r.v, tuple(r.neigh)) for r in io.to_csr(io.from_csr(csr)).collect()} == {(7, (9, 5, 2)), (1, (4, 8))}
    io.write_labels(spark.createDataFrame([(1, 1), (2, 1)], "vertex long, component long"), f"{at}/out", "component", 4)
    assert spark.read.parquet(f"{at}/out").count() == 2


def test_udtf_and_groups(spark):
    from rootweave.operators import udfs

    edges = spark.createDataFrame([(0, 1, 0), (1, 2, 0), (10, 11, 1)], "lo long, hi long, g long")
    want = {(0, 0), (1, 0), (2, 0), (10, 10), (11, 10)}
    assert {tuple(r) for r in udfs.local_by_udtf(edges, "g").collect()} == want
    assert {(r.vertex, r.component) for r in udfs.component_of_group(edges, "g").collect()} == want
    merged = udfs.merge_forests(edges.select("lo", "hi", F.lit(0).alias("bucket")), edges.select("lo", "hi", F.lit(0).alias("bucket")))
    assert merged.count() == 3
    forests = edges.union(edges).groupBy("g").agg(udfs.forest_agg("lo", "hi").alias("f")).select("g", F.inline("f"))
    assert {tuple(r) for r in forests.collect()} == {(0, 0, 1), (0, 0, 2), (1, 10, 11)}


def test_moved_counts_the_bytes_of_a_job_only(spark):
    rows = spark.range(0, 1000, 1, 4)
    save = lambda df: df.write.format("noop").mode("overwrite").save()
    plain = inspect.moved(spark, lambda: save(rows))
    assert (plain["stages"], plain["tasks"], plain["shuffled"]) == (1, 4, 0)
    dealt = inspect.moved(spark, lambda: save(rows.repartition(3)))
    assert dealt["stages"] == 2 and dealt["shuffled"] == dealt["fetched"] > 0


def test_a_cluster_without_a_shared_folder_is_refused():
    class Context:
        master = "spark://host:7077"

        def getConf(self):
            return {}

        @property
        def _jsc(self):
            return self

        sc = lambda self: self
        getCheckpointDir = lambda self: self
        isEmpty = lambda self: True

    class Session:
        sparkContext, conf = Context(), {}

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        tables.shared_dir(Session())


@pytest.mark.parametrize("code", ["P3", "P3_pull", "P3_auto"])
def test_searches_run_together(spark, code):
    """Three hundred components take no more jobs than one."""
    from rootweave import baselines

    find = {**baselines.ALL, **baselines.MODES}[code]
    jobs = []
    for n in (1, 300):
        rows = [(10 * i + a, 10 * i + b) for i in range(n) for a, b in ((0, 5), (5, 3), (3, 7))]
        edges = spark.createDataFrame([(min(r), max(r)) for r in rows], "lo long, hi long")
        vertices = spark.createDataFrame([(10 * i + k,) for i in range(n) for k in (0, 3, 5, 7, 9)], "v long")
        group = f"{code}-{n}"
        spark.sparkContext.setJobGroup(group, group)
        got = dict(find(edges, vertices).collect())
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        jobs.append(len(spark.sparkContext.statusTracker().getJobIdsForGroup(group)))
        assert got == {10 * i + k: 10 * i + (9 if k == 9 else 0) for i in range(n) for k in (0, 3, 5, 7, 9)}
    assert jobs[1] <= jobs[0] + 10


def test_recursive_sql_beyond_the_row_limit(spark):
    """More walks than the session lets a recursive query have, in several rounds; the setting stays as it was."""
    from rootweave import baselines

    name = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(name)
    spark.conf.set(name, "50")
    try:
        edges = spark.createDataFrame([(100 * c + i, 100 * c + i + 1) for c in range(4) for i in range(15)], "lo long, hi long")
        got = dict(baselines.ALL["X3"](edges, spark.createDataFrame([(100 * c + i,) for c in range(4) for i in range(17)], "v long")).collect())
        assert spark.conf.get(name) == "50"
    finally:
        spark.conf.set(name, before)
    assert got == {100 * c + i: 100 * c + (16 if i == 16 else 0) for c in range(4) for i in range(17)}
