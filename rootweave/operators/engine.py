"""Connected components: the engines that put the phases together.

relational  joins and aggregations only, one version of the parent table a round
forest      each task contracts its edges to a spanning forest, forests merge in a tree
hybrid      every task contracts the edges it reads, before anything shuffles; what is
            left is contracted again by ranges of hash while that shrinks it, then one
            task ends it if at most local_limit edges live, else relational rounds do
star        alternating large-star and small-star rounds
local       all in one task, edge by edge; guarded by local_limit
auto        hybrid, or relational if bins are asked for

The start value, the way of shortening and the final pass hold for every engine that
has them; an option that an engine doesn't have is refused.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..sources.tables import workers, written
from . import kernel, phases
from .model import Result, canonicalise, oriented, vertices_of

ENGINES = ("auto", "relational", "forest", "hybrid", "star", "local")
#: Edges that a task takes in before it folds them into its forest.
FOLD = 1 << 21
#: The chosen start value, way of shortening and final pass.
KINDS = ("first_smaller", "skip", "single")


def connected_components(
    edges: DataFrame,
    vertices: DataFrame | None = None,
    *,
    src: str = "src",
    dst: str = "dst",
    pos: str | None = None,
    start: str = "first_smaller",
    jump: str = "skip",
    final: str = "single",
    settle: bool | str = "auto",
    engine: str = "auto",
    bins: tuple[int, int] | None = None,
    salt: int = 32,
    max_rounds: int = 64,
    local_limit: int = 5_000_000,
) -> Result:
    """Label every vertex with the smallest id of its component.

    Rows of edges may repeat, run both ways or be loops; a null end drops the edge.
    Vertices without an edge are their own component. All variants give the same labels.
    """
    if engine not in ENGINES or start not in kernel.STARTS or jump not in kernel.JUMPS or final not in kernel.FINALS:
        raise ValueError(f"no such engine or variant: {engine}, {start}, {jump}, {final}")
    if engine == "auto":
        engine = "relational" if bins else "hybrid"
    refused = {
        "bins": bins and engine != "relational",
        "settle": settle != "auto" and engine != "relational",
        "jump alternate": jump == "alternate" and engine != "local",
        "start, jump and final": engine == "star" and (start, jump, final) != ("first_smaller", "skip", "single"),
    }
    if found := [k for k, is_so in refused.items() if is_so]:
        raise ValueError(f"engine {engine} has no choice of {', '.join(found)}")
    workers(edges.sparkSession)
    if engine in ("hybrid", "forest"):
        rows = oriented(edges, src, dst, pos)
        if pos and start == "first_smaller":
            rows = rows.sortWithinPartitions("hi", "pos", "lo")
        if engine == "forest":
            return Result(with_vertices(merge_tree(rows, (start, jump, final), local_limit), vertices))
        return hybrid(rows, vertices, (start, jump, final), local_limit, max_rounds)
    canon = canonicalise(edges, src, dst, pos)
    if engine == "local":
        return local(canon, vertices, start, jump, final, local_limit)
    canon = written(canon, "edges")
    if engine == "star":
        from ..baselines.contraction import two_star

        return Result(two_star(canon, vertices_of(canon, vertices)))
    return relational(canon, vertices_of(canon, vertices), start, jump, final, settle, bins, salt, max_rounds)


def with_vertices(labels: DataFrame, vertices: DataFrame | None) -> DataFrame:
    """labels (v, p) of non-roots, completed to (vertex, component) of all vertices."""
    if vertices is None:
        roots = labels.select(F.col("p").alias("v"), "p").distinct()
        return labels.select("v", "p").unionByName(roots).select(F.col("v").alias("vertex"), F.col("p").alias("component"))
    return vertices_of(None, vertices).join(labels, "v", "left").select(F.col("v").alias("vertex"), F.coalesce("p", "v").alias("component"))


def contracted(edges: DataFrame, kinds: tuple[str, str, str] = KINDS) -> DataFrame:
    """A spanning forest of each task's edges: at most as many rows as the task has vertices."""
    return edges.select("lo", "hi").mapInArrow(kernel.forest(FOLD, *kinds), "lo long, hi long")


def finish(edges: DataFrame, kinds: tuple[str, str, str] = KINDS) -> DataFrame:
    """Labels (v, p) of the non-roots, by one task."""
    return contracted(edges.coalesce(1), kinds).select(F.col("hi").alias("v"), F.col("lo").alias("p"))


def merge_tree(edges: DataFrame, kinds: tuple[str, str, str] = KINDS, limit: int = 5_000_000, fan: int = 8) -> DataFrame:
    """Forests of tasks, merged `fan` at a time; the last task takes at most `limit` edges."""
    n = max(1, int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = contracted(edges, kinds)
    while (n := n // fan) > 1:
        rows = contracted(rows.repartition(n, "hi"), kinds)
    rows = written(rows, "forest")
    if (live := rows.count()) > limit:
        raise ValueError(f"{live} edges are too many for the last task (local_limit {limit}); use hybrid")
    return finish(rows, kinds)


def hybrid(edges: DataFrame, vertices: DataFrame | None, kinds: tuple[str, str, str] = KINDS, local_limit: int = 5_000_000, max_rounds: int = 64) -> Result:
    forest, metrics, level = written(contracted(edges, kinds), "forest"), [], 0
    while True:
        live = forest.count()
        metrics.append({"round": level, "name": "live_edges", "value": live})
        if live <= local_limit:
            return Result(with_vertices(finish(forest, kinds), vertices), level + 1, metrics)
        if level and live > 0.8 * metrics[-2]["value"]:
            break
        level += 1
        forest = written(contracted(forest.repartition(live // FOLD + 1, "hi"), kinds), "forest")
    start, jump, final = kinds
    canon = forest.distinct()
    got = relational(canon, vertices_of(canon, vertices), start, jump, final, "auto", None, 32, max_rounds, local_limit)
    return Result(got.labels, level + got.rounds, metrics + got.metrics)


def local(canon: DataFrame, vertices: DataFrame | None, start: str, jump: str, final: str, limit: int) -> Result:
    if (n := canon.count()) > limit:
        raise ValueError(f"{n} edges are too many for one task (local_limit {limit}); use another engine")
    order = ["hi", "pos", "lo"] if "pos" in canon.columns else ["hi", "lo"]
    one = canon.coalesce(1).sortWithinPartitions(*order).select("lo", "hi")
    return Result(with_vertices(one.mapInArrow(kernel.scalar(start, jump, final), "v long, p long").filter("v <> p"), vertices), 1)


def counters(edges: DataFrame, start: str = "first_smaller", jump: str = "skip", final: str = "single") -> DataFrame:
    """Parent reads and writes, path lengths, links and retries of the one-task engine on canonical edges."""
    order = ["hi", "pos", "lo"] if "pos" in edges.columns else ["hi", "lo"]
    one = edges.coalesce(1).sortWithinPartitions(*order).select("lo", "hi")
    return one.mapInArrow(kernel.scalar(start, jump, final, True), "name string, value double")


def relational(canon: DataFrame, vertices: DataFrame, start: str, jump: str, final: str, settle: bool | str, bins: tuple[int, int] | None, salt: int, max_rounds: int, local_limit: int = 0) -> Result:
    """Rounds of jump, relabel, hook, each over hash partitions; the driver sees counts only."""
    from . import skew

    vertices = written(vertices, "vertices")
    parent = phases.start(canon, vertices, start)
    rename = (lambda e, p: skew.relabel(e, p, bins, salt)) if bins else phases.relabel
    parent = written(parent, "parent")
    metrics: list[dict] = []
    edges, joins = canon.select("lo", "hi"), 0
    note = lambda r, **x: metrics.extend({"round": r, "name": k, "value": v} for k, v in x.items())
    deep = settle is True or settle == "auto" and jump == "skip" and start != "own_id"
    if deep or jump == "full":
        parent, more = phases.flatten(parent, "single")
        parent, joins = written(parent, "parent"), joins + more
    for r in range(1, max_rounds + 1):
        if jump in ("single", "none"):  # the ends of live edges walk up to their roots; single: and then point there
            roots, more = phases.climb(edges, parent)
            joins += more
            edges = written(rename(edges, roots), "live")
            if jump == "single":
                parent = written(phases.pointed(parent, roots), "parent")
        else:
            edges = written(rename(edges, parent), "live")
        live = edges.count()
        note(r, live_edges=live)
        if not live or live <= local_limit:
            if live:  # between the roots one task can end it
                roots, more = phases.climb(edges, parent)
                top = finish(phases.relabel(edges, roots)).select("v", F.col("p").alias("q"))
                parent, joins = written(parent.join(top, "v", "left").select("v", F.coalesce("q", "p").alias("p")), "parent"), joins + more
            flat, more = phases.flatten(parent, final)
            note(r, self_joins=joins + more)
            return Result(flat.select(F.col("v").alias("vertex"), F.col("p").alias("component")), r, metrics)
        won = written(phases.elect(edges), "won")
        hooks = won.count()
        note(r, hooks=hooks, lost=live - hooks)
        parent = written(phases.hook(parent, edges, won), "parent")
        if jump == "skip":
            parent, joins = written(phases.jump(parent), "parent"), joins + 1
        elif jump == "full":
            parent, more = phases.flatten(parent, "skip")
            joins += more
    raise RuntimeError(f"not done after {max_rounds} rounds")
