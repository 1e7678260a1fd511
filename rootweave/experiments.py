"""The paper's experiments, rerun on the given tables: rows (workload, variant, seconds, relative).

`relative` is the time over that of the chosen variant; above 1 is slower. Times
are medians of `runs` with inputs written and counted first. `summary` gives the
geometric mean, wins and extremes of each variant.
"""

from __future__ import annotations

import json
import statistics
import subprocess
import sys
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from . import baselines
from .operators import kernel, phases
from .operators.engine import connected_components, counters, local
from .operators.model import canonicalise, vertices_of
from .plans import inspect
from .sources.tables import workers, written
from .sources.workloads import WORKLOADS

SMALL = ("copurchase", "islands", "chain", "turns", "citation", "sparse_bipartite", "cust_order", "longpath")
SCHEMA = "workload string, variant string, seconds double, relative double"


def prepared(spark: SparkSession, sf_dir: str, key: str) -> tuple[DataFrame, DataFrame]:
    raw, v = WORKLOADS[key].graph(spark, sf_dir)
    workers(spark)
    return written(canonicalise(raw, pos="pos" if WORKLOADS[key].pos else None), "edges"), written(vertices_of(raw, v), "vertices")


def timed(job: Callable[[], DataFrame], runs: int = 3) -> float:
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        job().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return statistics.median(took)


def compared(spark: SparkSession, sf_dir: str, chosen: str, variants: dict[str, Callable[[DataFrame, DataFrame], DataFrame]], workloads=SMALL, runs: int = 3) -> DataFrame:
    rows = []
    for key in workloads:
        e, v = prepared(spark, sf_dir, key)
        took = {name: timed(lambda f=f, e=e, v=v: f(e, v), runs) for name, f in variants.items()}
        rows += [(key, name, s, s / took[chosen]) for name, s in took.items()]
    return spark.createDataFrame(rows, SCHEMA)


#: The chosen variant, and those that differ from it in one choice.
CHOSEN = "first_smaller:skip:single"
ABLATIONS = {
    "start": [(s, "skip", "single") for s in kernel.STARTS],
    "jump": [("first_smaller", j, "single") for j in ("skip", "single", "full", "none")],
    "final": [("first_smaller", "skip", f) for f in kernel.FINALS],
}


def kernel_ablation(spark: SparkSession, sf_dir: str, workloads=SMALL, runs: int = 3) -> DataFrame:
    """(workload, variant, name, value, relative): counters and seconds of the edge-by-edge kernel, timed inside its task.

    Names: seconds, s_start, s_compute, s_flatten, reads, writes, reads_per_write,
    path_mean, path_max, links, retries. relative is the value over that of the chosen variant.
    """
    kinds = sorted({k for own in ABLATIONS.values() for k in own})
    out = None
    for key in workloads:
        e, _ = prepared(spark, sf_dir, key)
        order = ["hi", "pos", "lo"] if "pos" in e.columns else ["hi", "lo"]
        one = e.coalesce(1).sortWithinPartitions(*order).select("lo", "hi")
        row = written(one.mapInArrow(kernel.profiled(kinds, runs), "variant string, name string, value double"), "ablation").withColumn("workload", F.lit(key))
        out = row if out is None else out.unionByName(row)
    split = out.filter("name in ('reads', 'writes')").groupBy("workload", "variant").pivot("name", ["reads", "writes"]).agg(F.first("value"))
    out = out.unionByName(split.select("variant", F.lit("reads_per_write").alias("name"), (F.col("reads") / F.greatest("writes", F.lit(1.0))).alias("value"), "workload"))
    base = out.filter(F.col("variant") == CHOSEN).select("workload", "name", F.col("value").alias("chosen"))
    return out.join(base, ["workload", "name"]).select("workload", "variant", "name", "value", F.when(F.col("chosen") != 0, F.col("value") / F.col("chosen")).alias("relative"))


def _cc(**options):
    return lambda e, v: connected_components(e, v, src="lo", dst="hi", pos="pos" if "pos" in e.columns else None, **options).labels


def start_ablation(spark, sf_dir, engine="local", **kw):
    return compared(spark, sf_dir, "first_smaller", {s: _cc(engine=engine, start=s) for s in kernel.STARTS}, **kw)


def jump_ablation(spark, sf_dir, engine="local", **kw):
    return compared(spark, sf_dir, "skip", {j: _cc(engine=engine, jump=j) for j in ("skip", "single", "full", "none")}, **kw)


def final_ablation(spark, sf_dir, engine="local", **kw):
    return compared(spark, sf_dir, "single", {f: _cc(engine=engine, final=f) for f in kernel.FINALS}, **kw)


GROUPS = {"distributed": ("T3", "T4", "T5", "G2", "G3", "G4", "G5", "X1", "X2"), "parallel": ("P1", "P2", "P3", "P4", "P5", "P6"), "serial": ("T1", "T2", "S1", "S2", "S3", "S4")}


def compare(spark, sf_dir, group="distributed", **kw):
    """The default engine (serial: the one-task engine) against a group of baselines."""
    own = (lambda e, v: local(e, v, "first_smaller", "skip", "single", 5_000_000).labels) if group == "serial" else _cc()
    return compared(spark, sf_dir, "own", {"own": own} | {c: baselines.ALL[c] for c in GROUPS[group]}, **kw)


def across_engines(spark, sf_dir, **kw):
    return compared(spark, sf_dir, "auto", {e: _cc(engine=e) for e in ("auto", "relational", "forest", "star", "local")}, **kw)


def bin_sweep(spark, sf_dir, workloads=("supply", "rmat"), **kw):
    bins = {"none": None, "4-64": (4, 64), "16-352": (16, 352), "64-1024": (64, 1024)}
    return compared(spark, sf_dir, "16-352", {n: _cc(engine="relational", bins=b) for n, b in bins.items()}, workloads, **kw)


def order_sensitivity(spark, sf_dir, workloads=("longpath", "lattice"), **kw):
    """Ids as they are, turned round, and shuffled by a hash."""

    def relabelled(change):
        return lambda e, v: connected_components(e.select(change("lo").alias("src"), change("hi").alias("dst")), v.select(change("v").alias("v")), engine="relational").labels

    kinds = {"as_is": F.col, "reversed": lambda c: -F.col(c), "shuffled": lambda c: F.shiftrightunsigned(F.xxhash64(F.col(c)), 1)}
    return compared(spark, sf_dir, "as_is", {n: relabelled(f) for n, f in kinds.items()}, workloads, **kw)


def scaling(spark, sf_dir, partitions=(1, 2, 4, 8), **kw):
    """Edges dealt to so many tasks."""
    return compared(spark, sf_dir, str(partitions[0]), {str(p): (lambda e, v, p=p: connected_components(e.repartition(p), v, src="lo", dst="hi").labels) for p in partitions}, **kw)


def data_moved(spark: SparkSession, sf_dir: str, workloads=SMALL, engines=("hybrid", "relational", "forest", "star"), codes=("T3", "T4", "T5", "G5", "X1", "X2")) -> DataFrame:
    """(workload, variant, name, value) of stages, tasks and bytes read, shuffled, spilled and written by engines and baselines."""
    rows = []
    for key in workloads:
        e, v = prepared(spark, sf_dir, key)
        for name, f in ({x: _cc(engine=x) for x in engines} | {c: baselines.ALL[c] for c in codes}).items():
            got = inspect.moved(spark, lambda f=f: f(e, v).write.format("noop").mode("overwrite").save())
            rows += [(key, name, what, n) for what, n in got.items()]
    return spark.createDataFrame(rows, "workload string, variant string, name string, value long")


def volumes(rows: DataFrame) -> DataFrame:
    """The rows of `data_moved`, one line a graph and variant."""
    return rows.groupBy("workload", "variant").pivot("name", ["stages", "tasks", *inspect.MOVED]).agg(F.first("value")).orderBy("workload", "shuffled", "variant")


def threads(sf_dir: str, counts=(1, 2, 4, 8), workloads=("order_part", "copurchase_full"), runs: int = 3) -> list[tuple[str, str, float, float]]:
    """Rows of `SCHEMA`: the default engine on so many cores, each in a session of its own; relative to the first count."""
    out: list[tuple[str, str, float, float]] = []
    for n in counts:
        call = [sys.executable, "-c", f"from rootweave import experiments; experiments.on_cores({n}, {sf_dir!r}, {tuple(workloads)!r}, {runs})"]
        root = str(Path(__file__).resolve().parents[1])
        got = subprocess.run(call, cwd=root, capture_output=True, text=True, check=True).stdout.strip().splitlines()[-1]
        out += [(key, str(n), s, s / next((x[2] for x in out if x[0] == key), s)) for key, s in json.loads(got).items()]
    return out


def on_cores(n: int, sf_dir: str, workloads, runs: int) -> None:
    """Print the median seconds of each workload on n cores, after one run to warm up."""
    spark = session(str(n))
    took = {}
    for key in workloads:
        e, v = prepared(spark, sf_dir, key)
        timed(lambda e=e, v=v: _cc()(e, v), 1)
        took[key] = timed(lambda e=e, v=v: _cc()(e, v), runs)
    spark.stop()
    print(json.dumps(took))


def access_profile(spark: SparkSession, sf_dir: str, workloads=SMALL) -> DataFrame:
    """(workload, jump, name, value, relative to skip) of parent reads, writes and path lengths."""
    out = None
    for key in workloads:
        e, _ = prepared(spark, sf_dir, key)
        for j in kernel.JUMPS:
            row = counters(e, jump=j).select(F.lit(key).alias("workload"), F.lit(j).alias("jump"), "name", "value")
            out = row if out is None else out.unionByName(row)
    out = written(out, "access")
    base = out.filter("jump = 'skip'").select("workload", "name", F.col("value").alias("chosen"))
    return out.join(base, ["workload", "name"]).select("workload", "jump", "name", "value", F.when(F.col("chosen") != 0, F.col("value") / F.col("chosen")).alias("relative"))


def phase_shares(spark: SparkSession, sf_dir: str, workloads=SMALL) -> DataFrame:
    """(workload, phase, seconds, share) of the relational engine's start, compute and flatten."""
    rows = []
    for key in workloads:
        e, v = prepared(spark, sf_dir, key)
        began = time.perf_counter()
        parent = written(phases.start(e, v, "first_smaller"), "parent")
        marks = [("start", time.perf_counter() - began)]
        began, live = time.perf_counter(), e.select("lo", "hi")
        while True:
            live = written(phases.relabel(live, parent), "live")
            if live.isEmpty():
                break
            parent = written(phases.jump(written(phases.hook(parent, live), "parent")), "parent")
        marks.append(("compute", time.perf_counter() - began))
        began = time.perf_counter()
        phases.flatten(parent, "single")[0].write.format("noop").mode("overwrite").save()
        marks.append(("flatten", time.perf_counter() - began))
        total = sum(s for _, s in marks)
        rows += [(key, p, s, s / total) for p, s in marks]
    return spark.createDataFrame(rows, "workload string, phase string, seconds double, share double")


def summary(results: DataFrame, tie: float = 0.02) -> DataFrame:
    """Of each variant: geometric mean, least and greatest ratio, first places, and wins, ties and losses against the chosen one."""
    first = Window.partitionBy("workload").orderBy("seconds", "variant")
    near_ = F.abs(F.col("relative") - 1) <= tie
    return results.filter("relative > 0").withColumn("place", F.row_number().over(first)).groupBy("variant").agg(
        F.round(F.exp(F.avg(F.log("relative"))), 3).alias("geomean"),
        F.round(F.min("relative"), 3).alias("best"),
        F.round(F.max("relative"), 3).alias("worst"),
        F.count_if(F.col("place") == 1).alias("first_places"),
        F.count_if(~near_ & (F.col("relative") < 1)).alias("wins"),
        F.count_if(near_).alias("ties"),
        F.count_if(~near_ & (F.col("relative") > 1)).alias("losses"),
    )


EIGHTEEN = tuple("lattice triangulation copurchase_full copurchase order_part longpath chain web rmat kron random community citation supply cust_order islands sparse_bipartite cosupply".split())


def _table(title: str, rows: list, columns: list[str]) -> str:
    show = lambda x: f"{x:.4g}" if isinstance(x, float) else str(x)
    return "\n".join([f"\n## {title}\n", "| " + " | ".join(columns) + " |", "|-" * len(columns) + "|", *("| " + " | ".join(show(r[c]) for c in columns) + " |" for r in rows)]) + "\n"


def report(spark: SparkSession, sf_dir: str, out: str) -> None:
    """Run the experiments and append their rows to a file, table by table."""

    def put(title, df, *columns):
        rows = df.collect()
        with open(out, "a") as f:
            f.write(_table(title, rows, list(columns) or df.columns))

    all_ = written(kernel_ablation(spark, sf_dir, EIGHTEEN), "ablation")
    seconds = all_.filter("name = 'seconds'").select("workload", "variant", F.col("value").alias("seconds"), "relative")
    for what, kinds in ABLATIONS.items():
        own = [":".join(k) for k in kinds]
        put(f"{what}: seconds relative to the chosen variant, eighteen graphs", summary(seconds.filter(F.col("variant").isin(own))).orderBy("geomean"))
        wide = seconds.filter(F.col("variant").isin(own)).groupBy("workload").pivot("variant", own).agg(F.round(F.first("relative"), 2)).orderBy("workload")
        put(f"{what}: by graph", wide)
    jumps = [":".join(k) for k in ABLATIONS["jump"]]
    mean = F.round(F.exp(F.avg(F.log(F.when(F.col("relative") > 0, F.col("relative"))))), 3)
    counts = all_.filter(F.col("variant").isin(jumps) & F.col("name").isin("reads", "writes", "reads_per_write", "path_mean", "path_max"))
    put("parent reads and writes: geometric means relative to skip, and reads per write", counts.filter("name in ('reads', 'writes')").groupBy("variant").pivot("name", ["reads", "writes"]).agg(mean).join(counts.filter("name = 'reads_per_write'").groupBy("variant").agg(F.round(F.avg("value"), 3).alias("reads_per_write")), "variant").orderBy("variant"))
    paths = counts.filter("name in ('path_mean', 'path_max')").groupBy("workload", "variant").pivot("name", ["path_mean", "path_max"]).agg(F.round(F.first("value"), 3))
    put("path lengths", paths.filter(F.col("variant").isin(CHOSEN, "first_smaller:none:single")).orderBy("variant", "workload"))
    shares = all_.filter((F.col("variant") == CHOSEN) & F.col("name").startswith("s_")).groupBy("workload").pivot("name", ["s_start", "s_compute", "s_flatten"]).agg(F.first("value"))
    total = F.col("s_start") + F.col("s_compute") + F.col("s_flatten")
    put("shares of the phases", shares.select("workload", *[F.round(F.col(f"s_{p}") / total, 3).alias(p) for p in ("start", "compute", "flatten")]).orderBy("workload"))
    some = ("copurchase", "supply")
    for title, rows in (
        ("one task: own against serial methods", lambda: compare(spark, sf_dir, "serial", workloads=("copurchase", "supply", "lattice", "order_part"), runs=2)),
        ("engines", lambda: across_engines(spark, sf_dir, workloads=("copurchase", "lattice", "order_part"), runs=2)),
        ("own against methods named parallel", lambda: compare(spark, sf_dir, "parallel", workloads=some, runs=1)),
        ("own against methods named distributed", lambda: compare(spark, sf_dir, "distributed", workloads=some, runs=1)),
        ("degree bins", lambda: bin_sweep(spark, sf_dir, workloads=("supply",), runs=1)),
        ("order of ids, relational engine", lambda: order_sensitivity(spark, sf_dir, runs=1)),
        ("tasks", lambda: scaling(spark, sf_dir, workloads=("order_part", "copurchase_full"), runs=2)),
    ):
        got = written(rows(), "report")
        put(title, summary(got).orderBy("geomean"))
        put(f"{title}: by graph", got.groupBy("workload").pivot("variant").agg(F.round(F.first("seconds"), 2)).orderBy("workload"))
    put("bytes moved", volumes(data_moved(spark, sf_dir, some)))


def session(cores: str) -> SparkSession:
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "6g").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    """python -m rootweave.experiments TABLES OUT [CORES]"""
    sf_dir, out, cores = [*sys.argv[1:], "8"][:3]
    spark = session(cores)
    report(spark, sf_dir, out)
    spark.stop()
    rows = [dict(zip(("workload", "cores", "seconds", "relative"), r, strict=True)) for r in threads(sf_dir)]
    with open(out, "a") as f:
        f.write(_table("cores", rows, ["workload", "cores", "seconds", "relative"]))


if __name__ == "__main__":
    main()
