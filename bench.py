"""Times the headline queries; prints one JSON line.

Inputs are cached and counted before the clock starts, as the published numbers
leave reading out; each time is the median of three runs into a no-op sink.
"""

from __future__ import annotations

import json
import math
import os
import statistics
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from rootweave.operators.engine import connected_components  # noqa: E402
from rootweave.operators.model import canonicalise, vertices_of  # noqa: E402
from rootweave.sources.tables import written  # noqa: E402
from rootweave.sources.workloads import WORKLOADS  # noqa: E402

EIGHTEEN = "lattice triangulation copurchase_full copurchase order_part longpath chain web rmat kron random community citation supply cust_order islands sparse_bipartite cosupply".split()


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    runs = int(os.environ.get("BENCH_RUNS", "3"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times, comps, rates, left = {}, {}, {}, []
    started, most = time.perf_counter(), float(os.environ.get("BENCH_SECONDS", "1200"))
    for i, key in enumerate(os.environ.get("BENCH_QUERIES", " ".join(EIGHTEEN)).split()):
        if time.perf_counter() - started > most:
            left.append(key)
            continue
        raw, v = WORKLOADS[key].graph(spark, sf_dir)
        edges = written(canonicalise(raw), "bench").cache()
        vertices = vertices_of(raw, v).cache()
        m, n = edges.count(), vertices.count()
        took = []
        for run in range(runs + (i == 0)):  # the first of all warms the workers up
            began = time.perf_counter()
            labels = connected_components(edges, vertices, src="lo", dst="hi").labels
            labels.write.format("noop").mode("overwrite").save()
            if run or i:
                took.append(time.perf_counter() - began)
        times[f"w_{key}"] = round(statistics.median(took), 3)
        comps[f"w_{key}"] = labels.select("component").distinct().count()
        rates[f"w_{key}"] = round((2 * m + n) / times[f"w_{key}"])
        print(f"{key}: {m} edges, {n} vertices, {times[f'w_{key}']} s", file=sys.stderr, flush=True)
        edges.unpersist()
        vertices.unpersist()
    total = sum(times.values())
    mean = math.exp(sum(map(math.log, times.values())) / len(times))
    print(json.dumps({"metric": "components_total_seconds", "value": round(total, 3), "unit": "sec", "queries": times, "sf": sf_dir.rsplit("sf", 1)[-1], "geomean_sec": round(mean, 3), "components": comps, "rows_per_sec": rates, "left_out": left, "cpus": cpus}))
    spark.stop()


if __name__ == "__main__":
    main()
