"""What a physical plan holds: for tests, and for looking before running at scale."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def text(df: DataFrame, mode: str = "formatted") -> str:
    jvm = df.sparkSession._jvm
    return df._jdf.queryExecution().explainString(jvm.org.apache.spark.sql.execution.ExplainMode.fromString(mode))


def nodes(df: DataFrame) -> Counter:
    """Operators of the plan, by name."""
    tree = text(df, "simple")
    return Counter(re.findall(r"(?:^|[-+ :*()\d])\s*([A-Z]\w+)(?= |$|\n)", tree, re.M))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"Exchange (?:hash|range|Single|Round)", text(df, "simple")))


def faults(df: DataFrame) -> list[str]:
    """Cartesian products and shuffles of everything into one partition."""
    t = text(df, "simple")
    return [w for w in ("CartesianProduct", "SinglePartition, ENSURE") if w in t]


#: What `moved` sums over stages, by the getter of the status store.
MOVED = {"read": "inputBytes", "shuffled": "shuffleWriteBytes", "fetched": "shuffleReadBytes", "spilled": "diskBytesSpilled", "written": "outputBytes"}


def moved(spark: SparkSession, job: Callable[[], None]) -> dict[str, int]:
    """Stages, tasks and bytes that a job moved, as the session's status store counts them (it needs no web page).

    Waits until every event has been counted. Other jobs of the session at the same time are counted too,
    and stages that the store has let go of (spark.ui.retainedStages) are not.
    """
    sc, jvm = spark.sparkContext._jsc.sc(), spark._jvm

    def stages():
        sc.listenerBus().waitUntilEmpty()
        none = spark.sparkContext._gateway.new_array(jvm.double, 0)
        found = sc.statusStore().stageList(jvm.java.util.ArrayList(), False, False, none, jvm.java.util.ArrayList())
        return [found.apply(i) for i in range(found.size())]

    known = {(s.stageId(), s.attemptId()) for s in stages()}
    job()
    new = [s for s in stages() if (s.stageId(), s.attemptId()) not in known and s.numCompleteTasks()]
    return {"stages": len(new), "tasks": sum(s.numCompleteTasks() for s in new)} | {name: sum(getattr(s, get)() for s in new) for name, get in MOVED.items()}
