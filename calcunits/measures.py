"""What the methods are compared by: keys in tables, keys shuffled, Exchanges, balance."""

from __future__ import annotations

import re
import time
import uuid
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.cube import expand, grouping_sets
from .operators.units import UnitSet


def exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange ", plan))


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def keys_by_unit(us: UnitSet, dims: Sequence[str], sets) -> DataFrame:
    """Grouping keys that each unit's table holds: (unit_id, ht_keys). Their sum is what is shuffled."""
    fed = expand(us.df, dims, grouping_sets(dims, sets), ["unit_id"])
    return fed.distinct().groupBy("unit_id").agg(F.count(F.lit(1)).alias("ht_keys"))


def shuffled_keys(us: UnitSet, dims: Sequence[str], sets) -> int:
    return keys_by_unit(us, dims, sets).agg(F.sum("ht_keys")).first()[0] or 0


def ancestor_rows(df: DataFrame, dims: Sequence[str], sets) -> int:
    """Rows that the ancestor-per-row baseline shuffles."""
    return df.count() * len(grouping_sets(dims, sets))


@dataclass(frozen=True)
class Run:
    """What a run took, summed over the stages that Spark ran for it: as the published comparisons count it."""

    seconds: float
    jobs: int
    stages: int
    tasks: int
    task_seconds: float
    bytes_read: int
    bytes_written: int
    shuffle_records: int
    shuffle_bytes: int
    peak_task_bytes: int
    flushes: int


def measured(spark, run: Callable[[], object]) -> Run:
    """Runs ``run`` as a job group of its own and reads the counters of its stages from Spark's status store, UI or not."""
    group, sc = f"measured-{uuid.uuid4().hex}", spark.sparkContext
    sc.setJobGroup(group, group)
    began = time.time()
    try:
        run()
    finally:
        seconds = time.time() - began
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(group)
    stages = sorted({s for j in jobs for s in tracker.getJobInfo(j).stageIds})
    found = []
    for k in stages:
        try:
            found.append(store.lastStageAttempt(k))
        except Exception:  # a skipped stage left no record  # noqa: BLE001
            continue
    ran = [x for x in found if x.numCompleteTasks()]
    total = lambda name: sum(getattr(x, name)() for x in ran)
    return Run(
        round(seconds, 3), len(jobs), len(ran), total("numCompleteTasks"), total("executorRunTime") / 1000, total("inputBytes"), total("outputBytes"),
        total("shuffleWriteRecords"), total("shuffleWriteBytes"), max((x.peakExecutionMemory() for x in ran), default=0), total("memoryBytesSpilled") and sum(x.memoryBytesSpilled() > 0 for x in ran),
    )


def index_bytes(path: str, spark) -> int:
    """Size of a stored unit index."""
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    return there.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getContentSummary(there).getLength()


def table_growth(members: DataFrame, rows: DataFrame, dims: Sequence[str], by: Sequence[str], levels: int) -> DataFrame:
    """Grouping keys by level of drill-down: (level, keys), level 0 without a member dimension."""
    from itertools import combinations

    joined = rows.join(members, "member")
    out = None
    for k in range(levels + 1):
        fed = expand(joined, dims, list(combinations(dims, k)), list(by)).distinct().agg(F.count(F.lit(1)).alias("keys")).select(F.lit(k).alias("level"), "keys")
        out = fed if out is None else out.unionByName(fed)
    return out
