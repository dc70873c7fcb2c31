"""Session settings by purpose.  Nothing here changes a result.

A processor of the grid runs N threads that scan, N that receive and one that
communicates.  Spark's map tasks, reduce tasks and shuffle service take those
parts, one after the other at a stage boundary; pinning threads to cores is left
to the cluster's resource manager.
"""

from __future__ import annotations

from collections.abc import Callable
from typing import TypeVar

from pyspark.sql import SparkSession

T = TypeVar("T")

# Runtime settings of the step with affinity and receiver priority.
RECEIVERS_FIRST = {
    "spark.sql.adaptive.localShuffleReader.enabled": "true",  # a receiver reads where the sender wrote, if it can
    "spark.sql.adaptive.coalescePartitions.parallelismFirst": "true",  # receivers start on all cores at once
    "spark.sql.execution.arrow.maxRecordsPerBatch": "100000",  # fewer, larger hand-overs between the engine and the coder
}


def receivers_first(spark: SparkSession, work: Callable[[], T]) -> T:
    """``work`` under the runtime settings above and, where the scheduler is fair, in a pool of its own."""
    before = {k: spark.conf.get(k, None) for k in RECEIVERS_FIRST}
    pool = spark.sparkContext.getLocalProperty("spark.scheduler.pool")
    try:
        for k, v in RECEIVERS_FIRST.items():
            spark.conf.set(k, v)
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", "receivers")
        return work()
    finally:
        spark.sparkContext.setLocalProperty("spark.scheduler.pool", pool)
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


PROFILES = {
    "base": {"spark.sql.adaptive.enabled": "true", "spark.sql.session.timeZone": "UTC"},
    "pinned": {
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.locality.wait": "3s",  # stay with the executor that holds the blocks
        "spark.scheduler.mode": "FAIR",  # receivers of an earlier level go first, by pool weight
        "spark.task.cpus": "1",
    },
}


def profile(name: str, cores_per_node: int = 16, executors_per_node: int = 2) -> dict[str, str]:
    """Settings for a new session: executors of a node share its cores, as processes of a node do."""
    out = dict(PROFILES[name])
    out["spark.executor.cores"] = str(max(1, cores_per_node // executors_per_node))
    return out


def thread_plan(cores: int) -> dict[str, int]:
    """Threads of one processor: one core is left to communication, the others run a sender and a receiver each."""
    return {"senders": cores - 1, "receivers": cores - 1, "communication": 1, "total": 2 * cores - 1}


def shuffle_partitions(bytes_moved: int, target: int = 256 << 20, least: int = 8) -> int:
    """Partitions that keep a reduce task near the target size."""
    return max(least, -(-bytes_moved // target))
