"""Physical cost of a piece of work, from Spark's own stage records."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import SparkSession


@dataclass(frozen=True)
class Cost:
    wall_ms: int
    run_ms: int  # executor run time of all tasks
    cpu_ms: int
    fetch_wait_ms: int  # tasks waiting for shuffle blocks
    write_ms: int  # writing shuffle blocks
    shuffle_bytes: int
    stages: int

    @property
    def compute_ms(self) -> int:
        """Time in tasks without the wait for other tasks' blocks."""
        return self.run_ms - self.fetch_wait_ms


def _stages(spark: SparkSession) -> dict[int, tuple]:
    sc = spark.sparkContext
    store = sc._jsc.sc().statusStore()
    none = sc._gateway.new_array(sc._jvm.double, 0)
    found = store.stageList(None, False, False, none, sc._jvm.java.util.ArrayList())
    out = {}
    for k in range(found.size()):
        s = found.apply(k)
        out[s.stageId()] = (s.executorRunTime(), s.executorCpuTime() // 1_000_000, s.shuffleFetchWaitTime(), s.shuffleWriteTime() // 1_000_000, s.shuffleWriteBytes())
    return out


def measured(spark: SparkSession, work: Callable[[], object]) -> tuple[object, Cost]:
    """(result, Cost) of ``work``; stages that ran meanwhile are counted."""
    before = set(_stages(spark))
    began = time.time()
    result = work()
    wall = int((time.time() - began) * 1000)
    own = [v for k, v in _stages(spark).items() if k not in before]
    sums = [sum(x[i] for x in own) for i in range(5)]
    return result, Cost(wall, *sums, len(own))
