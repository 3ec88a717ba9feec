"""What the stages of a piece of work moved: Spark's own counters, read from its status store."""

from __future__ import annotations

from contextlib import contextmanager
from dataclasses import dataclass, fields

from pyspark.sql import SparkSession


@dataclass
class StageTotals:
    stages: int = 0
    tasks: int = 0
    run_ms: int = 0
    cpu_ms: int = 0
    gc_ms: int = 0
    shuffle_read: int = 0
    shuffle_write: int = 0
    spilled: int = 0
    input_bytes: int = 0

    def minus(self, other: StageTotals) -> StageTotals:
        return StageTotals(*(getattr(self, f.name) - getattr(other, f.name) for f in fields(self)))


def totals(spark: SparkSession) -> StageTotals:
    """Over all stages that the store still lists (spark.ui.retainedStages)."""
    store = spark.sparkContext._jsc.sc().statusStore()
    empty = spark.sparkContext._jvm.java.util.ArrayList()
    listed = store.stageList(empty, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), empty)
    out = StageTotals()
    for i in range(listed.size()):
        s = listed.apply(i)
        out.stages += 1
        out.tasks += s.numCompleteTasks()
        out.run_ms += s.executorRunTime()
        out.cpu_ms += s.executorCpuTime() // 1_000_000
        out.gc_ms += s.jvmGcTime()
        out.shuffle_read += s.shuffleReadBytes()
        out.shuffle_write += s.shuffleWriteBytes()
        out.spilled += s.diskBytesSpilled()
        out.input_bytes += s.inputBytes()
    return out


@contextmanager
def metered(spark: SparkSession):
    """with metered(spark) as got: ... ; got[0] then holds what the block's stages moved."""
    before, got = totals(spark), []
    yield got
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    got.append(totals(spark).minus(before))
