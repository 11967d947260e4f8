"""What the phases of a join cost, from the metrics of the stages that ran it.

A stage that writes a shuffle and reads none is the map phase; the time that tasks spend on writing and waiting for shuffle data is
the shuffle phase; what stages that read a shuffle do besides is the reduce phase. Seconds are summed over tasks, as phases of
different stages overlap on the clock; the clock is the total. Records and bytes are those that crossed the shuffle.
"""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..sources.tables import drain


@dataclass(frozen=True)
class Phases:
    records: int
    bytes: int
    map_s: float
    shuffle_s: float
    reduce_s: float
    total_s: float


def stages_of(spark: SparkSession, group: str) -> list:
    """The finished stages of a job group, as the status store has them."""
    context = spark.sparkContext
    gateway, store = context._gateway, context._jsc.sc().statusStore()
    tracker = context.statusTracker()
    ids = {s for job in tracker.getJobIdsForGroup(group) if (info := tracker.getJobInfo(job)) for s in info.stageIds}
    every = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    found = [every.apply(i) for i in range(every.size())]
    return [s for s in found if s.stageId() in ids and s.status().toString() == "COMPLETE"]


def run_phases(joined: DataFrame) -> Phases:
    """Run ``joined``, throw its rows away, and add up its stages. Tables that it has written while it was planned are not in it."""
    spark, group = joined.sparkSession, f"phases-{uuid.uuid4().hex}"
    spark.sparkContext.setJobGroup(group, "phases of a join")
    began = time.perf_counter()
    try:
        drain(joined)
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    total = time.perf_counter() - began
    time.sleep(0.2)  # the status store hears of the last tasks a moment later
    records = size = 0
    seconds = {"map": 0.0, "shuffle": 0.0, "reduce": 0.0}
    for stage in stages_of(spark, group):
        moving = stage.shuffleWriteTime() / 1e9 + stage.shuffleFetchWaitTime() / 1e3
        seconds["reduce" if stage.shuffleReadRecords() else "map"] += max(0.0, stage.executorRunTime() / 1e3 - moving)
        seconds["shuffle"] += moving
        records += stage.shuffleWriteRecords()
        size += stage.shuffleWriteBytes()
    return Phases(records, size, *(round(seconds[p], 3) for p in ("map", "shuffle", "reduce")), round(total, 3))
