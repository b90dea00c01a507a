"""Measuring runs: wall-clock medians of warm runs into a sink that keeps nothing, and what the stages really shuffled."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass
from statistics import median

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Shuffled:
    """Rows and bytes that stages wrote to shuffles, and the largest execution memory of a stage."""

    rows: int
    bytes: int
    peak_memory: int


def stages(spark: SparkSession) -> dict[int, object]:
    """The stages that the session's status store still holds, by id; it needs no web interface."""
    context = spark.sparkContext
    gateway = context._gateway
    store = context._jsc.sc().statusStore()
    found = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), None)
    return {found.apply(k).stageId(): found.apply(k) for k in range(found.size())}


def shuffled_by(spark: SparkSession, run: Callable[[], object]) -> tuple[object, Shuffled]:
    """run()'s result, and what the stages that it began have shuffled."""
    context = spark.sparkContext
    before = set(stages(spark))
    result = run()
    context._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    own = [s for k, s in stages(spark).items() if k not in before]
    return result, Shuffled(sum(s.shuffleWriteRecords() for s in own), sum(s.shuffleWriteBytes() for s in own), max([s.peakExecutionMemory() for s in own], default=0))


def drain(df: DataFrame) -> None:
    """Computes all rows and keeps none."""
    df.write.format("noop").mode("overwrite").save()


def median_of(run: Callable[[], object], times: int = 3) -> float:
    """The median of the seconds that so many runs take."""
    found = []
    for _ in range(times):
        began = time.perf_counter()
        run()
        found.append(time.perf_counter() - began)
    return median(found)
