"""What a run really moved: Spark's own stage figures, beside the simulated cost measure."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass
from typing import Any

from pyspark.sql import DataFrame, SparkSession


@dataclass
class SparkCost:
    seconds: float = 0.0
    stages: int = 0
    tasks: int = 0
    input_bytes: int = 0
    output_bytes: int = 0
    shuffle_write_bytes: int = 0
    shuffle_read_bytes: int = 0
    spilled_bytes: int = 0


def _stages(spark: SparkSession) -> dict[int, Any]:
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store = spark.sparkContext._jsc.sc().statusStore()
    every = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)
    return {every.apply(i).stageId(): every.apply(i) for i in range(every.size())}


def measured(spark: SparkSession, run: Callable[[], Any]) -> tuple[Any, SparkCost]:
    """Run something and add up the stages that it ran. Stages that Spark has forgotten by then (a setting) are not counted."""
    before, began = set(_stages(spark)), time.time()
    result = run()
    cost = SparkCost(seconds=round(time.time() - began, 3))
    for k, s in _stages(spark).items():
        if k not in before:
            cost.stages += 1
            cost.tasks += s.numCompleteTasks()
            cost.input_bytes += s.inputBytes()
            cost.output_bytes += s.outputBytes()
            cost.shuffle_write_bytes += s.shuffleWriteBytes()
            cost.shuffle_read_bytes += s.shuffleReadBytes()
            cost.spilled_bytes += s.diskBytesSpilled()
    return result, cost


def compare(spark: SparkSession, arcs: DataFrame, methods: dict[str, Callable[[DataFrame], Any]]) -> DataFrame:
    """A row a method: rounds, pairs and cost of its closure of the same arcs."""
    rows = []
    for name, method in methods.items():

        def run(method=method):
            got = method(arcs)
            return got.rounds, got.pairs.count()

        (rounds, pairs), c = measured(spark, run)
        rows.append((name, rounds, pairs, c.seconds, c.stages, c.tasks, c.input_bytes, c.output_bytes, c.shuffle_write_bytes, c.shuffle_read_bytes, c.spilled_bytes))
    return spark.createDataFrame(rows, "method string, rounds int, pairs long, seconds double, stages int, tasks int, input_bytes long, output_bytes long, shuffle_write_bytes long, shuffle_read_bytes long, spilled_bytes long")
