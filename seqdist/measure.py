"""What a run cost: Spark's own counts of each stage."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

COLUMNS = "stage long, tasks long, rows_read long, rows_shuffled long, shuffle_bytes long, spilled_bytes long, task_ms long, name string"


def _stages(spark: SparkSession) -> list[tuple]:
    context = spark.sparkContext
    empty = context._gateway.new_array(context._jvm.double, 0)
    found = context._jsc.sc().statusStore().stageList(None, False, False, empty, None)
    out = []
    for i in range(found.size()):
        s = found.apply(i)
        out.append((s.stageId(), s.numTasks(), s.inputRecords(), s.shuffleWriteRecords(), s.shuffleWriteBytes(), s.memoryBytesSpilled() + s.diskBytesSpilled(), s.executorRunTime(), s.name()))
    return out


@dataclass
class Cost:
    """with Cost(spark) as cost: ...; then cost.seconds, cost.stages() and cost.total."""

    spark: SparkSession
    seconds: float = 0.0
    rows: list[tuple] = field(default_factory=list)

    def __enter__(self) -> Cost:
        self._before, self._began = {s[0] for s in _stages(self.spark)}, time.time()
        return self

    def __exit__(self, *_) -> None:
        self.seconds = time.time() - self._began
        self.rows = [s for s in _stages(self.spark) if s[0] not in self._before]

    def stages(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, COLUMNS)

    @property
    def total(self) -> dict[str, int]:
        names = [c.split()[0] for c in COLUMNS.split(", ")][1:-1]
        return {n: sum(r[i + 1] for r in self.rows) for i, n in enumerate(names)}
