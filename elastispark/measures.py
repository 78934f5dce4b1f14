"""What a piece of work costs: wall time, CPU, shuffle and spill from Spark's own accounts; state and late rows of streams."""

from __future__ import annotations

import time

from pyspark.sql import SparkSession
from pyspark.sql.streaming import StreamingQuery


class Cost:
    """``with Cost(spark) as cost: ...`` then ``cost.of()``: what the stages begun inside have cost.

    It reads the status store that every Spark driver keeps, with or without its UI; one driver's work at a time.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.seconds, self.first = spark, 0.0, 0

    def _stages(self) -> list:
        gateway = self.spark.sparkContext._gateway
        store = self.spark.sparkContext._jsc.sc().statusStore()
        found = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
        return [found.apply(i) for i in range(found.size())]

    def __enter__(self) -> Cost:
        self.first = max((s.stageId() for s in self._stages()), default=-1) + 1
        self.seconds = -time.time()
        return self

    def __exit__(self, *_: object) -> None:
        self.seconds += time.time()

    def of(self) -> dict[str, float]:
        mine = [s for s in self._stages() if s.stageId() >= self.first]
        total = lambda f, unit: round(sum(f(s) for s in mine) / unit, 3)
        return {
            "seconds": round(self.seconds, 3), "stages": len(mine), "jvm_cpu_s": total(lambda s: s.executorCpuTime(), 1e9), "shuffle_mb": total(lambda s: s.shuffleWriteBytes(), 1e6),
            "spill_mb": total(lambda s: s.diskBytesSpilled(), 1e6), "rows_read": total(lambda s: s.inputRecords(), 1),
        }


def stream_cost(query: StreamingQuery) -> dict[str, int]:
    """Batches, rows in, largest state and rows dropped behind the watermark, over the progress that the query remembers."""
    seen = query.recentProgress
    return {
        "batches": len(seen),
        "rows": sum(p.numInputRows for p in seen),
        "state_rows": max((op.numRowsTotal for p in seen for op in p.stateOperators), default=0),
        "late_rows": sum(op.numRowsDroppedByWatermark for p in seen for op in p.stateOperators),
    }
