"""What a run cost, from Spark's own records: tasks, garbage collection, shuffles and stragglers per stage."""

from __future__ import annotations

from pyspark.sql import SparkSession


def stages(spark: SparkSession, since: int = 0) -> list[dict]:
    """Finished stages from number ``since`` on: tasks, run and collection time, shuffled bytes, and ``spread``, the
    longest task's time over the median's."""
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, jvm, gateway = sc._jsc.sc().statusStore(), sc._jvm, sc._gateway
    half = gateway.new_array(jvm.double, 2)
    half[0], half[1] = 0.5, 1.0
    out = []
    every = store.stageList(None, False, False, gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    for i in range(every.size()):
        s = every.apply(i)
        if s.stageId() < since or s.status().toString() != "COMPLETE":
            continue
        summary = store.taskSummary(s.stageId(), s.attemptId(), half)
        run = summary.get().executorRunTime() if summary.isDefined() else None
        spread = max(1.0, run.apply(1) / max(1.0, run.apply(0))) if run is not None else 1.0
        out.append({"stage": s.stageId(), "tasks": s.numCompleteTasks(), "run_ms": s.executorRunTime(), "gc_ms": s.jvmGcTime(), "shuffle_bytes": s.shuffleWriteBytes(), "spread": spread})
    return out
