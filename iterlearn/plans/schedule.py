"""Assignment of tasks to workers."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def schedule(tasks: DataFrame, w: int, mode: str = "static") -> DataFrame:
    """``(task, size, worker)``. Static: task number modulo w, no shuffle. Dynamic: longest first to
    the least loaded worker (lowest number in ties); tasks are partition metadata, so at most a
    million of them are ordered on the driver, more are dealt in that order round robin."""
    if mode == "static":
        return tasks.withColumn("worker", F.pmod("task", F.lit(w)).cast("int"))
    if mode != "dynamic":
        raise ValueError(mode)
    if tasks.count() > 1_000_000:
        from pyspark.sql import Window

        order = F.row_number().over(Window.orderBy(F.desc("size"), "task"))
        return tasks.withColumn("worker", F.pmod(order - 1, F.lit(w)).cast("int"))
    load = [(0.0, k) for k in range(w)]
    out = []
    for r in sorted(tasks.select("task", "size").collect(), key=lambda r: (-r.size, r.task)):
        have, k = heapq.heappop(load)
        out.append((r.task, float(r.size), k))
        heapq.heappush(load, (have + r.size, k))
    return tasks.sparkSession.createDataFrame(out, "task long, size double, worker int")
