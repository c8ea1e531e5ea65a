"""Communication cost formulas and measures over timings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Operation, algorithm, and the factor of (items x time per item): 1, log2 of the workers, or their number.
OPERATIONS = (("broadcast", "chain", "1"), ("broadcast", "minimum spanning tree", "log"), ("reduce", "minimum spanning tree", "log"), ("allgather", "bucket", "p"), ("allreduce", "bi-directional exchange", "log"), ("regroup", "point-to-point", "1"), ("push & pull", "point-to-point with routing", "1"), ("rotate", "ring neighbours", "1"))


def comm_cost(factor: Column, p: Column, n: Column, beta: Column) -> Column:
    return n * beta * F.when(factor == "log", F.log2(p)).when(factor == "p", p).otherwise(F.lit(1.0))


def comm_cost_table(spark: SparkSession, ps: list[int], n: float, beta: float) -> DataFrame:
    """Cost of every operation for each worker count."""
    ops = spark.createDataFrame(list(OPERATIONS), "operation string, algorithm string, factor string")
    grid = ops.select("*", F.explode(F.array(*[F.lit(float(p)) for p in ps])).alias("p"))
    return grid.select("operation", "algorithm", "p", comm_cost(F.col("factor"), F.col("p"), F.lit(n), F.lit(beta)).alias("cost"))


def speedup(times: DataFrame, base: str) -> DataFrame:
    """Baseline time over each engine's time, per algorithm, data set and nodes."""
    b = times.where(F.col("engine") == base).select("algorithm", "dataset", "nodes", F.col("seconds").alias("base_s"))
    return times.where(F.col("engine") != base).join(b, ["algorithm", "dataset", "nodes"]).withColumn("speedup", F.col("base_s") / F.col("seconds"))


def scaling(times: DataFrame) -> DataFrame:
    """Parallel efficiency against the smallest worker count of each series."""
    w = Window.partitionBy("algorithm", "dataset", "engine").orderBy("nodes")
    first = (F.first("seconds").over(w) * F.first("nodes").over(w))
    return times.withColumn("efficiency", first / (F.col("seconds") * F.col("nodes")))


def best_threads(times: DataFrame) -> DataFrame:
    """Thread count of least time."""
    return times.groupBy("algorithm", "engine").agg(F.min_by("threads", F.struct("seconds", "threads")).alias("threads"), F.min("seconds").alias("seconds"))


def comm_ratio(parts: DataFrame) -> DataFrame:
    """Share of communication in the total."""
    return parts.groupBy("algorithm", "nodes").agg((F.sum(F.when(F.col("kind") == "comm", F.col("seconds")).otherwise(0.0)) / F.sum("seconds")).alias("ratio"))


def intensity(m: int, k: int, n: int) -> dict[str, float]:
    """Operations per byte of the distance kernel as one matrix product and as vector pairs."""
    flops = 2.0 * m * k * n
    return {"matrix": flops / (8.0 * (m * n + k * n + m * k)), "vector": flops / (8.0 * (2.0 * m * k * n))}


def task_breakdown(spark: SparkSession) -> DataFrame:
    """Executor time by kind of the stages that the status store still holds: run, CPU, GC, deserialise, shuffle wait (ms).

    A stand-in for hardware counters, which Spark does not show.
    """
    sc = spark.sparkContext
    stages = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    rows = []
    it = stages.iterator()
    while it.hasNext():
        s = it.next()
        rows.append((int(s.stageId()), float(s.executorRunTime()), s.executorCpuTime() / 1e6, float(s.jvmGcTime()), float(s.executorDeserializeTime()), float(s.shuffleFetchWaitTime())))
    return spark.createDataFrame(rows, "stage int, run_ms double, cpu_ms double, gc_ms double, deserialize_ms double, fetch_wait_ms double")
