"""Iterative map/reduce: loop-invariant data, a loop-variable model, a scalar stop test."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field
from typing import Any

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share, as ``spark.checkpoint.dir`` names it; a temporary one only where it is unset and all run on this machine."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named
    option = spark.sparkContext._jsc.sc().getCheckpointDir()
    if option.isEmpty():
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="iterlearn-loop-"))
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
    return option.get()


@contextmanager
def releasing(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the jobs inside go when their job ends, not when the driver happens to collect its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def cut(df: DataFrame, tag: str = "model", onto: DataFrame | None = None) -> DataFrame:
    """Write a model to the shared folder and read it back: the lineage ends, and a lost executor costs a re-read. ``onto``: a table of this function that it is added to."""
    path = onto._path if onto is not None else f"{shared_dir(df.sparkSession).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    with releasing(df.sparkSession):
        df.write.mode("error" if onto is None else "append").parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._path = path
    return back


def drop(*tables: DataFrame) -> None:
    """Delete tables of :func:`cut` or :func:`laid_out` that nothing reads any more."""
    for df in tables:
        spark = df.sparkSession
        name, path = getattr(df, "_name", None), getattr(df, "_path", None)
        if name:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
        if path:
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


_LABELS: dict[int, list[int]] = {}


def stripe_labels(spark: SparkSession, w: int) -> list[int]:
    """``w`` integers, label b falling into bucket b of ``w``: a table bucketed by its label has one stripe a bucket."""
    from pyspark.sql import functions as F

    if w in _LABELS:
        return _LABELS[w]
    k = F.col("id").cast("int")
    rows = spark.range(40 * w + 40).select(k.alias("k"), F.pmod(F.hash(k), F.lit(w)).alias("b")).groupBy("b").agg(F.min("k").alias("k")).collect()  # w rows
    _LABELS[w] = [r.k for r in sorted(rows, key=lambda r: r.b)]
    return _LABELS[w]


def laid_out(df: DataFrame, tag: str, w: int, stripe: str, within: str | None = None) -> DataFrame:
    """Write loop-invariant data once, one bucket a stripe (and one folder a value of ``within``).

    ``stripe`` holds labels of :func:`stripe_labels`. Whatever groups by it later reads its stripe in
    place: the plan has no exchange on this side.
    """
    spark = df.sparkSession
    name, path = f"{tag}_{uuid.uuid4().hex}", f"{shared_dir(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    out = df.write.format("parquet").option("path", path).bucketBy(w, stripe)
    with releasing(spark):
        (out.partitionBy(within) if within else out).saveAsTable(name)
    back = spark.table(name)
    back._name, back._path = name, path
    return back


@dataclass
class LoopState:
    """What a loop carries: the invariant data (never re-shuffled), the model, and the history of objectives."""

    invariant: Any
    model: Any
    history: list[float] = field(default_factory=list)


def iterate(invariant: DataFrame, model: Any, step: Callable[[DataFrame, Any, int], tuple[Any, float]], max_iter: int = 20, tol: float = 0.0, checkpoint_every: int = 1, materialise: str = "cache", keys: list[str] | None = None, parts: int | None = None) -> LoopState:
    """Run ``step(invariant, model, t) -> (model, objective)`` until the objective moves by at most ``tol``.

    ``materialise``: "cache" keeps the invariant in executors (spilling to disk), partitioned once
    by ``keys``; "disk" writes and rereads invariant and model each round, as classic map/reduce does.
    DataFrame models are written to the shared folder every ``checkpoint_every`` rounds.
    """
    if keys:
        invariant = invariant.repartition(parts, *keys) if parts else invariant.repartition(*keys)
    if materialise == "cache":
        invariant = invariant.persist(StorageLevel.MEMORY_AND_DISK)
    elif materialise != "disk":
        raise ValueError(materialise)
    state = LoopState(invariant, model)
    try:
        for t in range(max_iter):
            if materialise == "disk":
                state.invariant = cut(invariant, "invariant")
            state.model, objective = step(state.invariant, state.model, t)
            if isinstance(state.model, DataFrame) and (materialise == "disk" or (t + 1) % checkpoint_every == 0):
                state.model = cut(state.model)
            state.history.append(float(objective))
            if t and abs(state.history[-2] - state.history[-1]) <= tol:
                break
    finally:
        if materialise == "cache":
            invariant.unpersist()
    return state


def summation_form(data: DataFrame, **sums) -> DataFrame:
    """One row of sums of expressions over all rows: what any algorithm in summation form needs from the data."""
    from pyspark.sql import functions as F

    return data.agg(*[F.sum(e).alias(k) for k, e in sums.items()])
