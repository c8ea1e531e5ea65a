"""Collective communication as DataFrame plans.

A worker's table carries a worker number column; the result of a collective says which worker
holds which rows. Reductions combine on the map side first, so what crosses the network is one
row per key and task. Broadcast is used only behind a size check (:func:`bcast`).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Largest model that is sent to every executor; a larger one is joined.
BROADCAST_BYTES = 256 << 20

COMBINERS = {"sum": F.sum, "min": F.min, "max": F.max, "mean": F.avg, "count": F.count}


def estimated_bytes(df: DataFrame) -> int:
    """The optimiser's size estimate of a plan."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def bcast(df: DataFrame, algo: str = "chain", limit: int = BROADCAST_BYTES) -> DataFrame:
    """Mark a model for broadcast if its estimate is under ``limit``; else leave it to a shuffle join.

    ``algo`` (chain or mst) changes only the cost formula: Spark sends blocks peer to peer.
    """
    if algo not in ("chain", "mst"):
        raise ValueError(algo)
    return F.broadcast(df) if estimated_bytes(df) <= limit else df


def workers(df: DataFrame, w: int) -> DataFrame:
    """Worker numbers 0..w-1."""
    return df.sparkSession.range(w).select(F.col("id").cast("int").alias("worker"))


def reduce_to(df: DataFrame, key: str, value: str, comb: str = "sum", depth: int = 2) -> DataFrame:
    """Combine per key, result in one place. ``depth`` 3 adds a level of partial sums for very many tasks."""
    f = COMBINERS[comb]
    if depth > 2 and comb in ("sum", "min", "max"):
        df = df.groupBy(key, F.pmod(F.spark_partition_id(), F.lit(64)).alias("_level")).agg(f(value).alias(value))
    return df.groupBy(key).agg(f(value).alias(value)).coalesce(1)


def allgather(df: DataFrame, w: int) -> DataFrame:
    """Every worker ends with all rows: a replica number per row, no join."""
    return df.select(F.explode(F.sequence(F.lit(0), F.lit(w - 1))).alias("worker"), *df.columns)


def allreduce(df: DataFrame, key: str, value: str, w: int, comb: str = "sum", algo: str = "reduce_bcast") -> DataFrame:
    """The combined model on every worker: ``(worker, key, value)``.

    ``reduce_bcast``: aggregate, then send to all (the way of general dataflow engines).
    ``regroup_allgather``: shard by key, combine inside the shard, gather.
    """
    f = COMBINERS[comb]
    if algo == "reduce_bcast":
        model = df.groupBy(key).agg(f(value).alias(value))
        return workers(df, w).crossJoin(bcast(model))
    if algo == "regroup_allgather":
        return allgather(regroup(df, F.pmod(F.col(key), F.lit(w)), key, value, w, comb).drop("part"), w)
    raise ValueError(algo)


def regroup(df: DataFrame, part: Column, key: str, value: str, w: int, comb: str = "sum") -> DataFrame:
    """Shuffle by partition number, merging equal keys: ``(part, key, value)``."""
    return df.groupBy(part.cast("int").alias("part"), key).agg(COMBINERS[comb](value).alias(value)).repartition(w, "part")


def push(local: DataFrame, model: DataFrame, key: str, value: str) -> DataFrame:
    """Add local deltas to the global model: combine first, then one co-partitioned join that keeps untouched rows."""
    delta = local.groupBy(key).agg(F.sum(value).alias("_delta"))
    return model.join(delta, key, "left").select(*[c for c in model.columns if c != value], (F.col(value) + F.coalesce("_delta", F.lit(0.0))).alias(value))


def pull(model: DataFrame, need: DataFrame, key: str) -> DataFrame:
    """Only the model rows whose keys a worker needs."""
    return model.join(need.select(key).distinct(), key, "left_semi")


def rotate(df: DataFrame, step: int, w: int, ring: list[int] | None = None, owner: str = "owner") -> DataFrame:
    """Every block moves ``step`` places along the ring of workers (``ring``: a permutation, else 0..w-1).

    No shuffle happens here: the new owner number routes the block in the next exchange.
    """
    if ring is None:
        return df.withColumn(owner, F.pmod(F.col(owner) + step, F.lit(w)))
    to = {ring[i]: ring[(i + step) % w] for i in range(w)}
    return df.withColumn(owner, F.element_at(F.create_map(*[F.lit(x) for p in to.items() for x in p]), F.col(owner)))


def send_event(box: DataFrame | None, messages: DataFrame) -> DataFrame:
    """Append ``(ts, sender, receiver, kind, payload)`` rows to a mailbox table."""
    return messages if box is None else box.unionByName(messages)


def get_event(box: DataFrame, receiver: int, seen: DataFrame | None = None) -> DataFrame:
    """Messages for a receiver that it hasn't read yet, without waiting."""
    mine = box.where(F.col("receiver") == receiver)
    return mine if seen is None else mine.join(seen.select("event_id"), "event_id", "left_anti")


def wait_event(box: DataFrame, receiver: int, rounds: int = 30, pause_s: float = 1.0) -> DataFrame:
    """Re-read the mailbox until the receiver has a message (a streaming query does this without polling)."""
    import time

    for _ in range(rounds):
        got = get_event(box, receiver)
        if not got.isEmpty():
            return got
        time.sleep(pause_s)
    raise TimeoutError(f"no event for {receiver}")
