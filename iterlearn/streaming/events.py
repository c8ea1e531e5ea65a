"""Structured Streaming over the event table: windows, late data, deduplication, joins, state, online learning.

Each function takes a streaming (or batch) DataFrame of events; :func:`replay` runs one over files
to the end (``availableNow``) and returns the sink as a table, which must equal the batch result.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.loop import shared_dir


def source(spark: SparkSession, path: str, per_batch: int = 1) -> DataFrame:
    """Streaming file source over a folder or file of event parquet, a few files per micro-batch."""
    schema = spark.read.parquet(path).schema
    folder, _, name = path.rpartition("/")
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_batch)
    return reader.option("pathGlobFilter", name).parquet(folder) if name.endswith(".parquet") else reader.parquet(path)


def replay(out: DataFrame, mode: str = "append") -> DataFrame:
    """Run a streaming query over all that is there and return what it wrote.

    Append results go to Parquet with exactly-once commits. Update and complete modes keep the last
    state of each micro-batch in a table that the batch replaces.
    """
    spark = out.sparkSession
    base = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    writer = out.writeStream.option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        q = writer.outputMode("append").format("parquet").option("path", f"{base}/out").start()
    else:
        q = writer.outputMode(mode).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{base}/out")).start()
    q.awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{base}/out")


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return windowed(events, F.window("ts", width))


def sliding(events: DataFrame, width: str = "1 day", step: str = "6 hours") -> DataFrame:
    return windowed(events, F.window("ts", width, step))


def sessions(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    """Sessions per user: start, end and number of events."""
    g = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return g.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def windowed(events: DataFrame, window) -> DataFrame:
    g = events.groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))
    return g.select(F.col("w.start").alias("start"), "event_type", "n", "total")


def deduplicated(events: DataFrame, late: str = "2 hours") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join: events with the customer's segment."""
    return events.join(users.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id")


def followed(views: DataFrame, buys: DataFrame, hours: int = 1, late: str = "2 hours") -> DataFrame:
    """View followed by a purchase of the same user within some hours; state is bounded by the watermark."""
    streaming = views.isStreaming
    a = views.select(F.col("user_id"), F.col("ts").cast("timestamp").alias("t0"), F.col("event_id").alias("e0"))
    b = buys.select(F.col("user_id").alias("buyer"), F.col("ts").cast("timestamp").alias("t1"), F.col("event_id").alias("e1"))
    if streaming:
        a, b = a.withWatermark("t0", late), b.withWatermark("t1", late)
    return a.join(b, F.expr(f"user_id = buyer and t1 >= t0 and t1 <= t0 + interval {hours} hours")).select("user_id", "e0", "e1")




def running_outliers(events: DataFrame, cut: float = 3.0, least: int = 10) -> DataFrame:
    """Rows more than ``cut`` running deviations from the running mean of their type, judged against earlier rows only.

    State (count, mean, squared deviations) is kept per type; within a micro-batch rows go in (ts, id) order.
    """
    import pandas as pd

    def work(key, batches, state):
        n, mean, m2 = state.get if state.exists else (0, 0.0, 0.0)
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        flagged = []
        for i, v in zip(rows["event_id"].tolist(), rows["value"].tolist(), strict=True):
            if n >= least and m2 > 0 and abs(v - mean) > cut * (m2 / (n - 1)) ** 0.5:
                flagged.append((key[0], i, v))
            n += 1
            d = v - mean
            mean += d / n
            m2 += d * (v - mean)
        state.update((n, mean, m2))
        if flagged:
            yield pd.DataFrame(flagged, columns=["event_type", "event_id", "value"])

    return events.select("event_type", "event_id", "ts", "value").groupBy("event_type").applyInPandasWithState(work, "event_type string, event_id long, value double", "n long, mean double, m2 double", "append", "NoTimeout")


def running_outliers_batch(events: DataFrame, cut: float = 3.0, least: int = 10) -> DataFrame:
    """The same by window sums over a table."""
    w = Window.partitionBy("event_type").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    x = events.select("event_type", "event_id", "value", F.count("value").over(w).alias("n"), F.avg("value").over(w).alias("mean"), F.stddev_samp("value").over(w).alias("s"))
    return x.where((F.col("n") >= least) & (F.col("s") > 0) & (F.abs(F.col("value") - F.col("mean")) > cut * F.col("s"))).select("event_type", "event_id", "value")


def mailboxes(messages: DataFrame) -> DataFrame:
    """Keyed mailboxes over a stream of ``(event_id, ts, receiver, kind)``: "send" puts a message in the receiver's box,
    "get" hands out the oldest one, or waits for the next if the box is empty.

    State per receiver: the ids still in the box and the gets still waiting. Returns ``(receiver, getter, message)``;
    within a micro-batch rows go in (ts, id) order.
    """
    import pandas as pd

    def work(key, batches, state):
        box, waiting = (list(x) for x in state.get) if state.exists else ([], [])
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        met = []
        for i, kind in zip(rows["event_id"].tolist(), rows["kind"].tolist(), strict=True):
            (box if kind == "send" else waiting).append(i)
            if box and waiting:
                met.append((key[0], waiting.pop(0), box.pop(0)))
        state.update((box, waiting))
        if met:
            yield pd.DataFrame(met, columns=["receiver", "getter", "message"])

    rows = messages.select("receiver", "event_id", "ts", "kind")
    return rows.groupBy("receiver").applyInPandasWithState(work, "receiver int, getter long, message long", "box array<long>, waiting array<long>", "append", "NoTimeout")


def online_gradient(stream: DataFrame, w: np.ndarray, rate: float = 0.01) -> Callable[[], np.ndarray]:
    """Online least squares over a stream of ``(x, y)``: one step against the mean gradient of each micro-batch (one row of
    sums leaves a task); call the result for the weights."""
    from ..operators.learners import summed

    state = {"w": np.asarray(w, float)}

    def batch(df: DataFrame, n: int) -> None:
        g = summed(df, ["x", "y"], lambda w, x, y: np.concatenate([x.T @ (x @ w - y), [len(y)]]), state["w"], len(state["w"]) + 1)
        if g[-1]:
            state["w"] = state["w"] - rate * g[:-1] / g[-1]

    base = f"{shared_dir(stream.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(batch).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
    return lambda: state["w"]


def online_kmeans(stream: DataFrame, mu: np.ndarray, decay: float = 1.0) -> Callable[[], np.ndarray]:
    """Online K-means over a stream of ``(id, x)``: each micro-batch moves the centroids; call the result for them."""
    from ..operators.kmeans import minibatch_step

    state = {"weight": np.zeros(len(mu)), "mu": mu}

    def batch(df: DataFrame, n: int) -> None:
        if not df.isEmpty():
            state["weight"], state["mu"] = minibatch_step(df, state["weight"], state["mu"], decay)

    base = f"{shared_dir(stream.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(batch).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
    return lambda: state["mu"]
