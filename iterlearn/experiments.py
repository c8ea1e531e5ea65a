"""Experiment workloads re-expressed on the given tables: each function returns a table of what it measured."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.kernels import matrix_of
from .operators import factorise, kmeans
from .plans import collectives as C
from .plans.loop import cut, drop
from .sources.tables import bag_of_words, load, points, ratings

#: Regularisation and step of the five rating workloads.
SETTINGS = (("movielens", 0.05, 0.003), ("netflix", 0.05, 0.002), ("yahoomusic", 1.0, 0.0001), ("enwiki", 0.01, 0.001), ("hugewiki", 0.01, 0.004))


#: Which derived rating set stands for which workload, from the smallest to the widest.
STANDS_FOR = {"movielens": "customer_part", "netflix": "supplier_part", "yahoomusic": "document_word", "enwiki": "text_word", "hugewiki": "all_word"}


def _text_words(spark: SparkSession, sf_dir: str, tables: list[tuple[str, str, str]]) -> DataFrame:
    """``(u, i, r, test)`` of words in the texts of some tables, ids interleaved."""
    text = None
    for k, (table, key, column) in enumerate(tables):
        x = load(spark, sf_dir, table).select((F.col(key) * len(tables) + k).alias("u"), F.col(column).alias("text"))
        text = x if text is None else text.unionByName(x)
    words = text.select("u", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), 1)).alias("w"))
    n = words.groupBy("u", "w").agg(F.count(F.lit(1)).alias("n"))
    return n.select("u", _word_id("w").alias("i"), F.log1p("n").alias("r"), (F.col("u") % 10 == 0).alias("test"))


def _word_id(column: str):
    """A word's number: 48 bits of its hash, so that start factors stay in range."""
    return F.pmod(F.xxhash64(column), F.lit(1 << 48))


def rating_set(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``(u, i, r, test)``: customer x part, supplier x part (dense), document x word, or texts of two or three tables x word."""
    if name == "customer_part":
        return ratings(spark, sf_dir)
    if name == "supplier_part":
        li = load(spark, sf_dir, "lineitem")
        return li.groupBy(F.col("l_suppkey").alias("u"), F.col("l_partkey").alias("i")).agg((F.avg("l_quantity") / 10).alias("r"), (F.min("l_orderkey") % 10 == 0).alias("test"))
    if name == "document_word":
        return bag_of_words(spark, sf_dir).select(F.col("doc").alias("u"), _word_id("word").alias("i"), F.log1p("n").alias("r"), (F.col("doc") % 10 == 0).alias("test"))
    if name == "text_word":
        return _text_words(spark, sf_dir, [("documents", "doc_id", "text"), ("conversations", "conv_id", "text")])
    if name == "all_word":
        return _text_words(spark, sf_dir, [("documents", "doc_id", "text"), ("conversations", "conv_id", "text"), ("pages", "page_id", "html")])
    raise ValueError(name)


def rating_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(dataset, train, test)`` of the rating workloads."""
    out = None
    for name in STANDS_FOR.values():
        x = rating_set(spark, sf_dir, name).agg(F.lit(name).alias("dataset"), F.count_if(~F.col("test")).alias("train"), F.count_if("test").alias("test"))
        out = x if out is None else out.unionByName(x)
    return out


def rating_settings(spark: SparkSession, sf_dir: str, dim: int = 8, epochs: int = 1) -> DataFrame:
    """``(setting, dataset, lam, gamma, train_rmse, test_n, test_rmse)``: SGD under each published regularisation and step, on
    the set that stands for it. Where whole rows are held out, as documents are, their error is that of untrained factors, so
    test rows are those whose number and column fall in a tenth by hash."""
    rows = []
    for name, lam, gamma in SETTINGS:
        r = rating_set(spark, sf_dir, STANDS_FOR[name])
        r = cut(r.select("u", "i", F.col("r").cast("double").alias("r"), (F.pmod(F.xxhash64("u", "i"), F.lit(10)) == 0).alias("test")), "ratings")
        p, q, h = factorise.sgd(r.where("not test"), dim, lam, lam, gamma, epochs, inner="async", kept=True)
        rows.append((name, STANDS_FOR[name], lam, gamma, h[-1]["rmse"], *factorise.counted_rmse(p, q, r.where("test"))))
        drop(r)
    return spark.createDataFrame(rows, "setting string, dataset string, lam double, gamma double, train_rmse double, test_n long, test_rmse double")


def _timed(f) -> tuple[float, object]:
    t = time.time()
    x = f()
    return time.time() - t, x


def collective_times(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """``(collective, seconds, cost)``: one K-means round under each collective; costs agree."""
    p = points(spark, sf_dir).persist()
    mu = kmeans.seed(p, k)
    rows = []
    for c in ("allreduce", "regroup_allgather", "bcast_reduce", "push_pull", "rotation"):
        s, (_, cost) = _timed(lambda c=c: kmeans.step(p, mu, c))
        rows.append((c, s, cost))
    p.unpersist()
    return spark.createDataFrame(rows, "collective string, seconds double, cost double")


def allreduce_times(spark: SparkSession, sf_dir: str, w: int = 4) -> DataFrame:
    """``(algorithm, seconds, rows)``: reduce and broadcast, regroup and allgather, and a round through disk."""
    from .plans.loop import cut

    li = load(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("key"), F.col("l_quantity").alias("v"))
    runs = {"reduce_bcast": lambda: C.allreduce(li, "key", "v", w).count(), "regroup_allgather": lambda: C.allreduce(li, "key", "v", w, algo="regroup_allgather").count(), "disk": lambda: C.allgather(cut(C.reduce_to(li, "key", "v")), w).count()}
    return spark.createDataFrame([(n, *_timed(f)) for n, f in runs.items()], "algorithm string, seconds double, rows long")


def scaling_times(spark: SparkSession, sf_dir: str, ws: tuple[int, ...] = (1, 2, 4, 8), k: int = 10, rounds: int = 2) -> DataFrame:
    """``(algorithm, dataset, engine, nodes, seconds, cost)``: K-means over 1 to 8 partitions; the cost stays the same."""
    rows = []
    for w in ws:
        p = points(spark, sf_dir).repartition(w, "id").persist()
        p.count()
        s, (_, h) = _timed(lambda p=p: kmeans.kmeans(p, k, max_iter=rounds, tol=-1.0))
        rows.append(("kmeans", "embeddings", "ours", w, s, h[-1]))
        p.unpersist()
    return spark.createDataFrame(rows, "algorithm string, dataset string, engine string, nodes int, seconds double, cost double")


def copy_times(spark: SparkSession, sf_dir: str, chunk: int = 256) -> DataFrame:
    """``(strategy, seconds, checksum)`` per layout conversion, summed over batches; checksums agree."""

    def run(batches):
        import pyarrow as pa

        total = {"bulk": [0.0, 0.0], "discrete": [0.0, 0.0]}
        for b in batches:
            for s, acc in total.items():
                t = time.perf_counter()
                m = matrix_of(b.column(0), s, chunk)
                acc[0] += time.perf_counter() - t
                acc[1] += float(m.sum())
        yield pa.RecordBatch.from_arrays([pa.array(list(total)), pa.array([v[0] for v in total.values()]), pa.array([v[1] for v in total.values()])], names=["strategy", "seconds", "checksum"])

    x = points(spark, sf_dir).select("x").mapInArrow(run, "strategy string, seconds double, checksum double")
    return x.groupBy("strategy").agg(F.sum("seconds").alias("seconds"), F.round(F.sum("checksum"), 6).alias("checksum"))


def thread_times(spark: SparkSession, sf_dir: str, threads: tuple[int, ...] = (1, 2, 4, 8), k: int = 100) -> DataFrame:
    """``(algorithm, dataset, engine, nodes, threads, seconds, cost)``: nearest of k centroids in one partition, its
    batches shared by threads (matrix products leave the interpreter); the cost is the same whatever their number."""
    from concurrent.futures import ThreadPoolExecutor

    p = points(spark, sf_dir).coalesce(1).persist()
    p.count()
    held = spark.sparkContext.broadcast(kmeans.seed(p, k))

    def run_with(n: int):
        def run(batches):
            import numpy as np
            import pyarrow as pa

            x = np.concatenate([matrix_of(b.column(0)) for b in batches if b.num_rows] or [np.zeros((0, held.value.shape[1]))])
            t = time.perf_counter()
            with ThreadPoolExecutor(n) as pool:
                cost = sum(d.sum() for _, d in pool.map(lambda part: kmeans.closest(part, held.value), np.array_split(x, 4 * n)))
            yield pa.RecordBatch.from_arrays([pa.array([time.perf_counter() - t]), pa.array([float(cost)])], names=["seconds", "cost"])

        return run

    out = [("kmeans", "embeddings", "ours", 1, n, *p.select("x").mapInArrow(run_with(n), "seconds double, cost double").first()) for n in threads]
    p.unpersist()
    return spark.createDataFrame([(*r[:6], round(r[6], 6)) for r in out], "algorithm string, dataset string, engine string, nodes int, threads int, seconds double, cost double")


def engine_times(spark: SparkSession, sf_dir: str, k: int = 10, rounds: int = 3, dim: int = 8) -> DataFrame:
    """``(algorithm, dataset, engine, nodes, threads, seconds)``: K-means, ALS and SGD here, in the stock estimators and with wandering blocks."""
    from .baselines import stock

    p, r = points(spark, sf_dir).persist(), ratings(spark, sf_dir).persist()
    p.count(), r.count()
    runs = (("kmeans", "embeddings", "ours", lambda: kmeans.kmeans(p, k, max_iter=rounds, tol=-1.0)), ("kmeans", "embeddings", "stock", lambda: stock.stock_kmeans(p, k, rounds)), ("als", "ratings", "ours", lambda: factorise.als(r, dim, 0.05, 2)), ("als", "ratings", "stock", lambda: stock.stock_als(r, dim, 0.05, 2)), ("sgd", "ratings", "ours", lambda: factorise.sgd(r, dim, gamma=0.01, w=4)), ("sgd", "ratings", "stock", lambda: stock.wandering_sgd(r, dim, gamma=0.01, inner="async")))
    n = spark.sparkContext.defaultParallelism
    rows = [(a, d, e, 1, n, _timed(f)[0]) for a, d, e, f in runs]
    p.unpersist()
    r.unpersist()
    return spark.createDataFrame(rows, "algorithm string, dataset string, engine string, nodes int, threads int, seconds double")


def document_classes(spark: SparkSession, sf_dir: str, dim: int = 256, epochs: int = 20) -> DataFrame:
    """``(label, n, accuracy)``: hashed word frequencies of documents as vectors, classes from the label table, a fifth held out."""
    from .operators import learners

    bow = bag_of_words(spark, sf_dir).select("doc", F.pmod(F.xxhash64("word"), F.lit(dim)).cast("int").alias("d"), "n")
    cells = bow.groupBy("doc", "d").agg(F.sum("n").alias("n")).groupBy("doc").agg(F.map_from_entries(F.collect_list(F.struct("d", F.col("n").cast("double")))).alias("m"), F.sum("n").alias("all"))
    x = F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: F.coalesce(F.col("m")[d], F.lit(0.0)) / F.col("all") * 10)
    rows = cells.join(load(spark, sf_dir, "labels").withColumnRenamed("doc_id", "doc"), "doc").select(F.col("doc").alias("id"), x.alias("x"), "quality", "toxic", (F.pmod(F.xxhash64("doc"), F.lit(5)) == 0).alias("test")).persist()
    out = []
    for label in ("quality", "toxic"):
        w, _ = learners.mlr_fit(rows.where("not test").withColumn("y", F.col(label)), 2, 1.0, 0.0, epochs)
        held = spark.sparkContext.broadcast(w)

        def right(batches, held=held):
            import pyarrow as pa

            for b in batches:
                if b.num_rows:
                    yield pa.RecordBatch.from_arrays([pa.array((matrix_of(b.column(0)) @ held.value.T).argmax(1) == b.column(1).to_numpy())], names=["ok"])

        n, a = rows.where("test").select("x", label).mapInArrow(right, "ok boolean").agg(F.count(F.lit(1)), F.avg(F.col("ok").cast("double"))).first()
        out.append((label, n, a))
    rows.unpersist()
    return spark.createDataFrame(out, "label string, n long, accuracy double")
