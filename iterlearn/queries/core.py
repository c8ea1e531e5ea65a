"""Queries of collectives, kernels and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from ..functions.vector import sqdist as sqdist_expr

from ..plans import collectives as C
from ..plans import cost, schedule
from ..sources.tables import copurchase, load, points, ratings
from .registry import COPURCHASE, POINTS, RATINGS, query

W = 4


def _local(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table of deltas by worker: part group as key, quantity as value."""
    li = load(spark, sf_dir, "lineitem")
    return li.select(F.pmod("l_suppkey", F.lit(W)).cast("int").alias("worker"), (F.col("l_partkey") % 100).alias("key"), F.col("l_quantity").alias("v"))


LOCAL = f"l AS (SELECT CAST(l_suppkey % {W} AS INT) AS worker, l_partkey % 100 AS key, l_quantity AS v FROM lineitem)"
WORKERS = f"w AS (SELECT CAST(unnest(range(0, {W})) AS INT) AS worker)"


@query("SELECT p_brand, sum(l_quantity) AS total FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def coll_broadcast(spark, sf_dir):
    model = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return load(spark, sf_dir, "lineitem").join(C.bcast(model), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.sum("l_quantity").alias("total"))


@query(f"WITH {LOCAL} SELECT key, sum(v) AS v FROM l GROUP BY 1")
def coll_reduce(spark, sf_dir):
    return C.reduce_to(_local(spark, sf_dir), "key", "v", depth=3)


@query(f"WITH {LOCAL}, {WORKERS} SELECT w.worker, key, sum(v) AS total, count(*) AS n FROM w, l GROUP BY 1, 2")
def coll_allgather(spark, sf_dir):
    every = C.allgather(_local(spark, sf_dir).select("key", "v"), W)
    return every.groupBy("worker", "key").agg(F.sum("v").alias("total"), F.count(F.lit(1)).alias("n"))


ALLREDUCE = f"WITH {LOCAL}, {WORKERS} SELECT w.worker, key, v FROM w, (SELECT key, sum(v) AS v FROM l GROUP BY 1)"


@query(ALLREDUCE)
def coll_allreduce(spark, sf_dir):
    return C.allreduce(_local(spark, sf_dir), "key", "v", W)


@query(ALLREDUCE)
def coll_allreduce_rga(spark, sf_dir):
    return C.allreduce(_local(spark, sf_dir), "key", "v", W, algo="regroup_allgather")


@query(f"WITH {LOCAL} SELECT CAST(key % {W} AS INT) AS part, key, max(v) AS v FROM l GROUP BY 1, 2")
def coll_regroup(spark, sf_dir):
    return C.regroup(_local(spark, sf_dir), F.pmod("key", F.lit(W)), "key", "v", W, "max")


@query(f"WITH {LOCAL} SELECT p_partkey AS key, round(p_retailprice + coalesce(d, 0), 6) AS v FROM part LEFT JOIN (SELECT key, sum(v) AS d FROM l GROUP BY 1) ON p_partkey = key")
def coll_push(spark, sf_dir):
    model = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("key"), F.col("p_retailprice").alias("v"))
    return C.push(_local(spark, sf_dir), model, "key", "v").select("key", F.round("v", 6).alias("v"))


@query("SELECT p_partkey AS key, p_retailprice AS v FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_discount >= 0.08)")
def coll_pull(spark, sf_dir):
    need = load(spark, sf_dir, "lineitem").where("l_returnflag = 'R' and l_discount >= 0.08").select(F.col("l_partkey").alias("key"))
    return C.pull(load(spark, sf_dir, "part").select(F.col("p_partkey").alias("key"), F.col("p_retailprice").alias("v")), need, "key")


@query(f"WITH b AS (SELECT p_partkey AS key, CAST(p_partkey % {W} AS INT) AS home FROM part) SELECT key, home, CAST(s AS INT) AS step, CAST((home + s) % {W} AS INT) AS owner FROM b, (SELECT unnest(range(0, {W})) AS s)")
def coll_rotate(spark, sf_dir):
    b = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("key"), F.pmod("p_partkey", F.lit(W)).cast("int").alias("home")).withColumn("owner", F.col("home"))
    out = None
    for s in range(W):
        x = C.rotate(b, s, W).withColumn("step", F.lit(s))
        out = x if out is None else out.unionByName(x)
    return out


_COSTS = " UNION ALL ".join(f"SELECT '{a}' AS operation, '{b}' AS algorithm, '{f}' AS factor" for a, b, f in cost.OPERATIONS)


@query(f"SELECT operation, algorithm, CAST(p AS DOUBLE) AS p, round(n * 1e-8::DOUBLE * CASE factor WHEN 'log' THEN log2(p) WHEN 'p' THEN p ELSE 1 END, 9) AS cost FROM ({_COSTS}), (SELECT unnest([2, 4, 16, 128]) AS p), (SELECT CAST(count(DISTINCT l_partkey) AS DOUBLE) AS n FROM lineitem)")
def coll_cost_table(spark, sf_dir):
    """What a model with one item a part of lineitem costs to move."""
    n = load(spark, sf_dir, "lineitem").agg(F.count_distinct("l_partkey")).first()[0]
    return cost.comm_cost_table(spark, [2, 4, 16, 128], float(n), 1e-8).withColumn("cost", F.round("cost", 9))


@query(f"SELECT l_suppkey AS task, CAST(count(*) AS DOUBLE) AS size, CAST(l_suppkey % {W} AS INT) AS worker FROM lineitem GROUP BY 1")
def sched_static(spark, sf_dir):
    return schedule.schedule(_tasks(spark, sf_dir), W)


def _tasks(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("task")).agg(F.count(F.lit(1)).cast("double").alias("size"))


@query(f"""WITH RECURSIVE t AS (SELECT l_suppkey AS task, CAST(count(*) AS DOUBLE) AS size, row_number() OVER (ORDER BY count(*) DESC, l_suppkey) AS k FROM lineitem GROUP BY 1),
g AS (SELECT CAST(0 AS BIGINT) AS k, CAST(NULL AS BIGINT) AS task, CAST(NULL AS DOUBLE) AS size, CAST(NULL AS INT) AS worker, [{', '.join(['0.0::DOUBLE'] * W)}] AS loads
UNION ALL SELECT t.k, t.task, t.size, CAST(list_position(g.loads, list_min(g.loads)) - 1 AS INT), list_transform(g.loads, lambda x, i: CASE WHEN i = list_position(g.loads, list_min(g.loads)) THEN x + t.size ELSE x END) FROM g JOIN t ON t.k = g.k + 1)
SELECT task, size, worker FROM g WHERE k > 0""")
def sched_dynamic(spark, sf_dir):
    return schedule.schedule(_tasks(spark, sf_dir), W, "dynamic")


@query(f"SELECT event_id, CAST(user_id % {W} AS INT) AS receiver, event_type AS kind FROM events WHERE user_id % {W} = 1 AND event_id NOT IN (SELECT event_id FROM events WHERE event_type = 'view')")
def event_mailbox(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    box = C.send_event(None, e.select("event_id", "ts", F.col("user_id").alias("sender"), F.pmod("user_id", F.lit(W)).cast("int").alias("receiver"), F.col("event_type").alias("kind"), F.col("props").alias("payload")))
    return C.get_event(box, 1, e.where("event_type = 'view'")).select("event_id", "receiver", "kind")


# kernels -------------------------------------------------------------------------------------------

_M = f"WITH p AS ({POINTS})"


@query(f"{_M} SELECT a.d AS i, b.d AS j, round(2 * sum(a.x * b.x) + CASE WHEN a.d = b.d THEN 3 ELSE 0 END, 6) AS v FROM p a JOIN p b ON a.id = b.id GROUP BY a.d, b.d".replace("SELECT a.d AS i", "SELECT CAST(a.d AS INT) AS i").replace("b.d AS j", "CAST(b.d AS INT) AS j"))
def gemm(spark, sf_dir):
    """2 X'X + 3 E: the transpose flag on the left."""
    m = K.long_matrix(points(spark, sf_dir))
    eye = m.select(F.col("j").alias("i"), "j").distinct().withColumn("v", F.lit(1.0))
    return K.gemm(m, m, eye, 2.0, 3.0, ta=True).select("i", "j", F.round("v", 6).alias("v"))


@query(f"{_M}, y AS (SELECT label, unnest(range(0, 64)) AS d, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings), c AS (SELECT label, d, avg(x) AS x FROM y GROUP BY 1, 2) SELECT id AS i, label AS j, round(sum(p.x * c.x), 6) AS v FROM p JOIN c USING (d) GROUP BY 1, 2")
def gemm_transposed(spark, sf_dir):
    """X C', C the class means: the transpose flag on the right."""
    pts = points(spark, sf_dir)
    means = pts.select("y", F.posexplode("x").alias("j", "v")).groupBy(F.col("y").alias("i"), "j").agg(F.avg("v").alias("v"))
    return K.gemm(K.long_matrix(pts), means, tb=True).select("i", "j", F.round("v", 6).alias("v"))


@query(f"{_M} SELECT CAST(a.d AS INT) AS i, CAST(b.d AS INT) AS j, round(0.5 * sum(a.x * b.x), 6) AS v FROM p a JOIN p b ON a.id = b.id AND a.d >= b.d GROUP BY 1, 2")
def syrk(spark, sf_dir):
    t = K.long_matrix(points(spark, sf_dir)).select(F.col("j").alias("i"), F.col("i").alias("j"), "v")
    return K.syrk(t, alpha=0.5).select("i", "j", F.round("v", 6).alias("v"))


@query(f"{_M}, m AS (SELECT d, avg(x) AS x FROM p GROUP BY 1) SELECT CAST(a.d AS INT) AS i, CAST(b.d AS INT) AS j, round(2 * a.x * b.x + CASE WHEN a.d = b.d THEN 1 ELSE 0 END, 9) AS v FROM m a JOIN m b ON a.d >= b.d")
def syr1(spark, sf_dir):
    mean = K.long_matrix(points(spark, sf_dir)).groupBy(F.col("j").alias("i")).agg(F.avg("v").alias("v"))
    eye = mean.select("i", F.col("i").alias("j"), F.lit(1.0).alias("v"))
    return K.syr1(mean, eye, 2.0).select("i", "j", F.round("v", 9).alias("v"))


_SQDIST = f"{_M}, m AS (SELECT label AS c, d, avg(x) AS mu FROM (SELECT label, unnest(range(0, 64)) AS d, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings) GROUP BY 1, 2) SELECT id, c, round(sum((x - mu) * (x - mu)), 6) AS d2 FROM p JOIN m USING (d) GROUP BY 1, 2"


def _class_means(spark, sf_dir):
    return points(spark, sf_dir).select("y", F.posexplode("x").alias("d", "v")).groupBy(F.col("y").alias("c"), "d").agg(F.avg("v").alias("v")).groupBy("c").agg(F.transform(F.array_sort(F.collect_list(F.struct("d", "v"))), lambda s: s["v"]).alias("mu"))


@query(_SQDIST)
def sqdist(spark, sf_dir):
    """All distances to ten class means: one matrix product a batch."""
    import numpy as np

    means = sorted((r.c, r.mu) for r in _class_means(spark, sf_dir).collect())  # ten rows
    held = spark.sparkContext.broadcast((np.array([c for c, _ in means]), np.array([m for _, m in means])))

    def run(batches):
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                c, mu = held.value
                d = K.sqdist_matrix(K.matrix_of(b.column(1)), mu)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(b.column(0).to_numpy(), len(c))), pa.array(np.tile(c, b.num_rows), pa.int32()), pa.array(d.ravel())], names=["id", "c", "d2"])

    return points(spark, sf_dir).select("id", "x").mapInArrow(run, "id long, c int, d2 double").select("id", "c", F.round("d2", 6).alias("d2"))


@query(_SQDIST)
def sqdist_scalar(spark, sf_dir):
    """The same by interpreted vector expressions: the ablation of the matrix kernel."""
    return points(spark, sf_dir).crossJoin(C.bcast(_class_means(spark, sf_dir))).select("id", "c", F.round(sqdist_expr("x", "mu"), 6).alias("d2"))


@query("SELECT l_partkey AS part, round((c * p - b * q) / (a * c - b * b), 6) AS x0, round((a * q - b * p) / (a * c - b * b), 6) AS x1 FROM (SELECT l_partkey, count(*) + 0.1 AS a, sum(l_quantity) AS b, sum(l_quantity * l_quantity) + 0.1 AS c, sum(l_extendedprice) AS p, sum(l_quantity * l_extendedprice) AS q FROM lineitem GROUP BY 1)".replace("+ 0.1", "+ 0.1::DOUBLE"))
def solve2x2(spark, sf_dir):
    """Ridge systems of two unknowns per part, in closed form."""
    li = load(spark, sf_dir, "lineitem")
    q, e = F.col("l_quantity"), F.col("l_extendedprice")
    s = li.groupBy("l_partkey").agg((F.count(F.lit(1)) + 0.1).alias("a"), F.sum(q).alias("b"), (F.sum(q * q) + 0.1).alias("c"), F.sum(e).alias("p"), F.sum(q * e).alias("q"))
    det = F.expr("a * c - b * b")
    return s.select(F.col("l_partkey").alias("part"), F.round(F.expr("c * p - b * q") / det, 6).alias("x0"), F.round(F.expr("a * q - b * p") / det, 6).alias("x1"))


@query("SELECT label, n, CAST(greatest(1, ceil(n * 1e9 * 64 * 8 / 2147483648.0)) AS BIGINT) AS batches FROM (SELECT label, count(*) AS n FROM embeddings GROUP BY 1)")
def batch_plan(spark, sf_dir):
    """Batches under the buffer cap, were every class a billion times its size."""
    n = points(spark, sf_dir).groupBy(F.col("y").alias("label")).agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("batches", F.greatest(F.lit(1), F.ceil(F.col("n") * 1e9 * 64 * 8 / 2147483648.0)).cast("long"))


# measures ------------------------------------------------------------------------------------------

#: Line items as timings: return flags stand for algorithms, line numbers for nodes, status O for this engine, quantities for seconds.
_TIMES = "SELECT l_returnflag AS algorithm, CASE WHEN l_suppkey % 2 = 0 THEN 'even' ELSE 'odd' END AS dataset, CASE WHEN l_linestatus = 'O' THEN 'ours' ELSE 'stock' END AS engine, CAST(l_linenumber AS INT) AS nodes, CAST(l_linenumber * 16 AS INT) AS threads, sum(l_quantity) AS seconds FROM lineitem GROUP BY 1, 2, 3, 4, 5"


def _times(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    dataset = F.when(F.col("l_suppkey") % 2 == 0, "even").otherwise("odd").alias("dataset")
    engine = F.when(F.col("l_linestatus") == "O", "ours").otherwise("stock").alias("engine")
    return li.groupBy(F.col("l_returnflag").alias("algorithm"), dataset, engine, F.col("l_linenumber").cast("int").alias("nodes"), (F.col("l_linenumber") * 16).cast("int").alias("threads")).agg(F.sum("l_quantity").alias("seconds"))


@query(f"WITH t AS ({_TIMES}) SELECT algorithm, dataset, round(avg(b.seconds / a.seconds), 6) AS speedup FROM t a JOIN t b USING (algorithm, dataset, nodes) WHERE a.engine = 'ours' AND b.engine = 'stock' GROUP BY ROLLUP (algorithm, dataset)")
def speedup_rollup(spark, sf_dir):
    s = cost.speedup(_times(spark, sf_dir), "stock")
    return s.rollup("algorithm", "dataset").agg(F.round(F.avg("speedup"), 6).alias("speedup"))


@query(f"WITH t AS ({_TIMES}) SELECT engine, nodes, round(first_value(seconds) OVER w * first_value(nodes) OVER w / (seconds * nodes), 6) AS efficiency FROM t WHERE algorithm = 'N' AND dataset = 'even' WINDOW w AS (PARTITION BY engine ORDER BY nodes)")
def scaling_efficiency(spark, sf_dir):
    return cost.scaling(_times(spark, sf_dir).where("algorithm = 'N' and dataset = 'even'")).select("engine", "nodes", F.round("efficiency", 6).alias("efficiency"))


@query(f"WITH t AS ({_TIMES}) SELECT algorithm, engine, arg_min(threads, seconds * 1e6 + threads) AS threads, min(seconds) AS seconds FROM t GROUP BY 1, 2")
def best_threads(spark, sf_dir):
    return cost.best_threads(_times(spark, sf_dir))


@query("SELECT l_returnflag AS algorithm, CAST(l_linenumber AS INT) AS nodes, round(sum(CASE WHEN l_linestatus = 'F' THEN l_quantity ELSE 0 END) / sum(l_quantity), 9) AS ratio FROM lineitem GROUP BY 1, 2")
def comm_ratio(spark, sf_dir):
    """The ratio over a table of parts: status F stands for communication, quantities for seconds."""
    li = load(spark, sf_dir, "lineitem")
    parts = li.select(F.col("l_returnflag").alias("algorithm"), F.col("l_linenumber").cast("int").alias("nodes"), F.when(F.col("l_linestatus") == "F", "comm").otherwise("work").alias("kind"), F.col("l_quantity").alias("seconds"))
    return cost.comm_ratio(parts).withColumn("ratio", F.round("ratio", 9))


_RATINGS = f"WITH r AS MATERIALIZED ({RATINGS})"


@query(f"{_RATINGS} SELECT 'points' AS dataset, count(*) AS train, CAST(0 AS BIGINT) AS test, CAST(64 AS BIGINT) AS dim FROM embeddings UNION ALL SELECT 'ratings', count(*) FILTER (NOT test), count(*) FILTER (test), 2 FROM r")
def dataset_stats(spark, sf_dir):
    p = points(spark, sf_dir).agg(F.lit("points").alias("dataset"), F.count(F.lit(1)).alias("train"), F.lit(0).cast("long").alias("test"), F.coalesce(F.max(F.size("x")), F.lit(0)).cast("long").alias("dim"))
    r = ratings(spark, sf_dir).agg(F.lit("ratings").alias("dataset"), F.count_if(~F.col("test")).alias("train"), F.count_if("test").alias("test"), F.lit(2).cast("long").alias("dim"))
    return p.unionByName(r)


@query(f"WITH e AS ({COPURCHASE}), v AS (SELECT src AS x FROM e UNION ALL SELECT dst FROM e), g AS (SELECT x, count(*) AS d FROM v GROUP BY 1) SELECT count(*) AS nodes, CAST(sum(d) / 2 AS BIGINT) AS edges, max(d) AS max_degree FROM g")
def graph_stats(spark, sf_dir):
    e = copurchase(spark, sf_dir)
    d = e.select(F.explode(F.array("src", "dst")).alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("d"))
    return d.agg(F.count(F.lit(1)).alias("nodes"), (F.sum("d") / 2).cast("long").alias("edges"), F.max("d").alias("max_degree"))


@query("SELECT CAST(m AS BIGINT) AS m, CAST(k AS BIGINT) AS k, round(2.0 * m * k * 64 / (8.0 * (m * 64 + k * 64 + m * k)), 6) AS matrix, 0.125 AS vector FROM (SELECT count(*) AS m FROM embeddings), (SELECT unnest([10, 100, 1000]) AS k)".replace("2.0 *", "2.0::DOUBLE *").replace("0.125 AS", "0.125::DOUBLE AS"))
def intensity(spark, sf_dir):
    m, n = points(spark, sf_dir).agg(F.count(F.lit(1)), F.coalesce(F.max(F.size("x")), F.lit(64))).first()
    rows = [(m, k, round(cost.intensity(m, k, n)["matrix"], 6), cost.intensity(m, k, n)["vector"]) for k in (10, 100, 1000)]
    return spark.createDataFrame(rows, "m long, k long, matrix double, vector double")


