"""Queries of the experiment workloads and of the comparisons between computation models."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import experiments as E
from ..plans import sync
from ..sources.tables import points, ratings
from .models import WHOLE, _gd_sql, _sgd_sql
from .registry import RATINGS, kmeans_sql, query


_GD = lambda gamma: _gd_sql(2, gamma).replace("SELECT 1 AS t, round", "SELECT CAST(1 AS INT) AS epoch, count(*) AS visits, round").replace("SELECT 2 AS t, round", "SELECT CAST(2 AS INT) AS epoch, count(*) AS visits, round")
_PARTS = [("rotation", _sgd_sql([[0, 1]] * 2, 0.005, 2)), ("asynchronous", _GD(0.005)), ("allreduce", _GD(0.0005))]
_SYNC = " UNION ALL ".join(f"SELECT '{n}' AS sync, epoch, visits, rmse FROM ({q})" for n, q in _PARTS)


@query(f"{_SYNC} UNION ALL SELECT 'locking', CAST(e AS INT), count(*), NULL FROM ({RATINGS}), (SELECT unnest([1, 2]) AS e) GROUP BY e")
def compare_sync(spark, sf_dir):
    """Visits and error per epoch under each model; locking applies ratings one by one, so its error is left to the tests."""
    h = sync.compare_sync(ratings(spark, sf_dir), chunk=WHOLE)
    return h.select("sync", "epoch", "visits", F.when(F.col("sync") != "locking", F.round("rmse", 6)).alias("rmse"))


@query(f"{kmeans_sql(2)}, h AS (SELECT 0 AS t, round(sum(d2), 6) AS wcss FROM a0 UNION ALL SELECT 1, round(sum(d2), 6) FROM a1) SELECT m AS mode, CAST(t AS INT) AS t, wcss FROM h, (SELECT unnest(['batch', 'distributed']) AS m)")
def modes_agree(spark, sf_dir):
    """Costs per round in batch and distributed mode."""
    costs = sync.kmeans_by_mode(points(spark, sf_dir), 10)
    return spark.createDataFrame([(m, t, round(x, 6)) for m, h in costs.items() for t, x in enumerate(h)], "mode string, t int, wcss double")


_TEXT = "SELECT doc_id * 2 AS u, text FROM documents UNION ALL SELECT conv_id * 2 + 1, text FROM conversations"


@query(f"""WITH r AS ({RATINGS}), s AS (SELECT l_suppkey, l_partkey, min(l_orderkey) % 10 = 0 AS test FROM lineitem GROUP BY 1, 2),
d AS (SELECT DISTINCT doc_id, word FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents)),
t AS (SELECT DISTINCT u, word FROM (SELECT u, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM ({_TEXT})))
SELECT 'customer_part' AS dataset, count(*) FILTER (NOT test) AS train, count(*) FILTER (test) AS test FROM r
UNION ALL SELECT 'supplier_part', count(*) FILTER (NOT test), count(*) FILTER (test) FROM s
UNION ALL SELECT 'document_word', count(*) FILTER (doc_id % 10 <> 0), count(*) FILTER (doc_id % 10 = 0) FROM d
UNION ALL SELECT 'text_word', count(*) FILTER (u % 10 <> 0), count(*) FILTER (u % 10 = 0) FROM t
UNION ALL SELECT 'all_word', count(*) FILTER (u % 10 <> 0), count(*) FILTER (u % 10 = 0) FROM (SELECT DISTINCT u, word FROM (SELECT u, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM (SELECT doc_id * 3 AS u, text FROM documents UNION ALL SELECT conv_id * 3 + 1, text FROM conversations UNION ALL SELECT page_id * 3 + 2, html FROM pages)))""")
def exp_rating_sizes(spark, sf_dir):
    return E.rating_sizes(spark, sf_dir)


@query()
def exp_rating_settings(spark, sf_dir):
    return E.rating_settings(spark, sf_dir)


@query()
def exp_collectives(spark, sf_dir):
    return E.collective_times(spark, sf_dir)


@query()
def exp_allreduce(spark, sf_dir):
    return E.allreduce_times(spark, sf_dir)


@query()
def exp_scaling(spark, sf_dir):
    from ..plans.cost import scaling

    return scaling(E.scaling_times(spark, sf_dir))


@query()
def exp_copy(spark, sf_dir):
    return E.copy_times(spark, sf_dir)


@query()
def exp_threads(spark, sf_dir):
    """Measured: one node's K-means assignment with 1 to 8 threads."""
    return E.thread_times(spark, sf_dir)


@query()
def exp_best_threads(spark, sf_dir):
    from ..plans.cost import best_threads

    return best_threads(E.thread_times(spark, sf_dir))


@query()
def exp_speedup(spark, sf_dir):
    """Measured: seconds of the stock estimators over ours."""
    from ..plans.cost import speedup

    return speedup(E.engine_times(spark, sf_dir), "stock")


@query()
def exp_document_classes(spark, sf_dir):
    """Accuracy of logistic regression over hashed words of documents, for both labels, on rows apart."""
    return E.document_classes(spark, sf_dir)
