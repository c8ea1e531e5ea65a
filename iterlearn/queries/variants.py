"""Queries of the further variants: other initialisers, methods, losses, templates and stock estimators."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from ..baselines import stock
from ..operators import graph as G
from ..operators import kmeans as KM
from ..operators import latent, learners, linalg, mining
from ..plans import collectives as C
from ..plans import cost, loop
from ..sources.tables import bag_of_words, baskets, copurchase, load, points
from .models import _B, _E, _FEATURES, _G, _HISTORY, _LINE, _MDS, _X, K, _flagged, _line, _rows, _weights
from .registry import COPURCHASE, POINTS, kmeans_sql, query

# collectives and loops -----------------------------------------------------------------------------


@query("SELECT p_brand, sum(l_quantity) AS total FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def coll_broadcast_mst(spark, sf_dir):
    model = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return load(spark, sf_dir, "lineitem").join(C.bcast(model, "mst"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.sum("l_quantity").alias("total"))


@query("SELECT sum(l_quantity) AS s1, sum(l_quantity * l_quantity) AS s2, round(sum(l_quantity * l_discount), 6) AS s3 FROM lineitem")
def summation_form(spark, sf_dir):
    """What an algorithm in summation form needs from its data: one row of sums."""
    q = F.col("l_quantity")
    return loop.summation_form(load(spark, sf_dir, "lineitem"), s1=q, s2=q * q, s3=q * F.col("l_discount")).withColumn("s3", F.round("s3", 6))


@query(f"WITH c AS ({POINTS}) SELECT CAST(d AS INT) AS d, count(*) AS n, round(sum(x), 6) AS s FROM c GROUP BY 1")
def map_combine(spark, sf_dir):
    """A map over batches whose partial sums are combined by key before and after the shuffle."""
    sums = learners.summed(points(spark, sf_dir), ["x"], lambda _, x: np.concatenate([x.sum(0), [len(x)]]), None, 65)
    return _rows(spark, [(d, int(sums[64]), round(float(v), 6)) for d, v in enumerate(sums[:64])], "d int, n long, s double")


# K-means -------------------------------------------------------------------------------------------


@query(f"WITH p AS MATERIALIZED ({POINTS}), m AS MATERIALIZED (SELECT label AS c, d, avg(x) AS mu FROM p JOIN (SELECT vec_id AS id, label FROM embeddings) USING (id) GROUP BY 1, 2), q AS (SELECT id, c, sum((x - mu) * (x - mu)) AS d2 FROM p JOIN m USING (d) GROUP BY 1, 2) SELECT round(sum(d2), 6) AS wcss FROM (SELECT id, min(d2) AS d2 FROM q GROUP BY 1)")
def kmeans_given(spark, sf_dir):
    """Cost of the first assignment to given centroids: the class means."""
    p = points(spark, sf_dir)
    mean = p.groupBy("y").agg(F.count(F.lit(1)).alias("n"), *[F.avg(F.col("x")[d]).alias(f"m{d}") for d in range(64)])
    given = np.array([[r[f"m{d}"] for d in range(64)] for r in mean.orderBy("y").collect()])  # one row a class
    _, h = KM.kmeans(p, len(given), "given", 1, given=given)
    return _rows(spark, [(round(h[0], 6),)], "wcss double")


@query()
def kmeans_inits(spark, sf_dir):
    """Cost after three rounds from random and from distance-weighted rows."""
    p = points(spark, sf_dir)
    return _rows(spark, [(i, KM.kmeans(p, K, i, 3, tol=-1.0)[1][-1]) for i in ("random", "pp")], "init string, wcss double")


@query(f"{kmeans_sql(3)} {_HISTORY}")
def kmeans_table_model(spark, sf_dir):
    """Three rounds with the model as a distributed table that rotates."""
    p = points(spark, sf_dir)
    _, h = KM.kmeans_table(p, KM.table_of(spark, KM.seed(p, K)), 3)
    return _rows(spark, [(t, round(x, 6)) for t, x in enumerate(h)], "t int, wcss double")


# linear algebra ------------------------------------------------------------------------------------

_TRACES = f"{_G} SELECT round(sum(v) FILTER (i = j), 5) AS s2, round(sum(v * v), 4) AS s4 FROM g"


def _powers(spark, s):
    return _rows(spark, [(round(float((s**2).sum()), 5), round(float((s**4).sum()), 4))], "s2 double, s4 double")


@query(_TRACES)
def svd_gram(spark, sf_dir):
    """All singular values: their squares sum to the trace of the Gram matrix, fourth powers to its squared norm."""
    return _powers(spark, linalg.svd(points(spark, sf_dir), 64, "gram")[1])


@query(_TRACES)
def svd_randomised(spark, sf_dir):
    """The same by a random sketch of full width."""
    return _powers(spark, linalg.svd(points(spark, sf_dir), 64, "randomised")[1])


@query(f"{_G}, m AS (SELECT d, avg(x) AS m, count(*) AS n FROM p GROUP BY d), c AS (SELECT i, j, (v - a.n * a.m * b.m) AS v FROM g JOIN m a ON a.d = i JOIN m b ON b.d = j), s AS (SELECT i, sqrt(v) AS s FROM c WHERE i = j) SELECT 64.0::DOUBLE AS trace, round(sum((v / (a.s * b.s)) ** 2), 6) AS squares FROM c JOIN s a ON a.i = c.i JOIN s b ON b.i = c.j")
def pca_corr(spark, sf_dir):
    """Explained variances of the correlation form: they sum to the dimension, their squares to the squared norm."""
    _, _, w = linalg.pca(points(spark, sf_dir), 64, scale=True)
    return _rows(spark, [(round(float(w.sum()), 6), round(float((w**2).sum()), 6))], "trace double, squares double")


@query(f"{_G} SELECT CAST(i AS INT) AS i, CAST(j AS INT) AS j, round(v + CASE WHEN i = j THEN 1 ELSE 0 END, 6) AS v FROM g WHERE i >= j")
def cholesky_tiled(spark, sf_dir):
    """The factor of the whole Gram matrix plus identity, in tiles of 16, multiplied back."""
    _, _, g = linalg.moments(points(spark, sf_dir))
    a = g + np.eye(64)
    low = loop.cut(linalg.cholesky(_rows(spark, [(i, j, float(a[i, j])) for i in range(64) for j in range(64)], "i int, j int, v double"), 64, tile=16))
    right = low.select(F.col("i").alias("k"), "j", F.col("v").alias("w"))
    return low.join(right, "j").where("i >= k").groupBy("i", F.col("k").alias("j")).agg(F.round(F.sum(F.col("v") * F.col("w")), 6).alias("v"))


_RTR = f"{_G} SELECT CAST(i AS INT) AS i, CAST(j AS INT) AS j, round(v, 6) AS v, true AS orthonormal FROM g"


def _factored(spark, sf_dir, method):
    """R'R over all 64 coordinates, and whether the columns of Q are orthonormal."""
    q, r = linalg.qr(points(spark, sf_dir), method)
    _, _, g = linalg.moments(q.select(F.col("q").alias("x")))
    fine, a = bool(np.abs(g - np.eye(64)).max() < 1e-8), r.T @ r
    return _rows(spark, [(i, j, round(float(a[i, j]), 6), fine) for i in range(64) for j in range(64)], "i int, j int, v double, orthonormal boolean")


@query(_RTR)
def qr_tsqr(spark, sf_dir):
    return _factored(spark, sf_dir, "tsqr")


@query(_RTR)
def qr_cholesky(spark, sf_dir):
    return _factored(spark, sf_dir, "cholesky")


@query(f"SELECT CAST(unnest([0, 1]) AS INT) AS j, round(unnest([regr_intercept(y, x), regr_slope(y, x)]), 4) AS w FROM ({_LINE})")
def linreg_cd(spark, sf_dir):
    """Coordinate descent on the sums until nothing moves."""
    w = linalg.linreg(_line(spark, sf_dir), ["x"], "y", "cd", iters=5000, tol=1e-12)
    return _rows(spark, [(j, round(float(v), 4)) for j, v in enumerate(w)], "j int, w double")


@query()
def linreg_sgd(spark, sf_dir):
    """One pass a task, averaged over tasks."""
    return _weights(spark, linalg.linreg(_line(spark, sf_dir), ["x"], "y", "sgd", rate=0.0005, iters=5))


# learners ------------------------------------------------------------------------------------------


@query()
def mlp_fit(spark, sf_dir):
    """Loss per round of both activations."""
    p = points(spark, sf_dir).persist()
    rows = [(act, t, loss) for act in ("sigmoid", "relu") for t, loss in enumerate(learners.mlp_fit(p, 8, 0.5, 4, act, 10)[1])]
    p.unpersist()
    return _rows(spark, rows, "activation string, t int, loss double")


@query(f"WITH p AS MATERIALIZED ({_X}), y AS (SELECT vec_id AS id, label FROM embeddings), n AS (SELECT count(*) AS n FROM y), k AS (SELECT unnest(range(0, 10)) AS c) SELECT CAST(c AS INT) AS c, CAST(d AS INT) AS d, round(-sum((0.1::DOUBLE - CASE WHEN label = c THEN 1 ELSE 0 END) * x) / any_value(n), 8) AS w FROM p JOIN y USING (id), k, n GROUP BY c, d")
def mlr_softmax(spark, sf_dir):
    """Class weights after one allreduced softmax round from zero."""
    w, _ = learners.mlr_fit(points(spark, sf_dir), 10, 1.0, 0.0, 1, "allreduce", kind="softmax")
    return _rows(spark, [(c, d, round(float(w[c, d]), 8)) for c in range(10) for d in range(64)], "c int, d int, w double")


@query(f"WITH p AS MATERIALIZED ({_X}), y AS (SELECT vec_id AS id, label AS y FROM embeddings), n AS (SELECT count(*) AS n FROM y) SELECT CAST(d AS INT) AS d, round(0.1::DOUBLE * sum(x) FILTER (y > 0) / any_value(n), 8) AS w FROM p JOIN y USING (id), n GROUP BY d UNION ALL SELECT 64, round(0.1::DOUBLE * count(*) FILTER (y > 0) / count(*), 8) FROM y")
def svm_eps(spark, sf_dir):
    """Regression weights after one round from zero with the insensitive loss."""
    w, _ = learners.svm_fit(points(spark, sf_dir).withColumn("y", F.col("y").cast("double")), epochs=1, loss="eps")
    return _rows(spark, [(i, round(float(v), 8)) for i, v in enumerate(w)], "d int, w double")


@query(f"WITH p AS MATERIALIZED ({_X}), y AS (SELECT vec_id AS id, CASE WHEN label < 5 THEN -1 ELSE 1 END AS y FROM embeddings), n AS (SELECT count(*) AS n FROM y), s AS (SELECT CAST(d AS INT) AS d, round(0.1::DOUBLE * sum(y * x) / any_value(n), 8) AS w FROM p JOIN y USING (id), n GROUP BY d UNION ALL SELECT 64, round(0.1::DOUBLE * sum(y) / count(*), 8) FROM y) SELECT CAST(worker AS INT) AS worker, d, w FROM s, (SELECT unnest([0, 1]) AS worker)")
def svm_allgather(spark, sf_dir):
    """Violators of the margin gathered by every worker: each arrives at the same weights."""
    d = points(spark, sf_dir).withColumn("y", F.when(F.col("y") < 5, -1.0).otherwise(1.0))
    w = learners.svm_gathered(d, workers=2, epochs=1)
    return _rows(spark, [(k, i, round(float(v), 8)) for k in range(2) for i, v in enumerate(w[k])], "worker int, d int, w double")


@query()
def rf_fit(spark, sf_dir):
    """Share of line items that a forest of five trees puts in their class."""
    d = _flagged(spark, sf_dir).persist()
    m = learners.rf_fit(d, _FEATURES)
    out = learners.rf_predict(d, m).join(d.select("id", "y"), "id").agg(F.count(F.lit(1)).alias("n"), F.avg((F.col("prediction") == F.col("y")).cast("double")).alias("accuracy"))
    return out


@query(f"{kmeans_sql(0)}, c AS (SELECT count(DISTINCT id) AS n FROM p), q AS MATERIALIZED (SELECT id, c, -0.5 * sum((x - mu) * (x - mu)) AS l FROM p JOIN m0 USING (d) GROUP BY 1, 2), r AS MATERIALIZED (SELECT id, c, exp(l) / sum(exp(l)) OVER (PARTITION BY id) AS r FROM q) SELECT CAST(c AS INT) AS c, round(sum(r) / any_value(n), 8) AS weight FROM r, c GROUP BY 1")
def gmm_full(spark, sf_dir):
    """Mixture weights after one round with full covariances, from the identity."""
    pi, _, _, _ = latent.gmm_em(points(spark, sf_dir), K, 1, "full")
    return _rows(spark, [(c, round(float(x), 8)) for c, x in enumerate(pi)], "c int, weight double")


# scaling -------------------------------------------------------------------------------------------

_WEIGHT = "1 + (i + j) % 3"


@query(f"{_MDS}, p2 AS (SELECT i, j, {_WEIGHT} AS w, CASE WHEN d > 1e-12 THEN 1 - delta / d ELSE 1 END AS f, a1, a2, b1, b2 FROM e), s AS (SELECT i AS id, w, w * f * (b1 - a1) AS m1, w * f * (b2 - a2) AS m2 FROM p2 UNION ALL SELECT j, w, w * f * (a1 - b1), w * f * (a2 - b2) FROM p2), g AS (SELECT id, sum(w) AS t, sum(m1) AS m1, sum(m2) AS m2 FROM s GROUP BY 1) SELECT id, round(z1 + m1 / (2 * t), 6) AS z1, round(z2 + m2 / (2 * t), 6) AS z2 FROM z JOIN g USING (id)")
def mds_weighted(spark, sf_dir):
    """One weighted round."""
    p = points(spark, sf_dir)
    start = latent.mds_start(p.select("id"), 2)
    z = latent.mds_moved(latent.mds_sums(p, start, 2, lambda i, j: 1 + (i + j) % 3), start, 2, weighted=True)
    return z.select("id", F.round(F.col("z")[0], 6).alias("z1"), F.round(F.col("z")[1], 6).alias("z2"))


@query()
def mds_annealed(spark, sf_dir):
    """Stress per round while the temperature halves."""
    return _rows(spark, [(t, s) for t, s in enumerate(latent.mds_points(points(spark, sf_dir), 2, 3, anneal=0.2)[1])], "t int, stress double")


# graphs --------------------------------------------------------------------------------------------


def _tree_sql(name: str, trial: int = 0) -> str:
    """The programme over (vertex, colour set) as common table expressions, child before parent."""
    tree = G.TEMPLATES[name]
    k = max(max(x) for x in tree) + 1
    colour = f"CAST(floor(((a + 1) * {2654435761 + 2 * trial}) % 2147483647 / 7) AS BIGINT) % {k}"
    out, n = [f"{_E}, one AS MATERIALIZED (SELECT a, CAST(1 << CAST({colour} AS INT) AS BIGINT) AS m, CAST(1 AS BIGINT) AS n FROM g)"], 0
    near: dict[int, list[int]] = {v: [] for v in range(k)}
    for a, b in tree:
        near[a].append(b)
        near[b].append(a)

    def visit(v: int, up: int) -> str:
        nonlocal n
        t = "one"
        for y in near[v]:
            if y != up:
                s = visit(y, v)
                n += 1
                out.append(f"h{n} AS MATERIALIZED (SELECT b.a, s.m, sum(s.n) AS n FROM b JOIN {s} s ON s.a = b.b GROUP BY 1, 2)")
                out.append(f"t{n} AS MATERIALIZED (SELECT t.a, t.m | h.m AS m, sum(t.n * h.n) AS n FROM {t} t JOIN h{n} h ON h.a = t.a WHERE t.m & h.m = 0 GROUP BY 1, 2)")
                t = f"t{n}"
        return t

    top = visit(0, -1)
    return ", ".join(out) + f" SELECT CAST(coalesce(sum(n), 0) AS BIGINT) AS n FROM {top}"


def _colourful(spark, sf_dir, name, **kw):
    return _rows(spark, [(G.colourful_copies(copurchase(spark, sf_dir), G.TEMPLATES[name], 0, **kw),)], "n long")


@query(_tree_sql("p5"))
def subgraph_colour_p5(spark, sf_dir):
    return _colourful(spark, sf_dir, "p5")


@query(_tree_sql("tree5"))
def subgraph_colour_tree5(spark, sf_dir):
    return _colourful(spark, sf_dir, "tree5")


@query(_tree_sql("tree6"))
def subgraph_colour_tree6(spark, sf_dir):
    return _colourful(spark, sf_dir, "tree6")


@query(_tree_sql("tree7"))
def subgraph_colour_tree7(spark, sf_dir):
    return _colourful(spark, sf_dir, "tree7")


@query(_tree_sql("p4"))
def subgraph_rotation(spark, sf_dir):
    """Child tables in four blocks of vertices that visit the stripes of edges."""
    return _colourful(spark, sf_dir, "p4", w=4)


@query(_tree_sql("p4"))
def subgraph_mapreduce(spark, sf_dir):
    """The earlier generation of the counter: a job per template edge, every table through disk."""
    return _colourful(spark, sf_dir, "p4", disk=True)


@query(f"WITH e AS ({COPURCHASE.replace('>= 2', '>= 1')}), v AS (SELECT src AS x FROM e UNION ALL SELECT dst FROM e), g AS (SELECT x, count(*) AS d FROM v GROUP BY 1) SELECT count(*) AS nodes, CAST(sum(d) / 2 AS BIGINT) AS edges, max(d) AS max_degree FROM g")
def graph_stats_any(spark, sf_dir):
    """The graph of all parts that share an order."""
    e = copurchase(spark, sf_dir, 1)
    d = e.select(F.explode(F.array("src", "dst")).alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("d"))
    return d.agg(F.count(F.lit(1)).alias("nodes"), (F.sum("d") / 2).cast("long").alias("edges"), F.max("d").alias("max_degree"))


@query()
def force_layout(spark, sf_dir):
    """Extent of the drawing after three rounds."""
    z = G.force_layout(copurchase(spark, sf_dir), 3)
    return z.agg(F.count(F.lit(1)).alias("n"), F.stddev_samp("x").alias("sx"), F.stddev_samp("y").alias("sy"))


# mining, topics ------------------------------------------------------------------------------------

_B3 = f"{_B}, h AS (SELECT x.item AS a, y.item AS b, z.item AS c, count(*) AS n FROM b x JOIN b y ON x.basket = y.basket AND x.item < y.item JOIN b z ON z.basket = x.basket AND y.item < z.item GROUP BY 1, 2, 3 HAVING count(*) >= 20)"


@query(f"{_B3} SELECT a, b, c, n FROM h")
def assoc_triples(spark, sf_dir):
    i = F.col("items")
    return mining.itemsets(baskets(spark, sf_dir), 20, 3)[2].select(i[0].alias("a"), i[1].alias("b"), i[2].alias("c"), "n")


@query("SELECT word, count(*) AS docs, CAST(sum(n) AS BIGINT) AS tokens FROM (SELECT conv_id, word, count(*) AS n FROM (SELECT conv_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM conversations) GROUP BY 1, 2) GROUP BY 1")
def lda_counts_conversations(spark, sf_dir):
    """The bag of words of conversations, a document each."""
    return bag_of_words(spark, sf_dir, "conversations", "conv_id").groupBy("word").agg(F.count(F.lit(1)).alias("docs"), F.sum("n").alias("tokens"))


# user-defined functions ----------------------------------------------------------------------------


@query("SELECT l_orderkey, l_linenumber, l_partkey, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")
def udf_scalar_arrow(spark, sf_dir):
    """A scalar function over Arrow arrays."""

    def net(price, discount):
        return pc.multiply(price, pc.subtract(1.0, discount))

    net.__annotations__ = {"price": pa.Array, "discount": pa.Array, "return": pa.Array}
    f = F.arrow_udf(net, "double")
    li = load(spark, sf_dir, "lineitem")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", F.round(f("l_extendedprice", "l_discount"), 4).alias("net"))


@query("SELECT event_id, round(ln(1 + abs(value)), 9) AS v FROM events")
def udf_scalar_pandas(spark, sf_dir):
    """A scalar function over pandas series."""

    def squeezed(v):
        return np.log1p(v.abs())

    squeezed.__annotations__ = {"v": pd.Series, "return": pd.Series}
    return load(spark, sf_dir, "events").select("event_id", F.round(F.pandas_udf(squeezed, "double")("value"), 9).alias("v"))


# stock estimators ----------------------------------------------------------------------------------


@query(f"{_B}, r AS (SELECT a AS lhs, b AS rhs, n FROM f UNION ALL SELECT b, a, n FROM f) SELECT lhs, rhs, round(r.n / t, 9) AS support, round(r.n / l.n, 9) AS confidence, round(r.n / l.n * t / q.n, 9) AS lift FROM r JOIN s l ON l.item = lhs JOIN s q ON q.item = rhs, t WHERE r.n / l.n >= 0.1")
def stock_rules(spark, sf_dir):
    """Rules of one item on either side by the stock miner."""
    b = baskets(spark, sf_dir)
    total = b.select("basket").distinct().count()
    r = stock.stock_rules(b, 19.5 / total, 0.1).where("size(antecedent) = 1")
    return r.select(F.col("antecedent")[0].alias("lhs"), F.col("consequent")[0].alias("rhs"), *[F.round(c, 9).alias(c) for c in ("support", "confidence", "lift")])


@query("SELECT 8::INT AS components, true AS agree")
def stock_pca(spark, sf_dir):
    """The stock axes span what ours do."""
    p = points(spark, sf_dir)
    a, b = stock.stock_pca(p, 8), linalg.pca(p, 8)[1]
    return _rows(spark, [(8, bool(np.abs(np.abs((a * b).sum(0)) - 1).max() < 1e-6))], "components int, agree boolean")


@query()
def stock_gmm(spark, sf_dir):
    return _rows(spark, [(stock.stock_gmm(points(spark, sf_dir), 4, 3),)], "log_likelihood double")


@query()
def stock_lda(spark, sf_dir):
    return _rows(spark, [(stock.stock_lda(bag_of_words(spark, sf_dir), 5, 2),)], "log_perplexity double")


@query()
def stock_classifiers(spark, sf_dir):
    """Training accuracy of the stock classifiers over the vectors (two classes for the linear machine)."""
    p = points(spark, sf_dir).persist()
    two = p.withColumn("y", (F.col("y") >= 5).cast("int"))
    rows = [(k, stock.stock_classifier(two if k == "svm" else p, k)) for k in ("rf", "mlp", "svm", "mlr")]
    p.unpersist()
    return _rows(spark, rows, "kind string, accuracy double")


@query()
def task_breakdown(spark, sf_dir):
    """Executor time by kind over the stages of one K-means round."""
    p = points(spark, sf_dir)
    KM.step(p, KM.seed(p, K))
    return cost.task_breakdown(spark)
