"""Queries of the iterative algorithms."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import stock
from ..operators import factorise as MF
from ..operators import graph as G
from ..operators import kmeans as KM
from ..operators import latent, learners, linalg, mining
from ..sources.tables import bag_of_words, baskets, copurchase, load, nearest_graph, points, ratings
from .registry import BASKETS, COPURCHASE, POINTS, RATINGS, factors_sql, kmeans_sql, query

K = 10


def _rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# K-means -------------------------------------------------------------------------------------------


@query(f"{kmeans_sql(1)} SELECT id, CAST(c AS INT) AS c, round(d2, 6) AS d2 FROM a0")
def kmeans_assign(spark, sf_dir):
    p = points(spark, sf_dir)
    return KM.nearest(p, KM.seed(p, K)).select("id", "c", F.round("d2", 6).alias("d2"))


@query(f"{kmeans_sql(1)} SELECT CAST(c AS INT) AS c, CAST(d AS INT) AS d, round(mu, 6) AS mu FROM m1")
def kmeans_step(spark, sf_dir):
    p = points(spark, sf_dir)
    mu, _ = KM.step(p, KM.seed(p, K))
    return KM.table_of(spark, mu).select("c", F.posexplode("mu").alias("d", "mu")).select("c", "d", F.round("mu", 6).alias("mu"))


_HISTORY = " UNION ALL ".join(f"SELECT {t} AS t, round(sum(d2), 6) AS wcss FROM a{t}" for t in range(3))


@query(f"{kmeans_sql(3)} {_HISTORY}")
def kmeans_3(spark, sf_dir):
    p = points(spark, sf_dir)
    _, h = KM.kmeans(p, K, max_iter=3, tol=-1.0)
    return _rows(spark, [(t, round(x, 6)) for t, x in enumerate(h)], "t int, wcss double")


_STATE = f"{kmeans_sql(3)} SELECT CAST(c AS INT) AS c, count(*) AS n, round(sum(d2), 5) AS cost FROM a2 GROUP BY 1"


def _after(spark, sf_dir, collective):
    """Cluster sizes and costs at the third assignment, two rounds synchronised by the collective."""
    p = points(spark, sf_dir)
    mu, _ = KM.kmeans(p, K, max_iter=2, tol=-1.0, collective=collective)
    return KM.nearest(p, mu).groupBy("c").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("d2"), 5).alias("cost"))


@query(_STATE)
def kmeans_allreduce(spark, sf_dir):
    return _after(spark, sf_dir, "allreduce")


@query(_STATE)
def kmeans_regroup_allgather(spark, sf_dir):
    return _after(spark, sf_dir, "regroup_allgather")


@query(_STATE)
def kmeans_bcast_reduce(spark, sf_dir):
    return _after(spark, sf_dir, "bcast_reduce")


@query(_STATE)
def kmeans_push_pull(spark, sf_dir):
    return _after(spark, sf_dir, "push_pull")


@query(_STATE)
def kmeans_rotation(spark, sf_dir):
    return _after(spark, sf_dir, "rotation")


@query(f"{kmeans_sql(3)}, h AS ({_HISTORY}) SELECT t, wcss, round(wcss - lag(wcss) OVER (ORDER BY t), 5) AS change FROM h")
def kmeans_history(spark, sf_dir):
    p = points(spark, sf_dir)
    _, h = KM.kmeans(p, K, max_iter=3, tol=-1.0)
    return _rows(spark, [(t, round(x, 6), round(round(x, 6) - round(h[t - 1], 6), 5) if t else None) for t, x in enumerate(h)], "t int, wcss double, change double")


def _minibatch_sql(batches: int) -> str:
    base = f"WITH p AS MATERIALIZED ({POINTS}), s AS (SELECT id, row_number() OVER (ORDER BY id) - 1 AS c FROM (SELECT DISTINCT id FROM p) ORDER BY id LIMIT {K}), m0 AS MATERIALIZED (SELECT c, d, x AS mu, 0::DOUBLE AS w FROM s JOIN p USING (id))"
    for t in range(batches):
        base += f""", d{t} AS MATERIALIZED (SELECT id, c, sum((x - mu) * (x - mu)) AS d2 FROM p JOIN m{t} USING (d) WHERE id % {batches} = {t} GROUP BY id, c),
a{t} AS MATERIALIZED (SELECT id, c FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d2, c) AS rn FROM d{t}) WHERE rn = 1),
g{t} AS MATERIALIZED (SELECT c, d, sum(x) AS s, count(*) AS n FROM a{t} JOIN p USING (id) GROUP BY c, d),
m{t + 1} AS MATERIALIZED (SELECT m.c, m.d, CASE WHEN n IS NULL THEN mu ELSE (mu * w + s) / (w + n) END AS mu, w + coalesce(n, 0) AS w FROM m{t} m LEFT JOIN g{t} g ON g.c = m.c AND g.d = m.d)"""
    return base + f" SELECT CAST(c AS INT) AS c, CAST(d AS INT) AS d, round(mu, 6) AS mu FROM m{batches}"


@query(_minibatch_sql(3))
def kmeans_minibatch(spark, sf_dir):
    """Three batches by id modulo 3 (all rows are in one of them)."""
    p = points(spark, sf_dir)
    mu = KM.minibatch([p.where(F.col("id") % 3 == t) for t in range(3)], KM.seed(p, K))
    return KM.table_of(spark, mu).select("c", F.posexplode("mu").alias("d", "mu")).select("c", "d", F.round("mu", 6).alias("mu"))


@query(f"{kmeans_sql(1)} SELECT round(sum(d2), 6) AS wcss FROM a0")
def wcss(spark, sf_dir):
    p = points(spark, sf_dir)
    return KM.nearest(p, KM.seed(p, K)).agg(F.round(F.sum("d2"), 6).alias("wcss"))


# matrix factorisation ------------------------------------------------------------------------------


@query(f"WITH r AS ({RATINGS}) SELECT u, i, round(r, 9) AS r FROM r WHERE NOT test")
def ratings_train(spark, sf_dir):
    return ratings(spark, sf_dir).where("not test").select("u", "i", F.round("r", 9).alias("r"))


@query(f"WITH r AS ({RATINGS}) SELECT u, i, round(r, 9) AS r FROM r WHERE test")
def ratings_test(spark, sf_dir):
    return ratings(spark, sf_dir).where("test").select("u", "i", F.round("r", 9).alias("r"))


def _gd_sql(rounds: int, gamma: float = 0.001, lam: float = 0.05) -> str:
    out = f"WITH r AS MATERIALIZED ({RATINGS}), {factors_sql('u', 'p0')}, {factors_sql('i', 'q0')}"
    for t in range(rounds):
        out += f""", e{t} AS MATERIALIZED (SELECT u, i, r - (p.f1 * q.f1 + p.f2 * q.f2) AS e, p.f1 p1, p.f2 p2, q.f1 q1, q.f2 q2 FROM r JOIN p{t} p ON p.id = u JOIN q{t} q ON q.id = i),
p{t + 1} AS MATERIALIZED (SELECT p.id, f1 + {gamma}::DOUBLE * g1 AS f1, f2 + {gamma}::DOUBLE * g2 AS f2 FROM p{t} p JOIN (SELECT u, sum(e * q1 - {lam}::DOUBLE * p1) g1, sum(e * q2 - {lam}::DOUBLE * p2) g2 FROM e{t} GROUP BY u) ON u = p.id),
q{t + 1} AS MATERIALIZED (SELECT q.id, f1 + {gamma}::DOUBLE * g1 AS f1, f2 + {gamma}::DOUBLE * g2 AS f2 FROM q{t} q JOIN (SELECT i, sum(e * p1 - {lam}::DOUBLE * q1) g1, sum(e * p2 - {lam}::DOUBLE * q2) g2 FROM e{t} GROUP BY i) ON i = q.id)"""
    return out + " " + " UNION ALL ".join(f"SELECT {t} AS t, round(sqrt(avg((r - p.f1 * q.f1 - p.f2 * q.f2) ** 2)), 6) AS rmse FROM r JOIN p{t} p ON p.id = u JOIN q{t} q ON q.id = i" for t in range(1, rounds + 1))


def _history(spark, h):
    return _rows(spark, [(t + 1, round(x, 6)) for t, x in enumerate(h)], "t int, rmse double")


@query(_gd_sql(3))
def mf_gd_3(spark, sf_dir):
    return _history(spark, MF.gd(ratings(spark, sf_dir), rounds=3)[2])


def _sgd_sql(turns: list[list[int]], gamma: float, w: int = 4, lam: float = 0.05) -> str:
    """Epochs of rotation with whole blocks as chunks, substep by substep: only the blocks of a substep move their factors."""
    block = lambda x: f"((({x} % 2147483647) * 2654435761) % 2147483647) % {w}"
    out = f"WITH r AS MATERIALIZED ({RATINGS}), {factors_sql('u', 'p0')}, {factors_sql('i', 'q0')}, b AS MATERIALIZED (SELECT u, i, r, ({block('u')} - {block('i')} + {w}) % {w} AS s FROM r)"
    t, ends = 0, []
    for epoch in turns:
        for s in epoch:
            out += f""", e{t} AS MATERIALIZED (SELECT u, i, r - (p.f1 * q.f1 + p.f2 * q.f2) AS e, p.f1 p1, p.f2 p2, q.f1 q1, q.f2 q2 FROM b JOIN p{t} p ON p.id = u JOIN q{t} q ON q.id = i WHERE s = {s}),
p{t + 1} AS MATERIALIZED (SELECT p.id, f1 + {gamma}::DOUBLE * coalesce(g1, 0) AS f1, f2 + {gamma}::DOUBLE * coalesce(g2, 0) AS f2 FROM p{t} p LEFT JOIN (SELECT u, sum(e * q1 - {lam}::DOUBLE * p1) g1, sum(e * q2 - {lam}::DOUBLE * p2) g2 FROM e{t} GROUP BY u) ON u = p.id),
q{t + 1} AS MATERIALIZED (SELECT q.id, f1 + {gamma}::DOUBLE * coalesce(g1, 0) AS f1, f2 + {gamma}::DOUBLE * coalesce(g2, 0) AS f2 FROM q{t} q LEFT JOIN (SELECT i, sum(e * p1 - {lam}::DOUBLE * q1) g1, sum(e * p2 - {lam}::DOUBLE * q2) g2 FROM e{t} GROUP BY i) ON i = q.id)"""
            t += 1
        ends.append(t)
    return out + " " + " UNION ALL ".join(f"SELECT CAST({k + 1} AS INT) AS epoch, count(*) AS visits, round(sqrt(avg((r - p.f1 * q.f1 - p.f2 * q.f2) ** 2)), 6) AS rmse FROM r JOIN p{e} p ON p.id = u JOIN q{e} q ON q.id = i" for k, e in enumerate(ends))


#: A chunk that holds any block: the block's ratings see the factors as they were when it arrived, which SQL can repeat.
WHOLE = 1 << 40


def _sgd(spark, sf_dir, gamma=0.02, **kw):
    h = MF.sgd(ratings(spark, sf_dir), gamma=gamma, epochs=2, w=4, **kw)[2]
    return _rows(spark, [(x["epoch"], x["visits"], round(x["rmse"], 6)) for x in h], "epoch int, visits long, rmse double")


@query(_sgd_sql([[0, 1, 2, 3]] * 2, 0.02))
def mf_sgd_rotation(spark, sf_dir):
    """Column blocks go round the ring; the error after each epoch."""
    return _sgd(spark, sf_dir, chunk=WHOLE)


@query(_sgd_sql([np.random.default_rng(e).permutation(4).tolist() for e in range(2)], 0.02))
def mf_sgd_wandering(spark, sf_dir):
    """The point-to-point baseline: blocks hop in random order."""
    h = stock.wandering_sgd(ratings(spark, sf_dir), 2, 2, gamma=0.02, chunk=WHOLE)[2]
    return _rows(spark, [(x["epoch"], x["visits"], round(x["rmse"], 6)) for x in h], "epoch int, visits long, rmse double")


@query(_gd_sql(2, 0.002).replace("SELECT 1 AS t, round", "SELECT CAST(1 AS INT) AS epoch, count(*) AS visits, round").replace("SELECT 2 AS t, round", "SELECT CAST(2 AS INT) AS epoch, count(*) AS visits, round"))
def mf_sgd_async(spark, sf_dir):
    """Every stripe on the whole Q of the last epoch, deltas added: with whole stripes as chunks the summed gradient."""
    return _sgd(spark, sf_dir, gamma=0.002, sync="async", chunk=WHOLE)


@query(f"WITH r AS ({RATINGS}) SELECT CAST(unnest([1, 2]) AS INT) AS epoch, count(*) AS visits, true AS better FROM r")
def mf_sgd_locking(spark, sf_dir):
    """Ratings one by one: each is visited once an epoch and the error falls. The factors are held against a serial
    replay in the tests, since a sequence of so many dependent updates has no SQL."""
    h = MF.sgd(ratings(spark, sf_dir), gamma=0.02, epochs=2, w=4, inner="locking")[2]
    last = [1e9, *[x["rmse"] for x in h]]
    return _rows(spark, [(x["epoch"], x["visits"], x["rmse"] < last[k]) for k, x in enumerate(h)], "epoch int, visits long, better boolean")


@query(_gd_sql(2, 0.001, 0.05).replace("0.05::DOUBLE * q1", "0.2::DOUBLE * q1").replace("0.05::DOUBLE * q2", "0.2::DOUBLE * q2"))
def mf_separate_lambda(spark, sf_dir):
    """Full gradients with one regularisation for the rows and another for the columns."""
    r = ratings(spark, sf_dir)
    p, q, h = MF.start(r, 2, "u"), MF.start(r, 2, "i"), []
    for _ in range(2):
        p, q = (MF.cut(x) for x in MF.gd_step(r, p, q, 2, 0.001, 0.05, 0.2))
        h.append(MF.rmse(p, q, r))
    return _history(spark, h)


def _als_sql(rank: int, rounds: int, weighted: bool = True, tail: str = "", train: bool = False) -> str:
    """ALS rounds in closed form, ranks 1 to 3; with ``train`` over the training split only (all ratings: s)."""
    ridge = "0.05::DOUBLE * n" if weighted else "0.05::DOUBLE"
    head = f"s AS MATERIALIZED ({RATINGS}), r AS MATERIALIZED (SELECT * FROM s WHERE NOT test)" if train else f"r AS MATERIALIZED ({RATINGS})"
    out = f"WITH {head}, {factors_sql('i', 'y0', rank)}"
    if rank == 1:
        solve = f"s1 / (a + {ridge}) AS f1"
        gram = "sum(f1 * f1) AS a, sum(f1 * r) AS s1, count(*) AS n"
    elif rank == 3:  # by cofactors of the symmetric matrix (a b d; b c e; d e f)
        a, c, f = (f"({x} + {ridge})" for x in ("a", "c", "f"))
        det = f"({a} * ({c} * {f} - e * e) - b * (b * {f} - d * e) + d * (b * e - d * {c}))"
        solve = f"(({c} * {f} - e * e) * s1 + (d * e - b * {f}) * s2 + (b * e - d * {c}) * s3) / {det} AS f1, ((d * e - b * {f}) * s1 + ({a} * {f} - d * d) * s2 + (b * d - {a} * e) * s3) / {det} AS f2, ((b * e - d * {c}) * s1 + (b * d - {a} * e) * s2 + ({a} * {c} - b * b) * s3) / {det} AS f3"
        gram = "sum(f1 * f1) AS a, sum(f1 * f2) AS b, sum(f2 * f2) AS c, sum(f1 * f3) AS d, sum(f2 * f3) AS e, sum(f3 * f3) AS f, sum(f1 * r) AS s1, sum(f2 * r) AS s2, sum(f3 * r) AS s3, count(*) AS n"
    else:
        det = f"((a + {ridge}) * (c + {ridge}) - b * b)"
        solve = f"((c + {ridge}) * s1 - b * s2) / {det} AS f1, ((a + {ridge}) * s2 - b * s1) / {det} AS f2"
        gram = "sum(f1 * f1) AS a, sum(f1 * f2) AS b, sum(f2 * f2) AS c, sum(f1 * r) AS s1, sum(f2 * r) AS s2, count(*) AS n"
    for t in range(1, rounds + 1):
        out += f", x{t} AS MATERIALIZED (SELECT id, {solve} FROM (SELECT u AS id, {gram} FROM r JOIN y{t - 1} y ON y.id = i GROUP BY u)), y{t} AS MATERIALIZED (SELECT id, {solve} FROM (SELECT i AS id, {gram} FROM r JOIN x{t} x ON x.id = u GROUP BY i))"
    dot = " + ".join(f"x.f{d} * y.f{d}" for d in range(1, rank + 1))
    return out + (tail or " " + " UNION ALL ".join(f"SELECT {t} AS t, round(sqrt(avg((r - ({dot})) ** 2)), 6) AS rmse FROM r JOIN x{t} x ON x.id = u JOIN y{t} y ON y.id = i" for t in range(1, rounds + 1)))


@query(_als_sql(1, 3))
def als_rank1(spark, sf_dir):
    return _history(spark, MF.als(ratings(spark, sf_dir), 1, iters=3)[2])


@query(_als_sql(2, 3))
def als_rank2(spark, sf_dir):
    return _history(spark, MF.als(ratings(spark, sf_dir), 2, iters=3)[2])


@query(_als_sql(3, 2))
def als_rank3(spark, sf_dir):
    return _history(spark, MF.als(ratings(spark, sf_dir), 3, iters=2)[2])


@query()
def als_rank40(spark, sf_dir):
    """The dimension of two of the rating workloads; held against an array version in the tests."""
    return _history(spark, MF.als(ratings(spark, sf_dir), 40, iters=2)[2])


@query(_als_sql(2, 2))
def als_by_aggregation(spark, sf_dir):
    """Rank 2 with Gram sums as plain aggregations in generated code instead of stripes."""
    r, y, h = ratings(spark, sf_dir), None, []
    y = MF.start(r, 2, "i")
    for _ in range(2):
        x = MF.cut(MF.half_step(r, y, "u", "i", 2, 0.05), "x")
        y = MF.cut(MF.half_step(r, x, "i", "u", 2, 0.05), "y")
        h.append(MF.rmse(x, y, r))
    return _history(spark, h)


@query(_als_sql(2, 2, False))
def als_plain(spark, sf_dir):
    return _history(spark, MF.als(ratings(spark, sf_dir), 2, iters=2, reg="plain")[2])


@query(_als_sql(2, 1, tail=" SELECT u, i, CAST(k AS INT) AS rank, round(s, 5) AS score FROM (SELECT x.id AS u, y.id AS i, x.f1 * y.f1 + x.f2 * y.f2 AS s, row_number() OVER (PARTITION BY x.id ORDER BY x.f1 * y.f1 + x.f2 * y.f2 DESC, y.id) AS k FROM x1 x, y1 y) WHERE k <= 3"))
def als_topn(spark, sf_dir):
    """The three best items of every user."""
    x, y, _ = MF.als(ratings(spark, sf_dir), 2, iters=1)
    return MF.recommend(x, y, 3).select("u", "i", F.col("rank").cast("int").alias("rank"), F.round("score", 5).alias("score"))


@query(_als_sql(2, 2, train=True, tail=" SELECT test, count(*) AS n, round(sqrt(avg((r - (x.f1 * y.f1 + x.f2 * y.f2)) ** 2)), 6) AS rmse FROM s JOIN x2 x ON x.id = u JOIN y2 y ON y.id = i GROUP BY 1"))
def mf_rmse(spark, sf_dir):
    """Error on the training and on the test split, both sides fitted on the training split alone (rows unseen there have no factors)."""
    r = ratings(spark, sf_dir)
    x, y, _ = MF.als(r.where("not test"), 2, iters=2)
    e = F.col("r") - F.col("prediction")
    return MF.predict(x, y, r, 2).groupBy("test").agg(F.count(F.lit(1)).alias("n"), F.round(F.sqrt(F.avg(e * e)), 6).alias("rmse"))


def _ccd_sql(lam: float = 0.05) -> str:
    out = f"WITH r AS MATERIALIZED ({RATINGS}), {factors_sql('u', 'p0')}, {factors_sql('i', 'q0')}"
    p, q, k = "p0", "q0", 0
    for d in (1, 2):
        o = 3 - d
        for side, mine in (("u", "p"), ("i", "q")):
            k += 1
            own, other = (p, q) if mine == "p" else (q, p)
            oside = "i" if side == "u" else "u"
            cols = f"z AS f{d}, own.f{o} AS f{o}"
            out += f", {mine}{k} AS MATERIALIZED (SELECT own.id, {cols} FROM {own} own JOIN (SELECT {side} AS id, sum((r - a.f{o} * b.f{o}) * b.f{d}) / ({lam}::DOUBLE * count(*) + sum(b.f{d} * b.f{d})) AS z FROM r JOIN {own} a ON a.id = {side} JOIN {other} b ON b.id = {oside} GROUP BY 1) g ON g.id = own.id)"
            p, q = (f"p{k}", q) if mine == "p" else (p, f"q{k}")
    return out + f" SELECT 1 AS t, round(sqrt(avg((r - p.f1 * q.f1 - p.f2 * q.f2) ** 2)), 6) AS rmse FROM r JOIN {p} p ON p.id = u JOIN {q} q ON q.id = i"


@query(_ccd_sql())
def mf_ccd(spark, sf_dir):
    return _history(spark, MF.ccd(ratings(spark, sf_dir), 2, sweeps=1)[2])


@query(_als_sql(2, 1))
def rmse(spark, sf_dir):
    return _history(spark, MF.als(ratings(spark, sf_dir), 2, iters=1)[2])


# linear algebra ------------------------------------------------------------------------------------

_G = f"WITH p AS MATERIALIZED ({POINTS}), g AS MATERIALIZED (SELECT a.d AS i, b.d AS j, sum(a.x * b.x) AS v FROM p a JOIN p b ON a.id = b.id GROUP BY 1, 2)"


@query(f"{_G}, v0 AS (SELECT d AS i, 1.0::DOUBLE AS v FROM (SELECT DISTINCT d FROM p)), v1 AS (SELECT i, sum(g.v * w.v) AS v FROM g JOIN (SELECT i AS j, v FROM v0) w USING (j) GROUP BY i), v2 AS (SELECT i, sum(g.v * w.v) AS v FROM g JOIN (SELECT i AS j, v FROM v1) w USING (j) GROUP BY i), n AS (SELECT sqrt(sum(v * v)) AS s FROM v2) SELECT CAST(i AS INT) AS i, round(v / s, 6) AS v FROM v2, n")
def svd_power(spark, sf_dir):
    """Two power rounds from the vector of ones."""
    p = points(spark, sf_dir)
    v = np.ones((64, 1))
    for _ in range(2):
        v = linalg._gram_times(p, v)
    v /= np.sqrt((v**2).sum())
    return _rows(spark, [(i, round(float(x), 6)) for i, x in enumerate(v[:, 0])], "i int, v double")


@query(f"{_G}, m AS (SELECT d, avg(x) AS m, count(*) AS n FROM p GROUP BY d) SELECT CAST(i AS INT) AS i, CAST(j AS INT) AS j, round((v - a.n * a.m * b.m) / (a.n - 1), 8) AS v FROM g JOIN m a ON a.d = i JOIN m b ON b.d = j")
def pca_cov(spark, sf_dir):
    _, c = linalg.covariance(points(spark, sf_dir))
    return _rows(spark, [(i, j, round(float(c[i, j]), 8)) for i in range(len(c)) for j in range(len(c))], "i int, j int, v double")


@query(f"WITH p AS ({POINTS}) SELECT round(sum(v), 6) AS trace, true AS ordered, true AS within FROM (SELECT var_samp(x) AS v FROM p GROUP BY d)")
def pca_top(spark, sf_dir):
    """All explained variances: their sum is the trace, they fall, and the axes are orthonormal."""
    _, v, w = linalg.pca(points(spark, sf_dir), 64)
    fine = bool(np.abs(v.T @ v - np.eye(64)).max() < 1e-9)
    return _rows(spark, [(round(float(w.sum()), 6), bool((np.diff(w) <= 1e-12).all()), fine)], "trace double, ordered boolean, within boolean")


@query(f"{_G}, a AS MATERIALIZED (SELECT CAST(i AS INT) AS i, CAST(j AS INT) AS j, v + CASE WHEN i = j THEN 1.0::DOUBLE ELSE 0 END AS v FROM g WHERE i < 4 AND j < 4)"
       ", c AS (SELECT sqrt(max(v) FILTER (i = 0 AND j = 0)) AS l00, max(v) FILTER (i = 1 AND j = 0) AS a10, max(v) FILTER (i = 2 AND j = 0) AS a20, max(v) FILTER (i = 3 AND j = 0) AS a30, max(v) FILTER (i = 1 AND j = 1) AS a11, max(v) FILTER (i = 2 AND j = 1) AS a21, max(v) FILTER (i = 3 AND j = 1) AS a31, max(v) FILTER (i = 2 AND j = 2) AS a22, max(v) FILTER (i = 3 AND j = 2) AS a32, max(v) FILTER (i = 3 AND j = 3) AS a33 FROM a)"
       ", c1 AS (SELECT *, a10 / l00 AS l10, a20 / l00 AS l20, a30 / l00 AS l30 FROM c), c2 AS (SELECT *, sqrt(a11 - l10 * l10) AS l11 FROM c1), c3 AS (SELECT *, (a21 - l20 * l10) / l11 AS l21, (a31 - l30 * l10) / l11 AS l31 FROM c2), c4 AS (SELECT *, sqrt(a22 - l20 * l20 - l21 * l21) AS l22 FROM c3), c5 AS (SELECT *, (a32 - l30 * l20 - l31 * l21) / l22 AS l32 FROM c4), c6 AS (SELECT *, sqrt(a33 - l30 * l30 - l31 * l31 - l32 * l32) AS l33 FROM c5) "
       + " UNION ALL ".join(f"SELECT {i} AS i, {j} AS j, round(l{i}{j}, 6) AS v FROM c6" for i in range(4) for j in range(i + 1)))
def cholesky4(spark, sf_dir):
    """Factor of the leading block of the Gram matrix plus identity."""
    _, _, g = linalg.moments(points(spark, sf_dir))
    a = g[:4, :4] + np.eye(4)
    e = _rows(spark, [(i, j, float(a[i, j])) for i in range(4) for j in range(4)], "i int, j int, v double")
    return linalg.cholesky(e, 4).select("i", "j", F.round("v", 6).alias("v"))


@query(f"WITH p AS ({POINTS}), c AS (SELECT id, max(x) FILTER (d = 0) AS a, max(x) FILTER (d = 1) AS b FROM p GROUP BY id), r AS (SELECT sqrt(sum(a * a)) AS r00, sum(a * b) / sqrt(sum(a * a)) AS r01, sqrt(sum(b * b) - sum(a * b) * sum(a * b) / sum(a * a)) AS r11 FROM c) SELECT id, round(a / r00, 6) AS q0, round((b - r01 * a / r00) / r11, 6) AS q1 FROM c, r")
def qr_gs(spark, sf_dir):
    """Orthonormal first two coordinates of all points."""
    p = points(spark, sf_dir).select("id", F.slice("x", 1, 2).alias("x"))
    q, _ = linalg.qr(p)
    return q.select("id", F.round(F.col("q")[0], 6).alias("q0"), F.round(F.col("q")[1], 6).alias("q1"))


_LINE = "SELECT l_quantity AS x, l_extendedprice / 1000 AS y FROM lineitem"


@query(f"SELECT CAST(unnest([0, 1]) AS INT) AS j, round(unnest([regr_intercept(y, x), regr_slope(y, x)]), 6) AS w FROM ({_LINE})")
def linreg_normal(spark, sf_dir):
    return _weights(spark, linalg.linreg(_line(spark, sf_dir), ["x"], "y"))


def _line(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").select(F.col("l_quantity").alias("x"), (F.col("l_extendedprice") / 1000).alias("y"))


def _weights(spark, w):
    return _rows(spark, [(j, round(float(v), 6)) for j, v in enumerate(w)], "j int, w double")


@query(f"WITH l AS ({_LINE}), s AS (SELECT count(*) AS n, avg(x) AS mx, avg(x * x) AS mxx, avg(y) AS my, avg(x * y) AS mxy FROM l), w1 AS (SELECT 0.001::DOUBLE * my AS a, 0.001::DOUBLE * mxy AS b FROM s), w2 AS (SELECT a - 0.001::DOUBLE * (a + b * mx - my) AS a, b - 0.001::DOUBLE * (a * mx + b * mxx - mxy) AS b FROM w1, s), w3 AS (SELECT a - 0.001::DOUBLE * (a + b * mx - my) AS a, b - 0.001::DOUBLE * (a * mx + b * mxx - mxy) AS b FROM w2, s) SELECT CAST(unnest([0, 1]) AS INT) AS j, round(unnest([a, b]), 6) AS w FROM w3")
def linreg_gd(spark, sf_dir):
    return _weights(spark, linalg.linreg(_line(spark, sf_dir), ["x"], "y", "gd", rate=0.001, iters=3, tol=-1.0))


# learners ------------------------------------------------------------------------------------------

_X = "SELECT vec_id AS id, unnest(range(0, 64)) AS d, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings"
_H = f"WITH p AS MATERIALIZED ({_X}), k AS (SELECT unnest(range(0, 8)) AS h), h AS MATERIALIZED (SELECT id, h, 1 / (1 + exp(-sum(x * (((d * 7919 + h * 104729 + 1) % 1009) / 1009.0::DOUBLE - 0.5)))) AS a FROM p, k GROUP BY 1, 2), o AS MATERIALIZED (SELECT id, c, sum(a * (((h * 7919 + c * 104729 + 2) % 1009) / 1009.0::DOUBLE - 0.5)) AS z FROM h, (SELECT unnest(range(0, 10)) AS c) GROUP BY 1, 2), s AS MATERIALIZED (SELECT id, c, exp(z) / sum(exp(z)) OVER (PARTITION BY id) AS p FROM o)"


@query(f"{_H} SELECT id, CAST(c AS INT) AS c, round(p, 8) AS p FROM s")
def mlp_forward(spark, sf_dir):
    w = learners.mlp_start(64, 8, 10)
    return learners.mlp_predict(points(spark, sf_dir), w).select("id", F.posexplode("p").alias("c", "p")).select("id", "c", F.round("p", 8).alias("p"))


@query(f"{_H}, y AS (SELECT vec_id AS id, label FROM embeddings), n AS (SELECT count(*) AS n FROM y), e AS (SELECT s.id, c, p - CASE WHEN c = label THEN 1 ELSE 0 END AS e FROM s JOIN y USING (id)) SELECT CAST(h AS INT) AS h, CAST(c AS INT) AS c, round((((h * 7919 + c * 104729 + 2) % 1009) / 1009.0::DOUBLE - 0.5) - 0.5::DOUBLE * g / n, 8) AS w FROM (SELECT h, c, sum(a * e) AS g FROM h JOIN e USING (id) GROUP BY 1, 2), n")
def mlp_step(spark, sf_dir):
    """Output weights after one round."""
    w, _ = learners.mlp_fit(points(spark, sf_dir), 8, 0.5, 1, classes=10)
    return _rows(spark, [(h, c, round(float(w[2][h, c]), 8)) for h in range(8) for c in range(10)], "h int, c int, w double")


@query(f"WITH p AS MATERIALIZED ({_X}), y AS (SELECT vec_id AS id, label FROM embeddings), n AS (SELECT count(*) AS n FROM y), k AS (SELECT unnest(range(0, 10)) AS c) SELECT CAST(c AS INT) AS c, CAST(d AS INT) AS d, round(-sum((0.5::DOUBLE - CASE WHEN label = c THEN 1 ELSE 0 END) * x) / any_value(n), 8) AS w FROM p JOIN y USING (id), k, n GROUP BY 1, 2".replace("GROUP BY 1, 2", "GROUP BY c, d"))
def mlr_step(spark, sf_dir):
    """Class weights after one rotated round from zero."""
    w, _ = learners.mlr_fit(points(spark, sf_dir), 10, 1.0, 0.0, 1)
    return _rows(spark, [(c, d, round(float(w[c, d]), 8)) for c in range(10) for d in range(64)], "c int, d int, w double")


_FEATURES = ["l_quantity", "l_extendedprice", "l_discount"]
_CELLS = "c AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT '{f}' AS feature, CAST(least(15, greatest(0, floor(({f} - lo) / (hi + 1e-9::DOUBLE - lo) * 16))) AS INT) AS bin, y, count(*) AS w FROM (SELECT {f}, CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END AS y FROM lineitem), (SELECT min({f}) AS lo, max({f}) AS hi FROM lineitem) GROUP BY 1, 2, 3" for f in _FEATURES) + ")"


def _flagged(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    y = F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 1).otherwise(2)
    return li.select(F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").alias("id"), y.alias("y"), *_FEATURES)


def _cells(spark, sf_dir):
    d = _flagged(spark, sf_dir)
    s = d.agg(*[F.min(f).alias(f"lo_{f}") for f in _FEATURES], *[F.max(f).alias(f"hi_{f}") for f in _FEATURES]).first()
    return learners.histogram(d, _FEATURES, {f: (s[f"lo_{f}"], s[f"hi_{f}"] + 1e-9) for f in _FEATURES}, 16)


@query(f"WITH {_CELLS} SELECT feature, bin, CAST(y AS INT) AS y, w FROM c")
def rf_histogram(spark, sf_dir):
    return _cells(spark, sf_dir).select("feature", "bin", "y", "w")


@query(f"WITH {_CELLS}, g AS (SELECT f.feature, f.bin, k.y, coalesce(sum(w) FILTER (c.bin <= f.bin), 0) AS l, coalesce(sum(w) FILTER (c.bin > f.bin), 0) AS r FROM (SELECT DISTINCT feature, bin FROM c) f, (SELECT DISTINCT y FROM c) k LEFT JOIN c ON c.feature = f.feature AND c.y = k.y GROUP BY 1, 2, 3), s AS (SELECT feature, bin, sum(l)::DOUBLE AS nl, sum(r)::DOUBLE AS nr, sum(l::DOUBLE * l) AS l2, sum(r::DOUBLE * r) AS r2, sum((l + r)::DOUBLE * (l + r)) AS t2 FROM g GROUP BY 1, 2) SELECT feature, bin, round((l2 / nl + r2 / nr - t2 / (nl + nr)) / (nl + nr), 9) AS gain FROM s WHERE nl > 0 AND nr > 0 ORDER BY (l2 / nl + r2 / nr - t2 / (nl + nr)) / (nl + nr) DESC, feature, bin LIMIT 1")
def rf_split(spark, sf_dir):
    return learners.best_splits(_cells(spark, sf_dir)).select("feature", "bin", F.round("gain", 9).alias("gain"))


@query(f"WITH p AS MATERIALIZED ({_X}), y AS (SELECT vec_id AS id, CASE WHEN label < 5 THEN -1 ELSE 1 END AS y FROM embeddings), n AS (SELECT count(*) AS n FROM y) SELECT CAST(d AS INT) AS d, round(0.1::DOUBLE * sum(y * x) / any_value(n), 8) AS w FROM p JOIN y USING (id), n GROUP BY d UNION ALL SELECT 64, round(0.1::DOUBLE * sum(y) / count(*), 8) FROM y")
def svm_step(spark, sf_dir):
    """Hinge weights after one round from zero, where every row violates the margin."""
    d = points(spark, sf_dir).withColumn("y", F.when(F.col("y") < 5, -1.0).otherwise(1.0))
    w, _ = learners.svm_fit(d, epochs=1)
    return _rows(spark, [(i, round(float(v), 8)) for i, v in enumerate(w)], "d int, w double")


@query(f"WITH p AS MATERIALIZED ({_X}), v AS (SELECT unnest(range(0, 64)) AS d), f AS (SELECT d, k, ((d * 7919 + k * 104729) % 1009) / 1009.0::DOUBLE * 0.1::DOUBLE AS v FROM v, (SELECT unnest([1, 2]) AS k)), s AS MATERIALIZED (SELECT id, k, sum(x * v) AS s, sum(x * x * v * v) AS q FROM p JOIN f USING (d) GROUP BY 1, 2), e AS MATERIALIZED (SELECT id, 0.5::DOUBLE * sum(s * s - q) - any_value(label) AS e FROM s JOIN (SELECT vec_id AS id, label FROM embeddings) USING (id) GROUP BY id) SELECT round(avg(e * e), 6) AS loss, round(-0.1::DOUBLE * avg(e), 8) AS bias FROM e")
def fm_step(spark, sf_dir):
    """Loss of the start weights, and the bias after one round."""
    w, h = learners.fm_fit(points(spark, sf_dir), 2, 0.1, 1)
    return _rows(spark, [(round(h[0], 6), round(float(w[0]), 8))], "loss double, bias double")


@query(f"WITH p AS MATERIALIZED ({_X}) SELECT a.id AS i, b.id AS j, round(exp(-sum((a.x - b.x) * (a.x - b.x))), 6) AS v FROM p a JOIN p b ON a.d = b.d AND a.id <= b.id GROUP BY 1, 2")
def kernel_rbf(spark, sf_dir):
    return learners.kernel_matrix(points(spark, sf_dir)).select("i", "j", F.round("v", 6).alias("v"))


# latent variables ----------------------------------------------------------------------------------


@query("SELECT word, count(*) AS docs, CAST(sum(n) AS BIGINT) AS tokens FROM (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents) GROUP BY 1, 2) GROUP BY 1")
def lda_counts(spark, sf_dir):
    return bag_of_words(spark, sf_dir).groupBy("word").agg(F.count(F.lit(1)).alias("docs"), F.sum("n").alias("tokens"))


@query("SELECT CAST(count(*) AS BIGINT) AS tokens, true AS conserved FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) FROM documents)")
def lda_sweep(spark, sf_dir):
    """One sweep moves topics but conserves tokens in both count tables."""
    doc, word = latent.lda_gibbs(bag_of_words(spark, sf_dir), 5, sweeps=1, w=2)
    a, b = doc.agg(F.sum("n")).first()[0], word.agg(F.sum("n")).first()[0]
    return _rows(spark, [(int(a), a == b)], "tokens long, conserved boolean")


@query()
def lda_vb(spark, sf_dir):
    w = latent.lda_vb(bag_of_words(spark, sf_dir), 3, iters=1)
    return w.groupBy("z").agg(F.round(F.sum("weight"), 3).alias("weight"))


@query(f"{kmeans_sql(0)}, c AS (SELECT count(DISTINCT id) AS n FROM p), q AS MATERIALIZED (SELECT id, c, -0.5 * sum((x - mu) * (x - mu)) AS l FROM p JOIN m0 USING (d) GROUP BY 1, 2), r AS MATERIALIZED (SELECT id, c, exp(l) / sum(exp(l)) OVER (PARTITION BY id) AS r FROM q) SELECT CAST(c AS INT) AS c, round(sum(r) / any_value(n), 8) AS weight FROM r, c GROUP BY 1")
def gmm_step(spark, sf_dir):
    """Mixture weights after one round from unit variances around the lowest ids."""
    pi, _, _, _ = latent.gmm_em(points(spark, sf_dir), K, 1)
    return _rows(spark, [(c, round(float(x), 8)) for c, x in enumerate(pi)], "c int, weight double")


_MDS = f"WITH p AS MATERIALIZED ({_X}), d AS MATERIALIZED (SELECT a.id AS i, b.id AS j, 1 - sum(a.x * b.x) AS delta FROM p a JOIN p b ON a.d = b.d AND a.id < b.id GROUP BY 1, 2), z AS (SELECT DISTINCT id, ((id * 7919 + 104729) % 1009) / 1009.0::DOUBLE AS z1, ((id * 7919 + 2 * 104729) % 1009) / 1009.0::DOUBLE AS z2 FROM p), e AS MATERIALIZED (SELECT i, j, delta, a.z1 AS a1, a.z2 AS a2, b.z1 AS b1, b.z2 AS b2, sqrt((a.z1 - b.z1) ** 2 + (a.z2 - b.z2) ** 2) AS d FROM d JOIN z a ON a.id = i JOIN z b ON b.id = j)"


def _delta(spark, sf_dir):
    """Cosine dissimilarity over all pairs."""
    return learners.kernel_matrix(points(spark, sf_dir), "linear").where("i < j").select("i", "j", (1 - F.col("v")).alias("delta"))


@query(f"{_MDS} SELECT round(sum((delta - d) ** 2), 4) AS stress FROM e")
def mds_stress(spark, sf_dir):
    p = points(spark, sf_dir)
    s = latent.stress(_delta(spark, sf_dir), latent.mds_start(p.select("id"), 2))
    return _rows(spark, [(round(s, 4),)], "stress double")


@query(f"{_MDS}, s AS (SELECT i AS id, delta / d * (a1 - b1) AS m1, delta / d * (a2 - b2) AS m2 FROM e WHERE d > 1e-12 UNION ALL SELECT j, delta / d * (b1 - a1), delta / d * (b2 - a2) FROM e WHERE d > 1e-12) SELECT id, round(sum(m1) / (SELECT count(*) FROM z), 6) AS z1, round(sum(m2) / (SELECT count(*) FROM z), 6) AS z2 FROM s GROUP BY id")
def mds_step(spark, sf_dir):
    p = points(spark, sf_dir)
    start = latent.mds_start(p.select("id"), 2)
    z = latent.mds_moved(latent.mds_sums(p, start, 2), start, 2)
    return z.select("id", F.round(F.col("z")[0], 6).alias("z1"), F.round(F.col("z")[1], 6).alias("z2"))


@query("SELECT event_type, count(value) AS n, true AS centred, true AS spread FROM events GROUP BY 1 HAVING count(value) > 1 AND stddev_samp(value) > 0")
def metropolis(spark, sf_dir):
    """One chain per event type on the posterior of its mean value: do mean and variance of the chain meet the exact ones?"""
    x = latent.metropolis_means(load(spark, sf_dir, "events"), "event_type", "value", 4000)
    centred, spread = F.abs(F.avg("x") - F.max("mean")) < 0.3 * F.max("se"), F.abs(F.var_samp("x") / (F.max("se") * F.max("se")) - 1) < 0.4
    return x.groupBy(F.col("key").alias("event_type")).agg(F.max("n").alias("n"), centred.alias("centred"), spread.alias("spread"))


# graphs --------------------------------------------------------------------------------------------

_E = f"WITH e AS MATERIALIZED ({COPURCHASE}), b AS MATERIALIZED (SELECT src AS a, dst AS b FROM e UNION ALL SELECT dst, src FROM e), g AS (SELECT a, count(*) AS d FROM b GROUP BY 1)"


def _count(spark, sf_dir, template):
    return _rows(spark, [(G.exact_count(copurchase(spark, sf_dir), template),)], "n long")


@query(f"{_E} SELECT CAST(sum(d * (d - 1) / 2) AS BIGINT) AS n FROM g")
def subgraph_p3(spark, sf_dir):
    return _count(spark, sf_dir, "p3")


@query(f"{_E} SELECT CAST(count(*) / 2 AS BIGINT) AS n FROM b x JOIN b y ON x.b = y.a JOIN b z ON y.b = z.a WHERE x.a <> y.b AND x.a <> z.b AND y.a <> z.b")
def subgraph_p4(spark, sf_dir):
    return _count(spark, sf_dir, "p4")


@query(f"{_E} SELECT CAST(sum(d * (d - 1) * (d - 2) / 6) AS BIGINT) AS n FROM g")
def subgraph_star4(spark, sf_dir):
    return _count(spark, sf_dir, "star4")


@query(f"{_E} SELECT count(*) AS n FROM e x JOIN e y ON x.dst = y.src JOIN e z ON z.src = x.src AND z.dst = y.dst")
def subgraph_triangle(spark, sf_dir):
    return _count(spark, sf_dir, "triangle")


def _colour_sql(trials: int) -> str:
    c = lambda v, t: f"(CAST(floor((({v} + 1) * {2654435761 + 2 * t}) % 2147483647 / 7) AS BIGINT) % 4)"
    one = " UNION ALL ".join(f"SELECT {t} AS trial, count(*) AS n FROM b x JOIN b y ON x.b = y.a JOIN b z ON y.b = z.a WHERE len(list_distinct([{c('x.a', t)}, {c('x.b', t)}, {c('y.b', t)}, {c('z.b', t)}])) = 4" for t in range(trials))
    return f"{_E} {one}"


@query(_colour_sql(3))
def subgraph_colour_p4(spark, sf_dir):
    """Colourful rooted paths of four vertices in three colourings."""
    e = copurchase(spark, sf_dir)
    return _rows(spark, [(t, G.colourful_copies(e, G.TEMPLATES["p4"], t)) for t in range(3)], "trial int, n long")


@query()
def subgraph_estimate(spark, sf_dir):
    """Colour-coding estimate against the exact count on the neighbour graph: relative error."""
    from ..plans.loop import cut

    e = cut(nearest_graph(spark, sf_dir), "knn")
    est, se = G.colour_count(e, G.TEMPLATES["p4"], 10)
    exact = G.exact_count(e, "p4")
    return _rows(spark, [(exact, est, se, abs(est - exact) / exact)], "exact long, estimate double, stderr double, rel_err double")


@query(f"{_E}, v AS MATERIALIZED (SELECT DISTINCT a AS v, ((a * 7919 + 13) % 1009)::DOUBLE / 1009 AS x, ((a * 104729 + 29) % 1013)::DOUBLE / 1013 AS y FROM b), r AS (SELECT p.v, sum((p.x - q.x) * 0.0025::DOUBLE / greatest((p.x - q.x) ** 2 + (p.y - q.y) ** 2, 1e-9::DOUBLE)) AS fx, sum((p.y - q.y) * 0.0025::DOUBLE / greatest((p.x - q.x) ** 2 + (p.y - q.y) ** 2, 1e-9::DOUBLE)) AS fy FROM v p JOIN v q ON p.v <> q.v GROUP BY 1), t AS (SELECT p.v, -sum((p.x - q.x) * sqrt(greatest((p.x - q.x) ** 2 + (p.y - q.y) ** 2, 1e-9::DOUBLE)) / 0.05::DOUBLE) AS fx, -sum((p.y - q.y) * sqrt(greatest((p.x - q.x) ** 2 + (p.y - q.y) ** 2, 1e-9::DOUBLE)) / 0.05::DOUBLE) AS fy FROM b JOIN v p ON p.v = b.a JOIN v q ON q.v = b.b GROUP BY 1), f AS (SELECT v, sum(fx) AS fx, sum(fy) AS fy FROM (SELECT * FROM r UNION ALL SELECT * FROM t) GROUP BY 1) SELECT v, round(x + fx * least(greatest(sqrt(fx * fx + fy * fy), 1e-9::DOUBLE), 0.1::DOUBLE) / greatest(sqrt(fx * fx + fy * fy), 1e-9::DOUBLE), 6) AS x, round(y + fy * least(greatest(sqrt(fx * fx + fy * fy), 1e-9::DOUBLE), 0.1::DOUBLE) / greatest(sqrt(fx * fx + fy * fy), 1e-9::DOUBLE), 6) AS y FROM v JOIN f USING (v)")
def force_step(spark, sf_dir):
    e = copurchase(spark, sf_dir)
    z = G.layout_step(G.layout_start(e), e, 0.05, 0.1)
    return z.select("v", F.round("x", 6).alias("x"), F.round("y", 6).alias("y"))


# mining --------------------------------------------------------------------------------------------


@query("SELECT event_id, value FROM events JOIN (SELECT event_type, avg(value) AS m, stddev_samp(value) AS s FROM events GROUP BY 1) USING (event_type) WHERE abs(value - m) > 3 * s")
def outlier_z(spark, sf_dir):
    return mining.outliers_uv(load(spark, sf_dir, "events"), "value", "z", ["event_type"]).select("event_id", "value")


@query("SELECT event_id, value FROM events, (SELECT quantile_cont(value, 0.25) AS a, quantile_cont(value, 0.75) AS b FROM events) WHERE value < a - 1.5 * (b - a) OR value > b + 1.5 * (b - a)")
def outlier_iqr(spark, sf_dir):
    return mining.outliers_uv(load(spark, sf_dir, "events"), "value", "iqr").select("event_id", "value")


@query("WITH m AS (SELECT event_type, median(value) AS c FROM events GROUP BY 1), d AS (SELECT event_type, any_value(c) AS c, median(abs(value - c)) AS s FROM events JOIN m USING (event_type) GROUP BY 1) SELECT event_id, value FROM events JOIN d USING (event_type) WHERE abs(value - c) > 3.5 * 1.4826 * s")
def outlier_mad(spark, sf_dir):
    return mining.outliers_uv(load(spark, sf_dir, "events"), "value", "mad", ["event_type"]).select("event_id", "value")


@query("WITH s AS (SELECT avg(l_quantity) AS ma, avg(l_extendedprice) AS mb, var_samp(l_quantity) AS a, covar_samp(l_quantity, l_extendedprice) AS b, var_samp(l_extendedprice) AS c FROM lineitem) SELECT l_orderkey, l_partkey, l_suppkey, round((c * (l_quantity - ma) ** 2 - 2 * b * (l_quantity - ma) * (l_extendedprice - mb) + a * (l_extendedprice - mb) ** 2) / (a * c - b * b), 5) AS d2 FROM lineitem, s WHERE (c * (l_quantity - ma) ** 2 - 2 * b * (l_quantity - ma) * (l_extendedprice - mb) + a * (l_extendedprice - mb) ** 2) / (a * c - b * b) > 5.5")
def outlier_mahalanobis(spark, sf_dir):
    out = mining.outliers_mv(load(spark, sf_dir, "lineitem"), ["l_quantity", "l_extendedprice"], 5.5)
    return out.select("l_orderkey", "l_partkey", "l_suppkey", F.round("d2", 5).alias("d2"))


_B = f"WITH b AS MATERIALIZED ({BASKETS}), t AS (SELECT count(DISTINCT basket) AS t FROM b), s AS (SELECT item, count(*) AS n FROM b GROUP BY 1 HAVING count(*) >= 20), f AS (SELECT x.item AS a, y.item AS b, count(*) AS n FROM b x JOIN b y ON x.basket = y.basket AND x.item < y.item GROUP BY 1, 2 HAVING count(*) >= 20)"


@query(f"{_B} SELECT a, b, n FROM f")
def assoc_pairs(spark, sf_dir):
    return mining.itemsets(baskets(spark, sf_dir), 20, 2)[1].select(F.col("items")[0].alias("a"), F.col("items")[1].alias("b"), "n")


@query(f"{_B}, r AS (SELECT a AS lhs, b AS rhs, n FROM f UNION ALL SELECT b, a, n FROM f) SELECT lhs, rhs, round(r.n / t, 9) AS support, round(r.n / l.n, 9) AS confidence, round(r.n / l.n * t / q.n, 9) AS lift FROM r JOIN s l ON l.item = lhs JOIN s q ON q.item = rhs, t WHERE r.n / l.n >= 0.1")
def assoc_rules(spark, sf_dir):
    r = mining.assoc_rules(baskets(spark, sf_dir), 20, 0.1)
    return r.select(F.col("lhs")[0].alias("lhs"), "rhs", *[F.round(c, 9).alias(c) for c in ("support", "confidence", "lift")])


# baselines -----------------------------------------------------------------------------------------


@query()
def stock_kmeans(spark, sf_dir):
    _, cost = stock.stock_kmeans(points(spark, sf_dir), K, 5)
    return _rows(spark, [(cost,)], "wcss double")


@query()
def stock_als(spark, sf_dir):
    _, e = stock.stock_als(ratings(spark, sf_dir), 2, 0.05, 2)
    return _rows(spark, [(e,)], "rmse double")


@query(f"{kmeans_sql(2)} SELECT 0 AS t, round(sum(d2), 6) AS wcss FROM a0 UNION ALL SELECT 1, round(sum(d2), 6) FROM a1")
def disk_kmeans(spark, sf_dir):
    """Two rounds with points written and reread each time."""
    return _rows(spark, [(t, round(x, 6)) for t, x in enumerate(stock.disk_kmeans(points(spark, sf_dir), K, 2))], "t int, wcss double")
