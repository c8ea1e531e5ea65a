"""Fixture values, equivalences, invariants and edge cases of the engine."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from iterlearn.baselines import stock
from iterlearn.functions import kernels as K
from iterlearn.operators import factorise as MF
from iterlearn.operators import graph as G
from iterlearn.operators import kmeans as KM
from iterlearn.operators import latent, learners, linalg, mining
from iterlearn.plans import collectives as C
from iterlearn.plans import cost, loop
from iterlearn.plans.schedule import schedule
from iterlearn.sources import formats
from iterlearn.sources.tables import copurchase, nearest_graph, points, ratings
from iterlearn.streaming import events as S

#: Costs at the first six assignments, k = 10, from the lowest ten ids, at the smallest scale.
COSTS = [796.650434, 465.133403, 461.483935, 459.775534, 458.815082, 458.337647]


@pytest.fixture(scope="module")
def pts(spark, sf):
    return points(spark, sf).persist()


@pytest.fixture(scope="module")
def small(spark):
    rng = np.random.default_rng(0)
    rows = [(u, i, float(rng.normal(2, 1)), False) for u in range(40) for i in rng.choice(30, 8, replace=False).tolist()]
    return spark.createDataFrame(rows, "u long, i long, r double, test boolean").persist()


def test_kmeans_fixture_and_serial(pts):
    _, h = KM.kmeans(pts, 10, max_iter=6, tol=-1.0)
    assert np.allclose(h, COSTS, atol=1e-6)
    x = np.array([r.x for r in pts.orderBy("id").collect()])
    assert np.allclose(stock.serial_kmeans(x, x[:10], 3), h[:3], atol=1e-8)
    assert all(a >= b - 1e-9 for a, b in zip(h, h[1:], strict=False))


@pytest.mark.parametrize("collective", ["regroup_allgather", "bcast_reduce", "push_pull", "rotation"])
@pytest.mark.parametrize("w", [1, 3])
def test_collectives_agree(pts, collective, w):
    mu = KM.seed(pts, 5)
    a, ca = KM.step(pts, mu, "allreduce")
    b, cb = KM.step(pts, mu, collective, w=w)
    assert np.allclose(a, b) and abs(ca - cb) < 1e-8


def test_kmeans_edges(spark, pts):
    one = spark.createDataFrame([(1, [1.0, 2.0])], "id long, x array<double>")
    mu, h = KM.kmeans(one, 3, max_iter=2)
    assert mu.shape == (1, 2) and h[0] == 0
    far = np.vstack([KM.seed(pts, 2), np.full((1, 64), 50.0)])
    assert np.allclose(KM.step(pts, far, empty="keep")[0][2], 50)
    assert KM.step(pts, far, empty="drop")[0].shape == (2, 64)
    assert np.abs(KM.step(pts, far, empty="farthest")[0][2]).max() < 2
    for init in ("random", "pp"):
        assert len({tuple(v) for v in KM.seed(pts, 4, init).tolist()}) == 4


def test_planted_clusters_are_recovered(spark, sf):
    moved = points(spark, sf).withColumn("x", F.transform("x", lambda v, d: v + F.when(d == F.col("y"), 3.0).otherwise(0.0)))
    given = np.array([r.x for r in moved.groupBy("y").agg(F.min_by("x", "id").alias("x")).orderBy("y").collect()])
    mu, _ = KM.kmeans(moved, 10, init="given", given=given, max_iter=3, tol=-1.0)
    assert KM.nearest(moved, mu).join(moved.select("id", "y"), "id").where("c <> y").count() == 0


def test_collective_operations(spark):
    df = spark.createDataFrame([(i % 3, i % 7, float(i)) for i in range(100)], "worker int, key long, v double")
    want = {k: sum(float(i) for i in range(100) if i % 7 == k) for k in range(7)}
    assert {r.key: r.v for r in C.reduce_to(df, "key", "v").collect()} == want
    for algo in ("reduce_bcast", "regroup_allgather"):
        got = C.allreduce(df, "key", "v", 4, algo=algo).collect()
        assert len(got) == 28 and all(r.v == want[r.key] for r in got)
    blocks = spark.createDataFrame([(b, b) for b in range(5)], "block int, owner int")
    for ring in (None, [3, 1, 4, 0, 2]):
        x = blocks
        for _ in range(5):
            x = C.rotate(x, 1, 5, ring)
        assert sorted(map(tuple, x.select("block", "owner").collect())) == [(b, b) for b in range(5)]
    assert C.bcast(df, limit=0) is df
    with pytest.raises(ValueError):
        C.bcast(df, "star")


def test_scheduling(spark):
    tasks = spark.createDataFrame([(i, float(s)) for i, s in enumerate([9, 7, 6, 5, 4, 3])], "task long, size double")
    load = {r.worker: r.s for r in schedule(tasks, 2, "dynamic").groupBy("worker").agg(F.sum("size").alias("s")).collect()}
    assert load == {0: 17.0, 1: 17.0}


def test_events(spark):
    box = spark.createDataFrame([(1, 0, 5), (2, 0, 6), (3, 1, 7)], "event_id long, receiver int, sender int")
    assert C.get_event(box, 0, box.where("event_id = 1")).first().event_id == 2
    assert C.wait_event(box, 1).count() == 1
    with pytest.raises(TimeoutError):
        C.wait_event(box, 9, rounds=1, pause_s=0)


def test_cost_formulas(spark):
    rows = {(r.operation, r.algorithm, r.p): r.cost for r in cost.comm_cost_table(spark, [8], 100.0, 0.5).collect()}
    assert rows["broadcast", "chain", 8.0] == 50 and rows["broadcast", "minimum spanning tree", 8.0] == 150 and rows["allgather", "bucket", 8.0] == 400 and rows["rotate", "ring neighbours", 8.0] == 50
    assert cost.intensity(1000, 100, 64)["matrix"] > 50 * cost.intensity(1000, 100, 64)["vector"]


@pytest.mark.parametrize("inner", ["locking", "async"])
def test_sgd_rotation_equals_serial_block_order(small, inner):
    w, dim = 3, 2
    p, q, h = MF.sgd(small, dim, gamma=0.05, epochs=2, w=w, inner=inner, chunk=50)
    block = lambda x: x * 2654435761 % 2147483647 % w
    order = lambda r: ((r.u * 31 + r.i) % 2147483647 * 1103515245 % 2147483647, r.u, r.i)
    rated = small.collect()
    start = lambda k: np.array([[((i * 7919 + d * 104729) % 1009) / 1009.0 + 0.1 for d in (1, 2)] for i in range(k)])
    a, b = start(40), start(30)
    for _ in range(2):
        for s in range(w):
            for stripe in range(w):
                rows = sorted((r for r in rated if block(r.u) == stripe and block(r.i) == (stripe - s) % w), key=order)
                MF.pass_over(a, b, np.array([r.u for r in rows], int), np.array([r.i for r in rows], int), np.array([r.r for r in rows]), 0.05, 0.05, 0.05, inner, chunk=50)
    assert h[1]["visits"] == len(rated)
    assert abs(h[1]["rmse"] - np.sqrt(np.mean([(r.r - a[r.u] @ b[r.i]) ** 2 for r in rated]))) < 1e-12
    for df, want in ((p, a), (q, b)):
        assert all(np.allclose(r.f, want[r.id], atol=1e-12) for r in df.collect())


def test_stripes_are_read_in_place(spark, small):
    """Grouping ratings by stripe plans no exchange on their side: what moves is the factor rows."""
    from iterlearn.plans.loop import drop, stripe_labels

    w = 5
    labels = stripe_labels(spark, w)
    rows = MF.packed(small, w, labels, "u", "ratings", ["u", "i"], diagonal=True)
    model = MF.cut(MF._started(small, 2, "u", w, 0)).withColumn("stripe", MF._label(F.col("block"), labels))
    out = rows.where("diag = 2").groupBy("stripe").cogroup(model.groupBy("stripe")).applyInArrow(lambda key, a, b: b.select(["kind", "block", "ids", "f"]), MF._BLOCK)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and f"SelectedBucketsCount: {w} out of {w}" in plan and "PartitionFilters: [isnotnull(diag" in plan
    assert sorted(r.block for r in out.select("block").collect()) == sorted(r.block for r in model.select("block").collect())
    drop(rows)


@pytest.mark.parametrize("dim,w", [(1, 2), (4, 3), (20, 7)])
def test_als_equals_arrays(small, dim, w):
    rated = small.collect()
    start = lambda i: np.array([((i * 7919 + d * 104729) % 1009) / 1009.0 + 0.1 for d in range(1, dim + 1)])
    y, x = {r.i: start(r.i) for r in rated}, {}
    for _ in range(2):
        for own, new, old in (("u", x, y), ("i", y, x)):
            for k in {getattr(r, own) for r in rated}:
                mine = [(old[r.i if own == "u" else r.u], r.r) for r in rated if getattr(r, own) == k]
                f, v = np.array([m[0] for m in mine]), np.array([m[1] for m in mine])
                new[k] = np.linalg.solve(f.T @ f + 0.1 * len(v) * np.eye(dim), f.T @ v)
    a, b, h = MF.als(small, dim, 0.1, 2, w=w)
    assert all(np.allclose(r.f, x[r.id], atol=1e-9) for r in a.collect()) and all(np.allclose(r.f, y[r.id], atol=1e-9) for r in b.collect())
    assert abs(h[-1] - np.sqrt(np.mean([(r.r - x[r.u] @ y[r.i]) ** 2 for r in rated]))) < 1e-9


def test_sgd_stripes_come_out_even(spark):
    """Large ratings keep every core busy in even rounds of tasks; small ones keep few stripes."""
    cores = spark.sparkContext.defaultParallelism
    r = spark.range(7_000_000).select((F.col("id") % 3000).alias("u"), (F.col("id") % 1000).alias("i"))
    assert MF.stripes_for(r, 8) == min(cores, 7)
    assert MF.stripes_for(r, 8, per=7_000_000 // cores - 1000) == 2 * cores  # one more than the cores would leave all but one idle
    assert MF.stripes_for(r.where("id < 30000"), 8) == 2


def test_rating_settings_write_ratings_once(spark, sf, monkeypatch):
    """Ratings are written once for each workload, nothing is held in memory, and errors are those of the factors."""
    from iterlearn import experiments as E

    monkeypatch.setattr(type(spark.range(0)), "persist", lambda *a: pytest.fail("persist"))
    monkeypatch.setattr(E, "SETTINGS", E.SETTINGS[:1])
    x = E.rating_settings(spark, sf).first()
    r = E.rating_set(spark, sf, "customer_part").withColumn("t", F.pmod(F.xxhash64("u", "i"), F.lit(10)) == 0)
    p, q, h = MF.sgd(r.where("not t"), 8, x.lam, x.lam, x.gamma, w=1)
    assert x.test_n == r.where("t").count() and abs(x.train_rmse - h[-1]["rmse"]) < 1e-9
    assert abs(h[-1]["rmse"] - MF.rmse(p, q, r.where("not t"))) < 1e-9
    assert abs(x.test_rmse - MF.rmse(p, q, r.where("t"))) < 1e-9


def test_als_stripes_bound_the_factors_they_name(spark):
    """Where the factors of a side pass the cells of a stripe, stripes are ranges that name few of them; ranges equal a search in the bounds."""
    rows = [(g * 40 + u, g * 30 + i, 1.0) for g in range(3) for u in range(40) for i in range(30)]
    r = spark.createDataFrame(rows, "u long, i long, r double")
    dim, cells = 10, 600
    w = MF.range_stripes(r, dim, 1, cells=cells)
    bounds = MF.bounds_of(r, w)
    assert w == 60 and MF.range_stripes(r, dim, 1, cells=10**6) == 1
    for own, other in (("u", "i"), ("i", "u")):
        at = r.select(own, other, MF.range_of(own, bounds[own].tolist()).alias("b")).collect()
        assert all(x.b == np.searchsorted(bounds[own], x[0], "right") for x in at)
        named = [len({x[1] for x in at if x.b == b}) for b in {x.b for x in at}]
        assert max(named) <= cells // dim + 40 and len(named) >= 45  # a range ends with a whole row, of 30 or 40 ratings
    x, _, h = MF.als(r, 2, w=7)
    assert x.count() == 120 and abs(h[-1] - MF.als(r, 2, w=1)[2][-1]) < 1e-12


def test_als_writes_each_factor_once(spark, monkeypatch):
    """Copies of factors are never written with the model, and what is under way at once is bounded; results do not depend on it."""
    dim, w = 16, 12
    r = spark.range(6000).select((F.col("id") % 300).alias("u"), F.pmod(F.xxhash64("id"), F.lit(400)).alias("i"), (F.col("id") % 7 / 7.0).alias("r")).groupBy("u", "i").agg(F.avg("r").alias("r")).persist()
    written, real = [], MF.cut

    def spy(df, tag="model", *a):
        back = real(df, tag, *a)
        if tag in ("u", "i"):
            cells = F.octet_length("f") / 8 if dict(back.dtypes)["f"] == "binary" else F.size("f")
            written.append(back.agg(F.sum(cells)).first()[0])
        return back

    monkeypatch.setattr(MF, "cut", spy)
    x, y, h = MF.als(r, dim, 0.1, 2, w=w)
    assert len(written) == 5 and max(written) <= 400 * dim  # each of 12 stripes names most columns, so copies are several times the factors
    monkeypatch.setattr(MF, "SENT_CELLS", 1)
    a, b, g = MF.als(r, dim, 0.1, 2, w=w)
    assert len(written) > 15 and np.allclose(g, h, rtol=0, atol=1e-12)
    for p, q in ((x, a), (y, b)):
        assert {k.id: k.f for k in p.collect()} == {k.id: k.f for k in q.collect()}
    r.unpersist()


def test_solve_rows_in_slices():
    rng = np.random.default_rng(4)
    f, at, v = rng.normal(size=(30, 3)), rng.integers(0, 30, 100), rng.normal(size=100)
    edge = np.array([0, 1, 40, 60, 80, 100])
    assert np.allclose(MF.solve_rows(edge, at, v, f, 0.1, "weighted"), MF.solve_rows(edge, at, v, f, 0.1, "weighted", cells=7))


@pytest.mark.parametrize("kw", [{"inner": "async"}, {"sync": "async", "inner": "locking"}, {"routing": "random", "inner": "locking"}, {"simultaneous": False, "inner": "locking"}])
def test_sgd_variants_learn(small, kw):
    h = MF.sgd(small, 2, gamma=0.02, epochs=3, w=2, **kw)[2]
    assert [x["visits"] for x in h] == [320] * 3 and h[2]["rmse"] < h[0]["rmse"]


def test_als_general_rank_equals_closed_form_and_recovers(spark, small):
    for reg in ("weighted", "plain"):
        fast = MF.half_step(small, MF.start(small, 2, "i"), "u", "i", 2, 0.1, reg)
        y = {r.id: np.array(r.f) for r in MF.start(small, 2, "i").collect()}
        for r in fast.collect():
            own = small.where(F.col("u") == r.id).collect()
            g = sum(np.outer(y[x.i], y[x.i]) for x in own) + 0.1 * (len(own) if reg == "weighted" else 1) * np.eye(2)
            assert np.allclose(r.f, np.linalg.solve(g, sum(y[x.i] * x.r for x in own)))
    rng = np.random.default_rng(1)
    a, b = rng.normal(size=(30, 3)), rng.normal(size=(25, 3))
    planted = spark.createDataFrame([(u, i, float(a[u] @ b[i])) for u in range(30) for i in range(25) if (u * 7 + i * 3) % 4], "u long, i long, r double")
    h = MF.als(planted, 3, 1e-6, 12)[2]
    assert h[-1] < 1e-2 and all(x >= y - 1e-6 for x, y in zip(h, h[1:], strict=False))


def test_als_singular_raises(spark):
    r = spark.createDataFrame([(1, 1, 1.0)], "u long, i long, r double")
    with pytest.raises(Exception, match="(?i)singular|positive|LinAlg"):
        MF.als(r, 3, 0.0, 1)


def test_recommend(spark, small):
    x, y, _ = MF.als(small, 2, iters=1)
    got = [(r.i, r.score) for r in MF.recommend(x, y, 3).where("u = 3").orderBy("rank").collect()]
    xf = np.array(x.where("id = 3").first().f)
    want = sorted(((r.id, float(xf @ np.array(r.f))) for r in y.collect()), key=lambda t: (-t[1], t[0]))[:3]
    assert [i for i, _ in got] == [i for i, _ in want]


@pytest.mark.parametrize("simultaneous", [True, False])
def test_locking_in_turns_equals_one_by_one(simultaneous):
    """Ratings that share no row and no column are applied together, and the factors are those of the serial order."""
    rng = np.random.default_rng(4)
    a, b, v = rng.integers(0, 300, 6000), rng.integers(0, 200, 6000), rng.random(6000)
    p, q = rng.random((300, 2)), rng.random((200, 2))
    x, y = p.copy(), q.copy()
    for i, j, r in zip(a.tolist(), b.tolist(), v.tolist(), strict=True):
        old = x[i].copy()
        e = r - old @ y[j]
        x[i] = old + 0.05 * (e * y[j] - 0.1 * old)
        y[j] = y[j] + 0.05 * (e * (old if simultaneous else x[i]) - 0.2 * y[j])
    MF.pass_over(p, q, a, b, v, 0.05, 0.1, 0.2, "locking", simultaneous)
    assert np.allclose(p, x, atol=1e-12) and np.allclose(q, y, atol=1e-12)
    turns = list(MF._turns(a, b))
    assert len(turns) < 600 and sum(map(len, turns)) == 6000 and all(len(set(a[t])) == len(set(b[t])) == len(t) for t in turns)
    assert not list(MF._turns(a[:0], b[:0]))


def test_wide_chunks_are_summed_in_slices():
    rng = np.random.default_rng(5)
    a, b, v = rng.integers(0, 30, 1000), rng.integers(0, 20, 1000), rng.random(1000)
    p, q = rng.random((30, 3)), rng.random((20, 3))
    x, y = p.copy(), q.copy()
    MF.pass_over(p, q, a, b, v, 0.001, 0.1, 0.2, "async", chunk=450)
    MF.pass_over(x, y, a, b, v, 0.001, 0.1, 0.2, "async", chunk=450, slice_=64)
    assert np.allclose(p, x, atol=1e-12) and np.allclose(q, y, atol=1e-12)


@pytest.mark.parametrize("dim", [1, 2, 7])
def test_best_items_without_all_scores(dim, monkeypatch):
    """The n best of all pairs, ties to the lower number, equal rows included, from a small part of the scores."""
    rng = np.random.default_rng(dim)
    a, b = rng.normal(1, 0.3, (900, dim)), rng.normal(1, 0.3, (3000, dim))
    b[::7] = b[3]
    a[5] = 0
    s = sum(a[:, d][:, None] * b[:, d][None] for d in range(dim))
    want = np.argsort(-s, axis=1, kind="stable")[:, :3]
    seen, partition = [], np.partition
    monkeypatch.setattr(np, "partition", lambda s, k, axis: seen.append(s.size) or partition(s, k, axis))
    top, score = MF.best_items(a, b, 3, leaf=16)
    assert (top == want).all() and (score == np.take_along_axis(s, want, 1)).all()
    assert dim > 2 or sum(seen) < s.size / 4
    assert MF.best_items(a[:2], b[:2], 3)[0].shape == (2, 2)


def test_fixture_ratings(spark, sf):
    r = ratings(spark, sf)
    assert (r.count(), r.where("test").count(), r.select("u").distinct().count()) == (5382, 555, 150)
    assert abs(r.agg(F.avg("r")).first()[0] - 2.542373) < 1e-6


def test_linear_algebra(spark, pts):
    x = np.array([r.x for r in pts.orderBy("id").collect()])
    s0 = np.linalg.svd(x, compute_uv=False)
    for method in ("gram", "randomised", "power"):
        _, s, v = linalg.svd(pts, 3, method, rounds=60)
        assert np.allclose(s, s0[:3], rtol={"gram": 1e-9, "power": 2e-2, "randomised": 6e-2}[method]) and np.allclose(v.T @ v, np.eye(3), atol=1e-8)
    mean, _, w = linalg.pca(pts, 64)
    assert np.allclose(mean, x.mean(0)) and abs(w.sum() - 1.000313) < 1e-6
    for method in ("tsqr", "cholesky"):
        q, r = linalg.qr(pts, method)
        q = np.array([z.q for z in q.orderBy("id").collect()])
        assert np.allclose(q.T @ q, np.eye(64), atol=1e-8) and np.allclose(q @ r, x) and (np.diag(r) > 0).all()
    a = x.T @ x + np.eye(64)
    e = spark.createDataFrame([(i, j, float(a[i, j])) for i in range(40) for j in range(40)], "i int, j int, v double")
    low = np.zeros((40, 40))
    for r in linalg.cholesky(e, 40, tile=16).collect():
        low[r.i, r.j] = r.v
    assert np.allclose(low @ low.T, a[:40, :40])
    q, r = linalg.gram_schmidt(x[:20, :5])
    assert np.allclose(q @ r, x[:20, :5]) and np.allclose(q.T @ q, np.eye(5))
    d = spark.createDataFrame([(float(i % 17), float(i % 5), 3 + 2.0 * (i % 17) - (i % 5)) for i in range(200)], "a double, b double, y double")
    for solver, kw in (("normal", {}), ("cd", {"iters": 500}), ("gd", {"rate": 0.01, "iters": 4000}), ):
        assert np.allclose(linalg.linreg(d, ["a", "b"], "y", solver, **kw), [3, 2, -1], atol=0.05)
    assert abs(linalg.linreg(d, ["a", "b"], "y", "sgd", rate=0.01, iters=30)[1] - 2) < 0.2


def test_layout_copies_and_batches():
    import pyarrow as pa

    col = pa.array([[float(i), 1.0] for i in range(10_000)])
    assert (K.matrix_of(col) == K.matrix_of(col, "discrete", 999)).all()
    assert K.plan_batches(10**9, 100) == 373 and K.plan_batches(0, 5) == 1


def test_learners(spark):
    rng = np.random.default_rng(2)
    rows = [(i, (rng.normal(size=4) + 3 * np.eye(4)[i % 3]).tolist(), i % 3) for i in range(300)]
    d = spark.createDataFrame(rows, "id long, x array<double>, y int").persist()
    w, h = learners.mlp_fit(d, 6, 1.0, 60)
    assert h[-1] < h[0] and learners.mlp_predict(d, w).join(d.select("id", "y"), "id").where("prediction = y").count() > 255
    a, ha = learners.mlr_fit(d, 3, 0.5, 0.0, 5, w=2)
    b, _ = learners.mlr_fit(d, 3, 0.5, 0.0, 5, sync="allreduce")
    assert np.allclose(a, b) and ha[-1] < ha[0]
    with pytest.raises(ValueError):
        learners.mlr_fit(d, 3, kind="softmax")
    two = d.where("y < 2").withColumn("y", F.when(F.col("y") == 0, -1.0).otherwise(1.0))
    _, hs = learners.svm_fit(two, epochs=30)
    _, hr = learners.svm_fit(d.withColumn("y", F.col("x")[0] * 2), loss="eps", epochs=20, lr=0.05)
    assert hs[-1] < hs[0] and hr[-1] < hr[0]
    flat = d.select("id", "y", *[F.col("x")[k].alias(f"f{k}") for k in range(4)])
    m = learners.rf_fit(flat, ["f0", "f1", "f2", "f3"], trees=3, depth=3, n_bins=8)
    assert learners.rf_predict(flat, m).join(d.select("id", "y"), "id").where("prediction = y").count() > 240
    _, hf = learners.fm_fit(d.withColumn("y", F.col("x")[0] * F.col("x")[1]), 2, 0.02, 30)
    assert hf[-1] < hf[0]
    k = {(r.i, r.j): r.v for r in learners.kernel_matrix(d.where("id < 5"), "poly").collect()}
    assert len(k) == 15 and abs(k[1, 2] - (1 + np.dot(rows[1][1], rows[2][1])) ** 2) < 1e-9


def test_latent(spark, pts):
    bow = spark.createDataFrame([(d, f"w{(d % 2) * 5 + k}", 3) for d in range(12) for k in range(5)], "doc long, word string, n long")
    doc, word = latent.lda_gibbs(bow, 2, sweeps=3, w=2)
    assert doc.agg(F.sum("n")).first()[0] == word.agg(F.sum("n")).first()[0] == 180
    assert abs(latent.lda_vb(bow, 2, 3).agg(F.sum("weight")).first()[0] - 180 - 20 * 0.01) < 1e-6
    sep = pts.where("id < 200").withColumn("x", F.array(F.col("x")[0] + F.when(F.col("id") % 2 == 0, 4.0).otherwise(-4.0), F.col("x")[1]))
    for cov in ("diag", "full"):
        pi, mu, _, h = latent.gmm_em(sep, 2, 5, cov)
        assert abs(pi.sum() - 1) < 1e-9 and all(b >= a - 1e-6 for a, b in zip(h, h[1:], strict=False)) and abs(abs(mu[0, 0] - mu[1, 0]) - 8) < 0.5
    z = {i: v for i, v in enumerate(np.random.default_rng(0).normal(size=(15, 2)))}
    delta = spark.createDataFrame([(i, j, float(np.linalg.norm(z[i] - z[j]))) for i in z for j in z if i < j], "i long, j long, delta double")
    for kw in ({}, {"weighted": True}, {"anneal": 0.5}):
        _, h = latent.mds(delta, 2, 6, **kw)
        assert h[-1] < h[0] and (kw or all(a >= b - 1e-9 for a, b in zip(h, h[1:], strict=False)))
    x = latent.metropolis(spark, lambda v: -0.5 * v * v, 3000, 2, width=2.0).agg(F.avg("x"), F.var_samp("x")).first()
    assert abs(x[0]) < 0.15 and abs(x[1] - 1) < 0.2


def test_scaling_by_block_pairs(spark, pts):
    """Sums over blocks equal the rounds over a table of pairs, and no plan holds a row a pair."""
    p = pts.where("id < 90").select("id", "x")
    rows = {r.id: np.array(r.x) for r in p.collect()}
    delta = spark.createDataFrame([(i, j, float(1 - a @ b)) for i, a in rows.items() for j, b in rows.items() if i < j], "i long, j long, delta double").persist()
    start = latent.mds_start(p.select("id"), 2)
    for w in (None, lambda i, j: 1 + (i + j) % 3):
        sums = latent.mds_sums(p, start, 2, w, block=20, cells=70).persist()
        pairs = delta if w is None else delta.withColumn("w", (1 + (F.col("i") + F.col("j")) % 3).cast("double"))
        want = {r.id: r.z for r in (latent.mds_step if w is None else latent.weighted_step)(pairs, start, 2).collect()}
        got = {r.id: r.z for r in latent.mds_moved(sums, start, 2, w is not None).collect()}
        assert got.keys() == want.keys() and all(np.allclose(got[k], want[k], atol=1e-9) for k in want)
        assert abs(sums.agg(F.sum("s")).first()[0] - latent.stress(pairs, start)) < 1e-8 * 90**2
    assert np.allclose(latent.mds_points(p, 2, 2, anneal=0.2)[1], latent.mds(delta, 2, 2, anneal=0.2)[1])
    k = {(r.i, r.j): r.v for r in learners._pair_blocks(p, lambda s, a, b: s, 20, 70).collect()}
    assert len(k) == 90 * 91 // 2 and all(abs(v - rows[i] @ rows[j]) < 1e-9 for (i, j), v in k.items())


def test_kernel_blocks_are_read_in_place(spark, pts):
    """Pairs of blocks are a product of two scans: the plan moves no copy of a point, and blocks hold all ids in ascending ranges."""
    p = pts.select("id", "x")
    k = learners._pair_blocks(p, lambda s, a, b: s, 70, 5000)
    plan = k._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "Exchange" not in plan
    n = p.count()
    got = k.agg(F.count(F.lit(1)), F.count_distinct("i", "j"), F.count_if(F.col("i") > F.col("j"))).first()
    assert tuple(got) == (n * (n + 1) // 2, n * (n + 1) // 2, 0)
    blocks = [r.ids for r in learners._packed_points(p, 70).orderBy("p").collect()]
    assert max(map(len, blocks)) <= 70 and sum(blocks, []) == sorted(r.id for r in p.collect())
    assert learners.kernel_matrix(p.where("id < 0")).count() == 0


def test_graph_fixtures(spark, sf):
    e = nearest_graph(spark, sf).persist()
    assert e.count() == 1547
    assert [G.exact_count(e, t) for t in ("p3", "p4", "star4", "triangle")] == [8528, 46431, 14172, 124]
    c = copurchase(spark, sf)
    assert (c.count(), G.exact_count(c, "triangle")) == (2324, 3258)
    est, se = G.colour_count(e, G.TEMPLATES["p3"], 8)
    assert abs(est - 8528) < 5 * max(se, 1)
    assert [G.automorphisms(G.TEMPLATES[t]) for t in ("p4", "star4", "tree5")] == [2, 6, 2]
    loops = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (2, 3)], "src long, dst long")
    assert G.exact_count(loops, "p3") == 1
    assert G.force_layout(loops, 2).count() == 3


def test_mining(spark):
    b = spark.createDataFrame([(k, i) for k, s in enumerate(["abc", "abd", "ab", "c", "abc"]) for i in s], "basket long, item string")
    rules = {(tuple(r.lhs), r.rhs): (r.support, r.confidence, r.lift) for r in mining.assoc_rules(b, 2, 0.0, 3).collect()}
    assert rules[("a",), "b"] == (0.8, 1.0, 1.25) and rules[("a", "b"), "c"][1] == 0.5 and len(rules) == 9
    d = spark.createDataFrame([(float(i % 10), float(i % 7)) for i in range(100)] + [(500.0, 3.0)], "x double, y double")
    for method in ("z", "iqr", "mad"):
        assert [r.x for r in mining.outliers_uv(d, "x", method).collect()] == [500.0]
    assert mining.outliers_mv(d, ["x", "y"], 50.0).count() == 1


def test_loop_and_formats(spark, tmp_path):
    df = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(20)], "id long, x array<double>")
    for mode in ("cache", "disk"):
        s = loop.iterate(df, 0.0, lambda d, m, t: ((m + d.count()), 1.0 / (t + 1)), 5, 0.06, materialise=mode, keys=["id"])
        assert s.model == 100.0 and len(s.history) == 5
    assert loop.summation_form(df, a=F.col("id")).first().a == 190
    for fmt in ("parquet", "orc", "json", "text"):
        formats.write_points(df, f"{tmp_path}/{fmt}", fmt)
        assert sorted((r.id, tuple(r.x)) for r in formats.read_points(spark, f"{tmp_path}/{fmt}", fmt).collect()) == [(i, (float(i), 1.0)) for i in range(20)]
    for k in (1, 2):
        formats.save_model(df.where(F.col("id") < 5 * k), f"{tmp_path}/model", k)
    formats.save_model(df.where("id < 3"), f"{tmp_path}/model", 1)
    assert formats.load_model(spark, f"{tmp_path}/model").count() == 10 and formats.load_model(spark, f"{tmp_path}/model", 1).count() == 3
    (tmp_path / "e.txt").write_text("# head\n1 2\n2 1\n3 3\n2 5\n")
    assert formats.read_edges(spark, f"{tmp_path}/e.txt").count() == 2
    (tmp_path / "r.csv").write_text("1,2,0.5\n")
    assert formats.read_coo(spark, f"{tmp_path}/r.csv").first().r == 0.5
    assert formats.generated_points(spark, 50, 3).agg(F.min(F.size("x"))).first()[0] == 3


def test_streams_match_batch_and_drop_late_rows(spark, sf, tmp_path):
    e = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    got = S.replay(S.running_outliers(S.source(spark, f"{sf}/events.parquet"))).select("event_id")
    assert sorted(r.event_id for r in got.collect()) == sorted(r.event_id for r in S.running_outliers_batch(e).collect())
    cut = e.agg(F.max("ts")).first()[0]
    e.coalesce(1).write.parquet(f"{tmp_path}/in")
    late = e.limit(5).withColumn("event_id", F.col("event_id") + 10**6).withColumn("ts", F.lit("1990-01-01").cast("timestamp"))
    stream = S.source(spark, f"{tmp_path}/in").withWatermark("ts", "2 hours")
    base = S.tumbling(stream)
    import time

    time.sleep(1.1)
    e.orderBy(F.desc("ts")).limit(1).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")  # the watermark is known from here on
    time.sleep(1.1)
    late.coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    out = S.replay(base)
    assert out.where("start < '1991-01-01'").count() == 0 and cut is not None and out.count() > 0


def test_baselines_reach_similar_objectives(pts, small):
    _, c = stock.stock_kmeans(pts, 10, 5)
    assert abs(c / COSTS[-1] - 1) < 0.05
    _, e = stock.stock_als(small, 2, 0.05, 3)
    assert abs(e - MF.als(small, 2, 0.05, 3)[2][-1]) < 0.35
    assert np.allclose(stock.disk_kmeans(pts, 10, 2), COSTS[:2], atol=1e-6)


def test_stock_classifiers_after_observed_metrics(spark):
    """A session that has observed metrics still applies the stock models, two classes among them."""
    from pyspark.sql import Observation

    seen = Observation()
    spark.range(5).observe(seen, F.sum("id").alias("s")).collect()
    assert seen.get == {"s": 10}
    rows = [(i, [float(i % 2), float(i % 7), 1.0], i % 2) for i in range(60)]
    p = spark.createDataFrame(rows, "id long, x array<double>, y int")
    for kind in ("rf", "mlp", "svm", "mlr"):
        assert stock.stock_classifier(p, kind) > 0.9


def test_entry_works_without_optional_parts(tmp_path):
    """The entry module imports, and lists the engine's queries, where the optional subpackage is absent."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "iterlearn", tmp_path / "iterlearn", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'kmeans_3' in q and 'pipeline' not in q and set(e.oracle_sql()) <= set(q), q"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)
