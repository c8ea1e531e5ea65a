"""K-means in Lloyd rounds, with the five ways of synchronising the centroids, and exact neighbours."""

from __future__ import annotations

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import matrix_of, plan_batches, sqdist_matrix
from ..plans import collectives as C
from ..plans.loop import cut, drop

#: Centroids times dimensions up to which the model travels as one array (8 bytes each).
MODEL_CELLS = 16_000_000
#: Bytes of a block of distances; points of a batch are taken in so many parts that none is larger.
DISTANCE_BYTES = 64 << 20


def seed(points: DataFrame, k: int, init: str = "first_k", given: np.ndarray | None = None, seed_no: int = 1) -> np.ndarray:
    """Starting centroids: lowest ids, hash-random rows, given ones, or distance-weighted rows."""
    if init == "given":
        return np.asarray(given, float)
    if init == "first_k":
        return _model(points.select("id", "x").orderBy("id").limit(k))
    if init == "random":
        return _model(points.select("id", "x").orderBy(F.xxhash64("id", F.lit(seed_no)), "id").limit(k))
    if init == "pp":
        mu = seed(points, 1, "random", seed_no=seed_no)
        for t in range(1, k):  # exponential keys: the least of e / d^2 is a draw in proportion to d^2
            d = nearest(points, mu).select("id", "d2", F.pmod(F.xxhash64("id", F.lit(seed_no + t)), F.lit(1 << 30)).alias("h"))
            e = -F.log((F.col("h") + 1) / float((1 << 30) + 1)) / F.greatest("d2", F.lit(1e-300))
            pick = d.orderBy(e, "id").limit(1)
            mu = np.vstack([mu, points.join(F.broadcast(pick.select("id")), "id", "left_semi").first().x])
        return mu
    raise ValueError(init)


def _model(rows: DataFrame) -> np.ndarray:
    """Vectors ``x`` of model-sized rows as one matrix, through Arrow."""
    return matrix_of(rows.select("x").toArrow()["x"])


def closest(x: np.ndarray, mu: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centroid and its squared distance per row, in parts whose distance matrix stays under ``DISTANCE_BYTES``."""
    n = len(x)
    step = -(-n // plan_batches(n, len(mu), DISTANCE_BYTES)) if n else 1
    c, d2 = np.empty(n, np.int64), np.empty(n)
    for at in range(0, n, step):
        d = sqdist_matrix(x[at : at + step], mu)
        best = d.argmin(1)
        c[at : at + step], d2[at : at + step] = best, d[np.arange(len(best)), best]
    return c, d2


def _sums(x, c, d2, n, cost, total) -> None:
    """Add rows of centroid ``c`` to its sums."""
    n += np.bincount(c, minlength=len(n))
    cost += np.bincount(c, d2, len(n))
    order = np.argsort(c, kind="stable")
    edge = np.flatnonzero(np.diff(c[order], prepend=-1))
    total[c[order][edge]] += np.add.reduceat(x[order], edge, axis=0)


def _partials(n, cost, total):
    """Arrow arrays of the centroids that were hit."""
    import pyarrow as pa

    hit = np.flatnonzero(n)
    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(hit) + 1, dtype=np.int32) * total.shape[1]), pa.array(total[hit].ravel()))
    return [pa.array(hit, pa.int32()), pa.array(n[hit]), pa.array(cost[hit]), lists]


def nearest(points: DataFrame, mu: np.ndarray) -> DataFrame:
    """``(id, c, d2)``: nearest centroid by squared distance, ties to the lowest; one matrix product a batch."""
    model = points.sparkSession.sparkContext.broadcast(mu)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                c, d2 = closest(matrix_of(b.column(1)), model.value)
                yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(c, pa.int32()), pa.array(d2)], names=["id", "c", "d2"])

    return points.select("id", "x").mapInArrow(run, "id long, c int, d2 double")


def partial_sums(points: DataFrame, mu: np.ndarray) -> DataFrame:
    """``(c, n, cost, s)`` per task: what leaves a task is at most k rows, however many points it holds."""
    model = points.sparkSession.sparkContext.broadcast(mu)
    k, dim = mu.shape

    def run(batches):
        import pyarrow as pa

        n, cost, total = np.zeros(k, np.int64), np.zeros(k), np.zeros((k, dim))
        for b in batches:
            if b.num_rows:
                x = matrix_of(b.column(0))
                _sums(x, *closest(x, model.value), n, cost, total)
        yield pa.RecordBatch.from_arrays(_partials(n, cost, total), names=["c", "n", "cost", "s"])

    return points.select("x").mapInArrow(run, "c int, n long, cost double, s array<double>")


def _combined(parts: DataFrame, dim: int, extra: list | None = None) -> DataFrame:
    """Sum partial rows of a centroid; coordinates stay apart so that the combine is a plain aggregation."""
    keys = [*(extra or []), "c"]
    return parts.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("cost").alias("cost"), F.array(*[F.sum(F.col("s")[d]) for d in range(dim)]).alias("s"))


def _update(rows, mu: np.ndarray, empty: str) -> np.ndarray:
    out = mu.copy()
    hit = np.zeros(len(mu), bool)
    for r in rows:
        out[r.c] = np.array(r.s) / r.n
        hit[r.c] = True
    return out if empty != "drop" or hit.all() else out[hit]


def step(points: DataFrame, mu: np.ndarray, collective: str = "allreduce", empty: str = "keep", w: int = 4) -> tuple[np.ndarray, float]:
    """One round: ``(new centroids, cost under the old ones)``."""
    k, dim = mu.shape
    if mu.size > MODEL_CELLS:
        raise ValueError("centroids too large for one array: use kmeans_table")
    if collective == "allreduce":
        rows = _combined(partial_sums(points, mu), dim).collect()  # k rows: the model itself
    elif collective == "regroup_allgather":
        shard = _combined(partial_sums(points, mu).repartition(w, "c"), dim)
        rows = C.allgather(shard, w).where("worker = 0").drop("worker").collect()
    elif collective == "bcast_reduce":
        level = partial_sums(points, mu).withColumn("level", F.pmod(F.spark_partition_id(), F.lit(max(1, int(w**0.5)))))
        rows = _combined(_combined(level, dim, ["level"]), dim).coalesce(1).collect()
    elif collective in ("push_pull", "rotation"):
        rows = block_sums(points, table_of(points.sparkSession, mu), collective, w).collect()
    else:
        raise ValueError(collective)
    new, cost = _update(rows, mu, empty), float(sum(r.cost for r in rows))
    if empty == "farthest" and len({r.c for r in rows}) < k:
        gone = [c for c in range(k) if c not in {r.c for r in rows}]
        far = nearest(points, mu).orderBy(F.desc("d2"), "id").limit(len(gone))
        for c, r in zip(gone, points.join(F.broadcast(far.select("id")), "id", "left_semi").orderBy("id").collect(), strict=False):
            new[c] = r.x
    return new, cost


def table_of(spark, mu: np.ndarray) -> DataFrame:
    """``(c, mu)``: the model as a distributed table."""
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(mu)], "c int, mu array<double>")


def block_sums(points: DataFrame, table: DataFrame, collective: str, w: int = 4, rows: int = 100_000) -> DataFrame:
    """Partial sums of a model that is itself a table ``(c, mu)`` and never one array on the driver.

    Blocks of about ``rows`` points meet the model's rows. ``push_pull``: a worker pulls them all.
    ``rotation``: the model lies in w blocks, and worker b meets block (b - s) mod w at its visit s.
    Either way a point keeps its best centroid so far, and what a worker pushes is one row of sums a
    centroid.
    """
    owners = max(w, -(-points.count() // rows))
    mine = points.select("id", "x", F.pmod(F.xxhash64("id"), F.lit(owners)).cast("int").alias("owner"))
    turn = F.pmod(F.col("owner") - F.col("c"), F.lit(w)) if collective == "rotation" else F.lit(0)
    sent = table.select("c", "mu", F.explode(F.sequence(F.lit(0), F.lit(owners - 1))).alias("owner")).withColumn("visit", turn.cast("int"))

    def meet(key, left, right):
        import pyarrow as pa

        names = ["c", "n", "cost", "s"]
        if not left.num_rows or not right.num_rows:
            return pa.table([pa.array([], pa.int32()), pa.array([], pa.int64()), pa.array([], pa.float64()), pa.array([], pa.list_(pa.float64()))], names=names)
        x, mu, ids, visit = matrix_of(left["x"]), matrix_of(right["mu"]), right["c"].to_numpy(), right["visit"].to_numpy()
        best, far = np.full(len(x), np.iinfo(np.int32).max, np.int64), np.full(len(x), np.inf)
        for s in np.unique(visit).tolist():
            here = np.flatnonzero(visit == s)
            here = here[np.argsort(ids[here], kind="stable")]
            c, d2 = closest(x, mu[here])
            c = ids[here][c]
            better = (d2 < far) | ((d2 == far) & (c < best))
            best[better], far[better] = c[better], d2[better]
        kinds, place = np.unique(best, return_inverse=True)
        n, cost, total = np.zeros(len(kinds), np.int64), np.zeros(len(kinds)), np.zeros((len(kinds), x.shape[1]))
        _sums(x, place, far, n, cost, total)
        hit, *rest = _partials(n, cost, total)
        return pa.table([pa.array(kinds, pa.int32()), *rest], names=names)

    parts = mine.groupBy("owner").cogroup(sent.groupBy("owner")).applyInArrow(meet, "c int, n long, cost double, s array<double>")
    return _combined(parts, points.select(F.size("x")).first()[0])


def kmeans_table(points: DataFrame, table: DataFrame, rounds: int, collective: str = "rotation", w: int = 4) -> tuple[DataFrame, list[float]]:
    """Rounds over a model of any size: ``(model as a table (c, mu), cost at each assignment)``."""
    history: list[float] = []
    for t in range(rounds):
        sums = cut(block_sums(points, table, collective, w), "sums")
        history.append(float(sums.agg(F.sum("cost")).first()[0]))
        moved = sums.select("c", F.expr("transform(s, v -> v / n)").alias("new"))
        after = cut(table.join(moved, "c", "left").select("c", F.coalesce("new", "mu").alias("mu")), "centroids")
        drop(sums, *([table] if t else []))
        table = after
    return table, history


def kmeans(points: DataFrame, k: int, init: str = "first_k", max_iter: int = 20, tol: float = 0.0, collective: str = "allreduce", empty: str = "keep", w: int = 4, given: np.ndarray | None = None) -> tuple[np.ndarray, list[float]]:
    """Centroids and the cost at each assignment; stops when the cost moves by at most ``tol``. Points are kept between rounds."""
    own = not points.is_cached
    points = points.persist(StorageLevel.MEMORY_AND_DISK) if own else points
    try:
        mu = seed(points, k, init, given)
        history: list[float] = []
        for _ in range(max_iter):
            mu, cost = step(points, mu, collective, empty, w)
            history.append(cost)
            if len(history) > 1 and history[-2] - cost <= tol:
                break
        return mu, history
    finally:
        if own:
            points.unpersist()


def minibatch(batches: list[DataFrame], mu: np.ndarray, decay: float = 1.0) -> np.ndarray:
    """Online K-means: each batch moves a centroid to the weighted mean of what it has seen."""
    weight = np.zeros(len(mu))
    for b in batches:
        weight, mu = minibatch_step(b, weight, mu, decay)
    return mu


def minibatch_step(batch: DataFrame, weight: np.ndarray, mu: np.ndarray, decay: float = 1.0) -> tuple[np.ndarray, np.ndarray]:
    weight, mu = weight * decay, mu.copy()
    for r in _combined(partial_sums(batch, mu), mu.shape[1]).collect():
        mu[r.c] = (mu[r.c] * weight[r.c] + np.array(r.s)) / (weight[r.c] + r.n)
        weight[r.c] += r.n
    return weight, mu


def top_neighbours(points: DataFrame, k: int, block: int = 4096) -> DataFrame:
    """``(a, b)``: exact k nearest others by dot product, ties by id.

    Blocks of points meet blocks of points: a task multiplies two matrices and keeps k candidates
    a row; candidates of a point are merged by rank. Work is quadratic, memory is two blocks.
    """
    n = points.count()
    parts = max(1, -(-n // block))
    tagged = points.select("id", "x", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int").alias("p"))
    left = tagged.select("id", "x", "p", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("q"), F.lit(0).alias("side"))
    right = tagged.select("id", "x", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("p2"), F.col("p").alias("q"), F.lit(1).alias("side")).withColumnRenamed("p2", "p")

    def run(t):
        import pyarrow as pa

        side, ids, x = t["side"].to_numpy(), t["id"].to_numpy(), matrix_of(t["x"])
        a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        b = b[np.argsort(ids[b], kind="stable")]
        if not len(a) or not len(b):
            return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64()), "s": pa.array([], pa.float64())})
        s = np.einsum("ik,jk->ij", x[a], x[b])  # the plain sum order: equal products tie alike in any block
        s[ids[a][:, None] == ids[b][None]] = -np.inf
        keep = np.argsort(-s, axis=1, kind="stable")[:, : min(k, len(b))]
        rows = np.repeat(np.arange(len(a)), keep.shape[1])
        cols = keep.ravel()
        fine = np.isfinite(s[rows, cols])
        return pa.table({"a": ids[a][rows[fine]], "b": ids[b][cols[fine]], "s": s[rows[fine], cols[fine]]})

    from pyspark.sql import Window

    cand = left.unionByName(right).groupBy("p", "q").applyInArrow(run, "a long, b long, s double")
    rank = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("s"), "b"))
    return cand.withColumn("rank", rank).where(F.col("rank") <= k).select("a", "b", "s", "rank")
