"""Dense linear algebra over tables of vectors: moments, SVD, PCA, QR, Cholesky, linear regression."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import matrix_of


def moments(points: DataFrame) -> tuple[int, np.ndarray, np.ndarray]:
    """Count, sum and Gram matrix in one pass: each task sends one packed lower half (a symmetric rank-k update)."""

    def run(batches):
        import pyarrow as pa

        n, s, g = 0, None, None
        for b in batches:
            if b.num_rows:
                x = matrix_of(b.column(0))
                n, s, g = n + len(x), x.sum(0) + (0 if s is None else s), x.T @ x + (0 if g is None else g)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([s.tolist()], pa.list_(pa.float64())), pa.array([g[np.tril_indices(len(s))].tolist()], pa.list_(pa.float64()))], names=["n", "s", "g"])

    parts = points.select("x").mapInArrow(run, "n long, s array<double>, g array<double>")
    # tree: partial matrices meet in sqrt(tasks) places, each at most a few thousand squared
    level = parts.withColumn("level", F.pmod(F.spark_partition_id(), F.lit(16)))
    flat = level.select("level", "n", F.posexplode(F.concat("s", "g")).alias("at", "v"))
    sums = flat.groupBy("at").agg(F.sum("v").alias("v"), F.sum("n").alias("n")).collect()  # n^2 / 2 numbers: the model
    if not sums:
        return 0, np.zeros(0), np.zeros((0, 0))
    v = np.zeros(len(sums))
    for r in sums:
        v[r["at"]] = r.v
    dim = int((np.sqrt(9 + 8 * len(v)) - 3) / 2)
    g = np.zeros((dim, dim))
    g[np.tril_indices(dim)] = v[dim:]
    return int(sums[0].n), v[:dim], g + np.tril(g, -1).T


def signed(v: np.ndarray) -> np.ndarray:
    """Columns with their largest-magnitude entry positive."""
    return v * np.sign(v[np.abs(v).argmax(0), np.arange(v.shape[1])])


def svd(points: DataFrame, r: int, method: str = "gram", rounds: int = 30, seed: int = 3, over: int = 8) -> tuple[DataFrame, np.ndarray, np.ndarray]:
    """``(U as (id, u), singular values, V)``.

    "gram": eigenvectors of the Gram matrix; "power": block power rounds; "randomised": one sketch
    with ``over`` extra columns and two power rounds. The last two never form the Gram matrix.
    """
    if method == "gram":
        _, _, g = moments(points)
        w, v = np.linalg.eigh(g)
        v = signed(v[:, ::-1][:, :r])
        s = np.sqrt(np.maximum(w[::-1][:r], 0))
    else:
        dim = points.select(F.size("x")).first()[0]
        width = min(dim, r if method == "power" else r + over)
        v = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, width)))[0]
        for _ in range(rounds if method == "power" else 3):
            v = np.linalg.qr(_gram_times(points, v))[0]
        w, z = np.linalg.eigh(v.T @ _gram_times(points, v))
        v = signed((v @ z)[:, ::-1][:, :r])
        s = np.sqrt(np.maximum(w[::-1][:r], 0))
    return project(points, v / np.where(s > 0, s, 1), "u"), s, v


def _gram_times(points: DataFrame, v: np.ndarray) -> np.ndarray:
    """X'X v, summed over tasks."""
    held = points.sparkSession.sparkContext.broadcast(v)

    def run(batches):
        import pyarrow as pa

        out = np.zeros(held.value.shape)
        for b in batches:
            if b.num_rows:
                x = matrix_of(b.column(0))
                out += x.T @ (x @ held.value)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(out.size), pa.int32()), pa.array(out.ravel())], names=["at", "v"])

    rows = points.select("x").mapInArrow(run, "at int, v double").groupBy("at").agg(F.sum("v").alias("v")).collect()
    out = np.zeros(v.size)
    for r in rows:
        out[r["at"]] = r.v
    return out.reshape(v.shape)


def project(points: DataFrame, v: np.ndarray, name: str = "z", mean: np.ndarray | None = None) -> DataFrame:
    """``(id, (x - mean) V)`` batch by batch."""
    held = points.sparkSession.sparkContext.broadcast((v, np.zeros(len(v)) if mean is None else mean))

    def run(batches):
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                z = (matrix_of(b.column(1)) - held.value[1]) @ held.value[0]
                yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(z.tolist(), pa.list_(pa.float64()))], names=["id", name])

    return points.select("id", "x").mapInArrow(run, f"id long, {name} array<double>")


def covariance(points: DataFrame, scale: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Mean and sample covariance (or correlation)."""
    n, s, g = moments(points)
    mean = s / n
    c = (g - n * np.outer(mean, mean)) / (n - 1)
    if scale:
        d = np.sqrt(np.diag(c))
        c = c / np.outer(d, d)
    return mean, c


def pca(points: DataFrame, r: int, scale: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Mean, components (columns) and explained variances."""
    mean, c = covariance(points, scale)
    w, v = np.linalg.eigh(c)
    return mean, signed(v[:, ::-1][:, :r]), w[::-1][:r]


def qr(points: DataFrame, method: str = "tsqr") -> tuple[DataFrame, np.ndarray]:
    """``(Q as (id, q), R)`` of a tall matrix; R has a positive diagonal.

    "tsqr": QR per task, then of the stacked R factors; "cholesky": R from the Gram matrix.
    """
    if method == "cholesky":
        _, _, g = moments(points)
        r = np.linalg.cholesky(g).T
    elif method == "tsqr":

        def run(batches):
            import pyarrow as pa

            r = None
            for b in batches:
                if b.num_rows:
                    x = matrix_of(b.column(0))
                    r = np.linalg.qr(x if r is None else np.vstack([r, x]), mode="r")
            if r is not None:
                yield pa.RecordBatch.from_arrays([pa.array(r.tolist(), pa.list_(pa.float64()))], names=["r"])

        tops = points.select("x").mapInArrow(run, "r array<double>")

        def merge(t):
            import pyarrow as pa

            return pa.table({"r": pa.array(np.linalg.qr(np.array(t["r"].to_pylist()), mode="r").tolist(), pa.list_(pa.float64()))})

        level = tops.withColumn("g", F.pmod(F.spark_partition_id(), F.lit(16))).groupBy("g").applyInArrow(merge, "r array<double>")
        r = np.linalg.qr(np.array([x.r for x in level.collect()]), mode="r")  # at most 16 small factors
        r = r * np.sign(np.diag(r))[:, None]
    else:
        raise ValueError(method)
    return project(points, np.linalg.inv(r), "q"), r


def gram_schmidt(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Modified Gram-Schmidt for driver-sized matrices."""
    q, r = v.astype(float).copy(), np.zeros((v.shape[1], v.shape[1]))
    for j in range(v.shape[1]):
        r[j, j] = np.sqrt(q[:, j] @ q[:, j])
        q[:, j] /= r[j, j]
        for k in range(j + 1, v.shape[1]):
            r[j, k] = q[:, j] @ q[:, k]
            q[:, k] -= r[j, k] * q[:, j]
    return q, r


def cholesky(entries: DataFrame, n: int, tile: int = 512) -> DataFrame:
    """Lower factor of a symmetric positive definite matrix given as ``(i, j, v)``.

    Up to one tile the matrix is factored on the driver; larger ones right-looking by tiles: the
    diagonal tile on the driver, the panel below it and the trailing update as joins of tiles.
    """
    spark = entries.sparkSession
    if n <= tile:
        a = np.zeros((n, n))
        for r in entries.where("i >= j").collect():  # bounded by the tile
            a[r.i, r.j] = a[r.j, r.i] = r.v
        low = np.linalg.cholesky(a)
        i, j = np.tril_indices(n)
        return spark.createDataFrame(list(zip(i.tolist(), j.tolist(), low[i, j].tolist(), strict=True)), "i int, j int, v double")
    t = -(-n // tile)
    cell = lambda c: (F.col(c) / tile).cast("int")
    rest = entries.where("i >= j").select("i", "j", "v", cell("i").alias("bi"), cell("j").alias("bj"))

    from ..plans.loop import cut

    done = None
    for k in range(t):
        a = _dense(rest.where((F.col("bi") == k) & (F.col("bj") == k)).collect(), min(tile, n - k * tile), min(tile, n - k * tile), k * tile, k * tile)
        low = np.linalg.cholesky(a + np.tril(a, -1).T)
        held = spark.sparkContext.broadcast(low)
        i, j = np.tril_indices(len(low))
        head = spark.createDataFrame(list(zip((i + k * tile).tolist(), (j + k * tile).tolist(), low[i, j].tolist(), strict=True)), "i int, j int, v double")

        panel = cut(rest.where((F.col("bj") == k) & (F.col("bi") > k)).groupBy("bi").applyInArrow(_panel(held, k, tile), "i int, j int, v double, bi int"), "panel")
        done = head if done is None else done.unionByName(head)
        done = cut(done.unionByName(panel.select("i", "j", "v")), "factor")
        b = panel.select(F.col("i").alias("j"), F.col("j").alias("k"), F.col("v").alias("w"))
        update = panel.select("i", F.col("j").alias("k"), "v").join(b, "k").where("i >= j").groupBy("i", "j").agg((-F.sum(F.col("v") * F.col("w"))).alias("v"))
        rest = rest.where(F.col("bj") > k).select("i", "j", "v").unionByName(update).groupBy("i", "j").agg(F.sum("v").alias("v"))
        rest = cut(rest.select("i", "j", "v", cell("i").alias("bi"), cell("j").alias("bj")), "rest")
    return done


def _dense(rows, height: int, width: int, r0: int, c0: int) -> np.ndarray:
    m = np.zeros((height, width))
    for r in rows:
        m[r["i"] - r0, r["j"] - c0] = r["v"]
    return m


def _panel(held, k: int, tile: int):
    """Solver of one tile below the diagonal tile k."""

    def solve(tab):
        import pyarrow as pa

        bi = tab["bi"][0].as_py()
        m = _dense(tab.select(["i", "j", "v"]).to_pylist(), tile, len(held.value), bi * tile, k * tile)
        x = np.linalg.solve(held.value, m.T).T
        p, q = np.nonzero(x)
        return pa.table({"i": pa.array(p + bi * tile, pa.int32()), "j": pa.array(q + k * tile, pa.int32()), "v": x[p, q], "bi": pa.array(np.full(len(p), bi), pa.int32())})

    return solve


def linreg(data: DataFrame, features: list[str], target: str, solver: str = "normal", lam: float = 0.0, rate: float = 0.1, iters: int = 50, tol: float = 0.0) -> np.ndarray:
    """Weights, intercept first. "normal": one pass of sums and a solve; "gd": full gradients;
    "cd": coordinate descent on the same sums; "sgd": one averaged pass per task, averaged over tasks."""
    x = F.array(F.lit(1.0), *[F.col(c).cast("double") for c in features])
    pts = data.select(F.concat(x, F.array(F.col(target).cast("double"))).alias("x"))
    if solver == "sgd":
        return _sgd(pts, len(features) + 1, lam, rate, iters)
    n, _, g = moments(pts)
    a, b = g[:-1, :-1] / n, g[:-1, -1] / n
    ridge = lam * np.eye(len(b))
    ridge[0, 0] = 0
    if solver == "normal":
        return np.linalg.solve(a + ridge, b)
    w = np.zeros(len(b))
    for _ in range(iters):
        old = w.copy()
        if solver == "gd":
            w = w - rate * ((a + ridge) @ w - b)
        elif solver == "cd":
            for j in range(len(w)):
                w[j] = (b[j] - a[j] @ w + a[j, j] * w[j]) / (a[j, j] + ridge[j, j])
        else:
            raise ValueError(solver)
        if np.abs(w - old).max() <= tol:
            break
    return w


def _sgd(pts: DataFrame, dim: int, lam: float, rate: float, epochs: int) -> np.ndarray:
    w = np.zeros(dim)
    for e in range(epochs):
        held = pts.sparkSession.sparkContext.broadcast(w)

        def run(batches, e=e, held=held):
            import pyarrow as pa

            v, n = held.value.copy(), 0
            for b in batches:
                if b.num_rows:
                    m = matrix_of(b.column(0))
                    for at in range(0, len(m), 64):
                        x, y = m[at : at + 64, :-1], m[at : at + 64, -1]
                        v -= rate / (1 + e) * (x.T @ (x @ v - y) / len(x) + lam * v)
                    n += len(m)
            yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([(v * n).tolist()], pa.list_(pa.float64()))], names=["n", "v"])

        row = pts.mapInArrow(run, "n long, v array<double>").agg(F.sum("n").alias("n"), *[F.sum(F.col("v")[d]).alias(f"v{d}") for d in range(dim)]).first()
        w = np.array([row[f"v{d}"] for d in range(dim)]) / max(row.n, 1)
    return w
