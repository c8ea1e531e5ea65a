"""Classifiers and other supervised learners in summation form: each round sums gradients or histograms over rows."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.kernels import matrix_of
from ..plans.loop import cut


def summed(data: DataFrame, cols: list[str], fn, model, size: int) -> np.ndarray:
    """Sum of ``fn(model, *column arrays) -> flat array`` over all batches: one row of ``size`` numbers leaves each task.

    ``model`` goes to every worker; it is what the algorithm holds anyway (weights).
    """
    held = data.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        import pyarrow as pa

        out = np.zeros(size)
        for b in batches:
            if b.num_rows:
                out += fn(held.value, *[matrix_of(c) if pa.types.is_list(c.type) else c.to_numpy(zero_copy_only=False) for c in b.columns])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size), pa.int32()), pa.array(out)], names=["at", "v"])

    rows = data.select(*cols).mapInArrow(run, "at int, v double").groupBy("at").agg(F.sum("v").alias("v")).collect()
    out = np.zeros(size)
    for r in rows:
        out[r["at"]] = r.v
    return out


def _softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


# neural network ------------------------------------------------------------------------------------


def mlp_start(dim: int, hidden: int, classes: int) -> list[np.ndarray]:
    """Deterministic start weights (the same integers as in SQL)."""
    f = lambda a, b, s: ((np.arange(a)[:, None] * 7919 + np.arange(b)[None] * 104729 + s) % 1009) / 1009.0 - 0.5
    return [f(dim, hidden, 1), np.zeros(hidden), f(hidden, classes, 2), np.zeros(classes)]


def mlp_forward(w: list[np.ndarray], x: np.ndarray, act: str = "sigmoid") -> tuple[np.ndarray, np.ndarray]:
    z = x @ w[0] + w[1]
    h = 1 / (1 + np.exp(-z)) if act == "sigmoid" else np.maximum(z, 0)
    return h, _softmax(h @ w[2] + w[3])


def mlp_fit(data: DataFrame, hidden: int = 8, lr: float = 0.5, epochs: int = 5, act: str = "sigmoid", classes: int | None = None) -> tuple[list[np.ndarray], list[float]]:
    """One hidden layer, softmax output. Gradients of a round are summed over all rows (allreduce), weights sent back."""
    first = data.agg(F.max("y").alias("c"), F.first(F.size("x")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    c, d, n = classes or first.c + 1, first.d, first.n
    w, history = mlp_start(d, hidden, c), []
    sizes = [v.size for v in w]

    def grad(w, x, y):
        h, p = mlp_forward(w, x, act)
        loss = -np.log(np.maximum(p[np.arange(len(y)), y.astype(int)], 1e-300)).sum()
        p[np.arange(len(y)), y.astype(int)] -= 1
        back = (p @ w[2].T) * (h * (1 - h) if act == "sigmoid" else h > 0)
        return np.concatenate([(x.T @ back).ravel(), back.sum(0), (h.T @ p).ravel(), p.sum(0), [loss]])

    for _ in range(epochs):
        g = summed(data, ["x", "y"], grad, w, sum(sizes) + 1) / n
        history.append(float(g[-1]))
        cuts = np.cumsum([0, *sizes])
        w = [v - lr * g[a:b].reshape(v.shape) for v, a, b in zip(w, cuts, cuts[1:], strict=False)]
    return w, history


def mlp_predict(data: DataFrame, w: list[np.ndarray], act: str = "sigmoid") -> DataFrame:
    """``(id, p, prediction)``."""
    held = data.sparkSession.sparkContext.broadcast(w)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            if b.num_rows:
                _, p = mlp_forward(held.value, matrix_of(b.column(1)), act)
                yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(p.tolist(), pa.list_(pa.float64())), pa.array(p.argmax(1), pa.int32())], names=["id", "p", "prediction"])

    return data.select("id", "x").mapInArrow(run, "id long, p array<double>, prediction int")


# logistic regression -------------------------------------------------------------------------------


def mlr_fit(data: DataFrame, classes: int, lr: float = 1.0, lam: float = 0.0, epochs: int = 3, sync: str = "rotation", w: int = 2, kind: str = "ovr") -> tuple[np.ndarray, list[float]]:
    """Weights (classes x dims). "rotation": class blocks visit the workers in turn, each adding its
    gradient (one-vs-rest, so blocks are independent); then rows of the gradient are regrouped by class,
    and the updated blocks gathered by all. One scan a round: a worker takes the blocks in ring order from
    its own number. "allreduce": all classes at once, one-vs-rest or softmax."""
    row = data.agg(F.first(F.size("x")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    weights, history = np.zeros((classes, row.d)), []

    def grad(model, x, y):
        from pyspark import TaskContext

        out, blocks, loss = np.zeros((classes, x.shape[1])), model[1], 0.0
        for s in range(len(blocks)):
            block = blocks[(TaskContext.get().partitionId() - s) % len(blocks)]
            hot = (y[:, None].astype(int) == np.array(block)[None]).astype(float)
            z = x @ model[0][block].T
            p = _softmax(z) if kind == "softmax" else 1 / (1 + np.exp(-z))
            q = np.clip(p, 1e-12, 1 - 1e-12)
            loss -= (hot * np.log(q)).sum() if kind == "softmax" else (hot * np.log(q) + (1 - hot) * np.log(1 - q)).sum()
            out[block] = (p - hot).T @ x
        return np.concatenate([out.ravel(), [loss]])

    blocks = [list(range(b, classes, w)) for b in range(min(w, classes))] if sync == "rotation" else [list(range(classes))]
    if sync == "rotation" and kind == "softmax":
        raise ValueError("class blocks are independent only one-vs-rest")
    for _ in range(epochs):
        g = summed(data, ["x", "y"], grad, (weights, blocks), classes * row.d + 1)
        weights = weights - lr * (g[:-1].reshape(classes, -1) / row.n + lam * weights)
        history.append(float(g[-1]) / row.n)
    return weights, history


# support vector machine ----------------------------------------------------------------------------


def svm_fit(data: DataFrame, c: float = 1.0, lr: float = 0.1, epochs: int = 3, loss: str = "hinge", eps: float = 0.1) -> tuple[np.ndarray, list[float]]:
    """Weights, intercept last. ``y``: -1/1 for the hinge classifier, a number for ε-insensitive regression.
    Each round gathers the margin violators' sub-gradient."""
    row = data.agg(F.first(F.size("x")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    w, history = np.zeros(row.d + 1), []

    def grad(v, x, y):
        x = np.hstack([x, np.ones((len(x), 1))])
        f = x @ v
        if loss == "hinge":
            bad = y * f < 1
            return np.concatenate([-(y[bad, None] * x[bad]).sum(0), [np.maximum(0, 1 - y * f).sum()]])
        e = f - y
        bad = np.abs(e) > eps
        return np.concatenate([(np.sign(e[bad])[:, None] * x[bad]).sum(0), [np.maximum(0, np.abs(e) - eps).sum()]])

    for _ in range(epochs):
        g = summed(data, ["x", "y"], grad, w, row.d + 2)
        history.append(float(0.5 * w[:-1] @ w[:-1] + c * g[-1] / row.n))
        w = w - lr * (np.append(w[:-1], 0) + c * g[:-1] / row.n)
    return w, history


def svm_gathered(data: DataFrame, workers: int = 2, c: float = 1.0, lr: float = 0.1, epochs: int = 3) -> np.ndarray:
    """Weights of every worker (intercept last) when margin violators are what is exchanged: each round all workers
    gather the violators of all (they are few once the margin stands) and step on them; the weights stay equal."""
    from ..plans import collectives as C

    row = data.agg(F.first(F.size("x")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    w = np.zeros((workers, row.d + 1))
    for _ in range(epochs):
        held = data.sparkSession.sparkContext.broadcast(w)

        def violators(batches, held=held):
            import pyarrow as pa

            for b in batches:
                if b.num_rows:
                    f = matrix_of(b.column(0)) @ held.value[0][:-1] + held.value[0][-1]
                    yield b.filter(pa.array(b.column(1).to_numpy() * f < 1))

        def steps(batches):
            import pyarrow as pa

            out = np.zeros((workers, row.d + 1))
            for b in batches:
                if b.num_rows:
                    x, k = matrix_of(b.column(0)), b.column(2).to_numpy()
                    np.add.at(out, k, np.hstack([x, np.ones((len(x), 1))]) * b.column(1).to_numpy()[:, None])
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(out.size), pa.int32()), pa.array(out.ravel())], names=["at", "v"])

        found = data.select("x", F.col("y").cast("double").alias("y")).mapInArrow(violators, "x array<double>, y double")
        sums = C.allgather(found, workers).select("x", "y", "worker").mapInArrow(steps, "at int, v double").groupBy("at").agg(F.sum("v").alias("v")).collect()  # the model
        g = np.zeros(w.size)
        for r in sums:
            g[r["at"]] = r.v
        w = w - lr * (np.hstack([w[:, :-1], np.zeros((workers, 1))]) - c * g.reshape(w.shape) / row.n)
    return w


# random forest -------------------------------------------------------------------------------------


def histogram(data: DataFrame, features: list[str], bins: dict[str, tuple[float, float]], n_bins: int, trees: int = 1, seed: int = 0, assign: DataFrame | None = None) -> DataFrame:
    """``(tree, node, feature, bin, y, w)``: class weights per histogram cell, combined before the shuffle.

    A tree's bootstrap weight of a row is a Poisson(1) draw from a hash; a single tree weighs 1.
    """
    lo_hi = F.array(*[F.struct(F.lit(f).alias("feature"), F.least(F.lit(n_bins - 1), F.greatest(F.lit(0), F.floor((F.col(f) - bins[f][0]) / (bins[f][1] - bins[f][0]) * n_bins))).cast("int").alias("bin")) for f in features])
    rows = data if assign is None else data.join(assign, "id")
    if assign is None:
        rows = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree"), F.lit(1).alias("node"))
    weight = F.lit(1) if trees == 1 else poisson("id", "tree", seed)
    cells = rows.select("tree", "node", "y", weight.alias("w"), F.explode(lo_hi).alias("c")).where("w > 0")
    return cells.groupBy("tree", "node", "c.feature", "c.bin", "y").agg(F.sum("w").cast("long").alias("w"))


def poisson(key: str, tree: str, seed: int):
    """Poisson(1) weight by inversion of a hashed uniform."""
    u = F.pmod(F.xxhash64(key, tree, F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    out, total, p = F.lit(7), 0.0, np.exp(-1)
    steps = []
    for k in range(7):
        total += p
        steps.append((total, k))
        p /= k + 1
    for t, k in reversed(steps):
        out = F.when(u < t, k).otherwise(out)
    return out


def best_splits(cells: DataFrame) -> DataFrame:
    """Best Gini split per (tree, node): ``(tree, node, feature, bin, gain)``; rows with bin <= the cut go left."""
    node = Window.partitionBy("tree", "node", "feature", "y").orderBy("bin")
    grid = cells.select("tree", "node", "feature", "bin").distinct().join(cells.select("tree", "node", "feature", "y").distinct(), ["tree", "node", "feature"])
    full = grid.join(cells, ["tree", "node", "feature", "bin", "y"], "left").withColumn("w", F.coalesce("w", F.lit(0)))
    left = F.sum("w").over(node)
    total = F.sum("w").over(Window.partitionBy("tree", "node", "feature", "y"))
    sides = full.select("tree", "node", "feature", "bin", left.cast("double").alias("l"), (total - left).cast("double").alias("r"))
    g = sides.groupBy("tree", "node", "feature", "bin").agg(F.sum("l").alias("nl"), F.sum("r").alias("nr"), F.sum(F.col("l") * F.col("l")).alias("l2"), F.sum(F.col("r") * F.col("r")).alias("r2"), F.sum((F.col("l") + F.col("r")) * (F.col("l") + F.col("r"))).alias("t2"))
    n = F.col("nl") + F.col("nr")
    gain = (F.col("l2") / F.col("nl") + F.col("r2") / F.col("nr") - F.col("t2") / n) / n
    scored = g.where("nl > 0 and nr > 0").withColumn("gain", gain)
    best = F.row_number().over(Window.partitionBy("tree", "node").orderBy(F.desc("gain"), "feature", "bin"))
    return scored.withColumn("k", best).where("k = 1").select("tree", "node", "feature", "bin", "gain")


def rf_fit(data: DataFrame, features: list[str], trees: int = 5, depth: int = 3, n_bins: int = 16, seed: int = 0) -> dict:
    """Forest as splits and leaf votes: per level one histogram aggregation over all trees and nodes.

    The model (splits) is at most trees x 2^depth rows and stays on the driver; rows carry only node numbers.
    """
    stats = data.agg(*[F.min(f).alias(f"lo_{f}") for f in features], *[F.max(f).alias(f"hi_{f}") for f in features]).first()
    bins = {f: (float(stats[f"lo_{f}"]), float(stats[f"hi_{f}"]) + 1e-9) for f in features}
    model = {"features": features, "bins": bins, "n_bins": n_bins, "trees": trees, "splits": {}, "votes": {}}
    for _ in range(depth):
        at = nodes_of(data, model)
        cells = histogram(data, features, bins, n_bins, trees, seed, at)
        new = {(r.tree, r.node): (r.feature, r.bin) for r in best_splits(cells).where("gain > 1e-9").collect() if (r.tree, r.node) not in model["splits"]}
        if not new:
            break
        model["splits"] |= new
    weight = F.lit(1) if trees == 1 else poisson("id", "tree", seed)
    votes = data.join(nodes_of(data, model), "id").select("tree", "node", "y", weight.alias("w")).groupBy("tree", "node", "y").agg(F.sum("w").alias("w")).collect()
    for r in votes:
        model["votes"].setdefault((r.tree, r.node), {})[r.y] = r.w
    return model


def nodes_of(data: DataFrame, model: dict) -> DataFrame:
    """``(id, tree, node)``: leaf of each row in each tree (heap numbers), by batches of feature columns."""
    held = data.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        import pyarrow as pa

        m = held.value
        for b in batches:
            if not b.num_rows:
                continue
            x = {f: np.clip(np.floor((b.column(k + 1).to_numpy(zero_copy_only=False) - m["bins"][f][0]) / (m["bins"][f][1] - m["bins"][f][0]) * m["n_bins"]), 0, m["n_bins"] - 1) for k, f in enumerate(m["features"])}
            for t in range(m["trees"]):
                node = np.ones(b.num_rows, int)
                for (tree, k), (f, cut) in sorted(m["splits"].items()):
                    if tree == t:
                        here = node == k
                        node[here] = 2 * k + (x[f][here] > cut)
                yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(np.full(len(node), t), pa.int32()), pa.array(node, pa.int32())], names=["id", "tree", "node"])

    return data.select("id", *[F.col(f).cast("double").alias(f) for f in model["features"]]).mapInArrow(run, "id long, tree int, node int")


def rf_predict(data: DataFrame, model: dict) -> DataFrame:
    """``(id, prediction)``: the class with most votes, ties to the lower class."""
    votes = data.sparkSession.createDataFrame([(t, n, y, float(w) / sum(v.values())) for (t, n), v in model["votes"].items() for y, w in v.items() if sum(v.values())], "tree int, node int, y int, w double")
    s = nodes_of(data, model).join(F.broadcast(votes), ["tree", "node"]).groupBy("id", "y").agg(F.sum("w").alias("w"))
    return s.groupBy("id").agg(F.max_by("y", F.struct("w", -F.col("y"))).alias("prediction"))


# factorisation machine, kernels --------------------------------------------------------------------


def fm_fit(data: DataFrame, rank: int = 2, lr: float = 0.1, epochs: int = 2) -> tuple[np.ndarray, list[float]]:
    """Weights (bias, linear, pairwise factors) of a factorisation machine with squared loss, full gradients."""
    row = data.agg(F.first(F.size("x")).alias("d"), F.count(F.lit(1)).alias("n")).first()
    d = row.d
    v0 = ((np.arange(d)[:, None] * 7919 + np.arange(1, rank + 1)[None] * 104729) % 1009) / 1009.0 * 0.1
    w, history = np.concatenate([[0.0], np.zeros(d), v0.ravel()]), []

    def grad(w, x, y):
        v = w[1 + d :].reshape(d, rank)
        s = x @ v
        f = w[0] + x @ w[1 : 1 + d] + 0.5 * (s**2 - (x**2) @ (v**2)).sum(1)
        e = f - y
        gv = x.T @ (e[:, None] * s) - v * ((x**2).T @ e)[:, None]
        return np.concatenate([[e.sum()], x.T @ e, gv.ravel(), [(e**2).sum()]])

    for _ in range(epochs):
        g = summed(data, ["x", "y"], grad, w, len(w) + 1) / row.n
        history.append(float(g[-1]))
        w = w - lr * g[:-1]
    return w, history


def kernel_matrix(points: DataFrame, kind: str = "rbf", gamma: float = 1.0, degree: int = 2) -> DataFrame:
    """``(i, j, v)`` for i <= j, by blocks of points: one matrix product per strip of a block pair."""
    return _pair_blocks(points, lambda s, a, b: np.exp(-gamma * np.maximum(a[:, None] + b[None] - 2 * s, 0)) if kind == "rbf" else (1 + s) ** degree if kind == "poly" else s)


def block_pairs(points: DataFrame, block: int = 8192) -> DataFrame:
    """Points with all their columns, once for every pair ``(p, q)``, p <= q, of blocks and every ``side`` of it that they are on.

    A point is copied as often as there are blocks, so what moves falls with the size of a block.
    """
    n = points.count()
    parts = max(1, -(-n // block), min(8, -(-n // max(1, block // 4))))  # smaller blocks where there would be few pairs
    t = points.withColumn("b", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int"))
    left = t.select(*points.columns, F.col("b").alias("p"), F.explode(F.sequence("b", F.lit(parts - 1))).alias("q"), F.lit(0).alias("side"))
    right = t.select(*points.columns, F.explode(F.sequence(F.lit(0), F.col("b"))).alias("p"), F.col("b").alias("q"), F.lit(1).alias("side"))
    return left.unionByName(right)


def sides(batches) -> tuple:
    """Both sides of a block pair: Arrow tables of the left and the right points."""
    t = pa.Table.from_batches(list(batches))
    side = t["side"].to_numpy()
    return tuple(t.take(np.flatnonzero(side == k)) for k in (0, 1))


def _packed_points(points: DataFrame, block: int) -> DataFrame:
    """``(p, ids, x)``, written once: points in ascending ranges of ids, up to ``block`` of them a row, coordinates in a row; a lower ``p`` has lower ids."""
    n = points.count()
    parts = max(1, -(-4 * n // (3 * block)), min(8, -(-n // max(1, block // 4))))  # ranges are not quite equal; smaller ones where there would be few pairs

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for b in chain(batches, [None]):
            if b is not None:
                held.append(b)
                n += b.num_rows
            while n and (b is None or n >= block):
                t = pa.Table.from_batches(held)
                here, t = t.slice(0, block), t.slice(block)
                x = matrix_of(here["x"])
                yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array([0, v.size], pa.int32()), pa.array(v.ravel(), k)) for v, k in ((here["id"].to_numpy(), pa.int64()), (x, pa.float64()))], names=["ids", "x"])
                held, n = t.to_batches(), t.num_rows

    rows = points.select("id", "x").repartitionByRange(parts, "id").sortWithinPartitions("id").mapInArrow(pack, "ids array<long>, x array<double>")
    return cut(rows.select(F.monotonically_increasing_id().alias("p"), "ids", "x"), "points")


def _pair_blocks(points: DataFrame, entry, block: int = 8192, cells: int = 1 << 21) -> DataFrame:
    """Entries of all block pairs; a task holds some pairs of blocks and one strip of ``cells`` entries.

    Blocks are written once and pairs are read in place (a product of the two scans), so what is on disk is the points, not a
    copy of them for every other block. In a strip ``i`` comes in runs and ``j`` ascends, which files of entries pack well.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            for k in range(t.num_rows):
                ia, a, ib, b = (t[c][k].values.to_numpy() for c in ("ia", "a", "ib", "b"))
                a, b = a.reshape(len(ia), -1), b.reshape(len(ib), -1)
                sa, sb = (np.einsum("ij,ij->i", x, x) for x in (a, b))
                step = max(1, cells // len(ib))
                for at in range(0, len(ia), step):
                    here = slice(at, at + step)
                    v = entry(a[here] @ b.T, sa[here], sb).ravel()
                    i, j = np.repeat(ia[here], len(ib)), np.tile(ib, len(ia[here]))
                    if t["p"][k] == t["q"][k]:
                        keep = i <= j
                        i, j, v = i[keep], j[keep], v[keep]
                    yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j), pa.array(v)], names=["i", "j", "v"])

    rows = _packed_points(points, block)
    left = rows.select("p", F.col("ids").alias("ia"), F.col("x").alias("a"))
    right = rows.select(F.col("p").alias("q"), F.col("ids").alias("ib"), F.col("x").alias("b"))
    return left.join(right.hint("shuffle_replicate_nl"), F.col("p") <= F.col("q")).mapInArrow(run, "i long, j long, v double")
