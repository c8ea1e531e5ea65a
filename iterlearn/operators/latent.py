"""Latent-variable models: topic models by Gibbs sweeps, Gaussian mixtures by EM, scaling by majorisation, chains."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernels import matrix_of
from ..plans.loop import cut

# topics --------------------------------------------------------------------------------------------


def lda_start(bow: DataFrame, topics: int, seed: int = 0) -> DataFrame:
    """``(doc, word, t, z)``: one row per token with a hashed first topic."""
    tokens = bow.select("doc", "word", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))).alias("t"))
    return tokens.withColumn("z", F.pmod(F.xxhash64("doc", "word", "t", F.lit(seed)), F.lit(topics)).cast("int"))


def lda_counts(tokens: DataFrame) -> DataFrame:
    """``(word, z, n)``: the word-topic model."""
    return tokens.groupBy("word", "z").agg(F.count(F.lit(1)).alias("n"))


def lda_gibbs(bow: DataFrame, topics: int, alpha: float = 0.1, beta: float = 0.01, sweeps: int = 1, seed: int = 0, w: int = 4) -> tuple[DataFrame, DataFrame]:
    """``(document-topic counts, word-topic counts)`` after some sweeps of collapsed Gibbs sampling.

    Tokens stay with their document stripe; word blocks visit the stripes (w substeps a sweep), so a
    word's counts are in one place at a time; topic totals are summed once a substep (allreduce).
    Draws are hashed, so a sweep does not depend on scheduling.
    """
    tokens = lda_start(bow, topics, seed).withColumns({"rb": F.pmod(F.xxhash64("doc"), F.lit(w)).cast("int"), "cb": F.pmod(F.xxhash64("word"), F.lit(w)).cast("int")})
    tokens = cut(tokens.repartition(w, "rb"), "tokens")
    v = tokens.select("word").distinct().count()

    for sweep in range(sweeps):
        for s in range(w):
            words = lda_counts(tokens).withColumn("cb", F.pmod(F.xxhash64("word"), F.lit(w)).cast("int"))
            total = np.zeros(topics)
            for r in tokens.groupBy("z").agg(F.count(F.lit(1)).alias("n")).collect():
                total[r.z] = r.n
            held, turn, salt = tokens.sparkSession.sparkContext.broadcast(total), s, sweep * 2654435761 + seed

            def work(key, mine, model):
                import pandas as pd
                import pyarrow as pa

                t, m = mine.to_pandas(), model.to_pandas()
                if t.empty:
                    return mine
                # Hash draws need no state: order tokens by (doc, word, t)
                t = t.sort_values(["doc", "word", "t"], kind="stable").reset_index(drop=True)
                docs, di = np.unique(t["doc"], return_inverse=True)
                nd = np.zeros((len(docs), topics))
                np.add.at(nd, (di, t["z"].to_numpy()), 1)
                active = (t["cb"].to_numpy() == (key[0].as_py() - turn) % w).nonzero()[0]
                vocab = pd.Index(m["word"].unique())
                nw = np.zeros((len(vocab), topics))
                np.add.at(nw, (vocab.get_indexer(m["word"]), m["z"].to_numpy()), m["n"].to_numpy())
                wi = vocab.get_indexer(t["word"].to_numpy()[active])
                nk, z = held.value.copy(), t["z"].to_numpy().copy()
                h = pd.util.hash_pandas_object(t.loc[active, ["doc", "word", "t"]], index=False).to_numpy()
                u = ((h ^ np.uint64(salt)) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(11)) / float(1 << 53)
                for k, i in enumerate(active):
                    d, x, old = di[i], wi[k], z[i]
                    nd[d, old] -= 1
                    nw[x, old] -= 1
                    nk[old] -= 1
                    p = np.cumsum((nd[d] + alpha) * np.maximum(nw[x] + beta, 1e-12) / np.maximum(nk + v * beta, 1e-12))
                    new = min(int(np.searchsorted(p, u[k] * p[-1])), topics - 1)
                    z[i] = new
                    nd[d, new] += 1
                    nw[x, new] += 1
                    nk[new] += 1
                t["z"] = z.astype(np.int32)
                return pa.Table.from_pandas(t[mine.column_names], schema=mine.schema, preserve_index=False)

            block = F.pmod(F.col("cb") + s, F.lit(w)).cast("int").alias("rb")
            visit = words.select("word", "z", "n", block)
            tokens = cut(tokens.groupBy("rb").cogroup(visit.groupBy("rb")).applyInArrow(work, tokens.schema), "tokens")
    return tokens.groupBy("doc", "z").agg(F.count(F.lit(1)).alias("n")), lda_counts(tokens)


def lda_vb(bow: DataFrame, topics: int, iters: int = 5, alpha: float = 0.1, eta: float = 0.01, seed: int = 0) -> DataFrame:
    """``(word, z, weight)`` by variational steps: documents are independent given the topic table, which is
    joined by word (never broadcast), and expected counts are summed per word.

    Per iteration a responsibility in proportion to document weight x topic weight, renewed once.
    """
    base = bow.select("doc", "word", F.col("n").cast("double").alias("n"))
    z = F.explode(F.sequence(F.lit(0), F.lit(topics - 1))).alias("z")
    word = bow.select("word").distinct().select("word", z).withColumn("weight", 1 + F.pmod(F.xxhash64("word", "z", F.lit(seed)), F.lit(1000)) / 1000.0)
    doc = bow.select("doc").distinct().select("doc", z).withColumn("theta", F.lit(1.0))
    for _ in range(iters):
        norm = word.groupBy("z").agg(F.sum("weight").alias("total"))
        phi = word.join(F.broadcast(norm), "z").select("word", "z", (F.col("weight") / F.col("total")).alias("phi"))
        j = base.join(phi, "word").join(doc, ["doc", "z"]).withColumn("q", F.col("phi") * F.col("theta"))
        total = j.groupBy("doc", "word").agg(F.sum("q").alias("s"))
        j = cut(j.join(total, ["doc", "word"]).select("doc", "word", "z", (F.col("n") * F.col("q") / F.col("s")).alias("c")), "vb")
        doc = j.groupBy("doc", "z").agg((F.sum("c") + alpha).alias("theta"))
        word = j.groupBy("word", "z").agg((F.sum("c") + eta).alias("weight"))
    return word


# Gaussian mixtures ---------------------------------------------------------------------------------


def gmm_em(points: DataFrame, k: int, iters: int = 5, cov: str = "diag", floor: float = 1e-6, mu: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[float]]:
    """``(weights, means, variances or covariances, log-likelihood per round)``: responsibilities and weighted
    moments in one pass; k x n numbers (k x n^2 for full covariances) leave each task."""
    from .kmeans import seed
    from .learners import summed

    mu = seed(points, k) if mu is None else mu
    d = mu.shape[1]
    pi, var = np.full(k, 1 / k), np.ones((k, d)) if cov == "diag" else np.tile(np.eye(d), (k, 1, 1))
    history, n = [], points.count()
    size = k + k * d + (k * d if cov == "diag" else k * d * d) + 1

    def moments(model, x):
        pi, mu, var = model
        if cov == "diag":
            q = (((x[:, None] - mu[None]) ** 2) / var[None]).sum(2) + np.log(var).sum(1)[None]
        else:
            q = np.stack([np.einsum("ij,ij->i", x - m, np.linalg.solve(s, (x - m).T).T) + np.linalg.slogdet(s)[1] for m, s in zip(mu, var, strict=True)], 1)
        log = np.log(pi)[None] - 0.5 * (q + d * np.log(2 * np.pi))
        top = log.max(1, keepdims=True)
        p = np.exp(log - top)
        ll = (top[:, 0] + np.log(p.sum(1))).sum()
        r = p / p.sum(1, keepdims=True)
        second = r.T @ (x**2) if cov == "diag" else np.einsum("nk,ni,nj->kij", r, x, x)
        return np.concatenate([r.sum(0), (r.T @ x).ravel(), second.ravel(), [ll]])

    for _ in range(iters):
        s = summed(points, ["x"], moments, (pi, mu, var), size)
        history.append(float(s[-1]))
        nk = np.maximum(s[:k], 1e-12)
        pi, mu = nk / n, s[k : k + k * d].reshape(k, d) / nk[:, None]
        second = s[k + k * d : -1]
        if cov == "diag":
            var = np.maximum(second.reshape(k, d) / nk[:, None] - mu**2, floor)
        else:
            var = second.reshape(k, d, d) / nk[:, None, None] - np.einsum("ki,kj->kij", mu, mu) + floor * np.eye(d)
    return pi, mu, var, history


# multi-dimensional scaling -------------------------------------------------------------------------


def mds_start(ids: DataFrame, dim: int) -> DataFrame:
    from ..functions.vector import seeded

    return ids.select("id", F.array(*[seeded("id", F.lit(d), 1.0, 0.0) for d in range(1, dim + 1)]).alias("z"))


def stress(delta: DataFrame, place: DataFrame) -> float:
    """Weighted squared misfit over pairs ``(i, j, delta, w)``, i < j."""
    d = _paired(delta, place)
    return float(d.agg(F.sum(F.col("w") * (F.col("delta") - F.col("d")) * (F.col("delta") - F.col("d")))).first()[0])


def _paired(delta: DataFrame, place: DataFrame) -> DataFrame:
    from ..functions.vector import sqdist

    if "w" not in delta.columns:
        delta = delta.withColumn("w", F.lit(1.0))
    j = delta.join(place.select(F.col("id").alias("i"), F.col("z").alias("zi")), "i").join(place.select(F.col("id").alias("j"), F.col("z").alias("zj")), "j")
    return j.withColumn("d", F.sqrt(sqdist("zi", "zj")))


def mds_step(delta: DataFrame, place: DataFrame, dim: int, w: int = 4) -> DataFrame:
    """One majorisation round for unit weights: x_i <- (1/n) sum over j of delta/d (x_i - x_j); stress never rises."""
    both = _paired(delta, place)
    ratio = F.when(F.col("d") > 1e-12, F.col("delta") / F.col("d")).otherwise(F.lit(0.0))
    move = lambda s: F.array(*[ratio * (F.col("zi")[k] - F.col("zj")[k]) * s for k in range(dim)])
    sides = both.select(F.col("i").alias("id"), move(1.0).alias("m")).unionByName(both.select(F.col("j").alias("id"), move(-1.0).alias("m")))
    n = place.count()
    return sides.groupBy("id").agg(F.array(*[F.sum(F.col("m")[k]) / n for k in range(dim)]).alias("z"))


def weighted_step(delta: DataFrame, place: DataFrame, dim: int) -> DataFrame:
    """One round for arbitrary weights, by the diagonal bound of the weight matrix (a damped pull, stress never rises)."""
    both = _paired(delta, place)
    pull = F.col("w") * (1 - F.when(F.col("d") > 1e-12, F.col("delta") / F.col("d")).otherwise(F.lit(0.0)))
    move = lambda s: F.array(*[pull * (F.col("zj")[k] - F.col("zi")[k]) * s for k in range(dim)])
    sides = both.select(F.col("i").alias("id"), "w", move(1.0).alias("m")).unionByName(both.select(F.col("j").alias("id"), "w", move(-1.0).alias("m")))
    g = sides.groupBy("id").agg(F.sum("w").alias("t"), F.array(*[F.sum(F.col("m")[k]) for k in range(dim)]).alias("g"))
    return place.join(g, "id", "left").select("id", F.coalesce(F.zip_with("z", "g", lambda a, b: a + b / (2 * F.col("t"))), "z").alias("z"))


def mds(delta: DataFrame, dim: int = 2, iters: int = 5, weighted: bool = False, anneal: float | None = None) -> tuple[DataFrame, list[float]]:
    """Coordinates and stress per round. ``anneal``: start temperature; dissimilarities are shrunk by it, and it halves each round."""
    ids = delta.select(F.col("i").alias("id")).unionByName(delta.select(F.col("j").alias("id"))).distinct()
    place, history, heat = cut(mds_start(ids, dim), "mds"), [], anneal or 0.0
    for _ in range(iters):
        goal = delta.withColumn("delta", F.greatest(F.lit(0.0), F.col("delta") - heat * float(np.sqrt(2 * dim)))) if heat > 1e-3 else delta
        place = cut(weighted_step(goal, place, dim) if weighted else mds_step(goal, place, dim), "mds")
        history.append(stress(delta, place))
        heat /= 2
    return place, history


def mds_sums(points: DataFrame, place: DataFrame, dim: int, weight=None, heat: float = 0.0, block: int = 4096, cells: int = 1 << 17) -> DataFrame:
    """``(id, t, m, r, s)`` per point of the cosine dissimilarity 1 - x_i x_j, no pair ever a row.

    t is the sum of weights of its pairs, m that of weight times (z_i - z_j) (zero without ``weight``), r the same times delta / d, and s the weighted
    squared misfit of the pairs it is the left side of. ``weight(i, j)`` is symmetric; ``heat`` is taken off the
    dissimilarities of r. A task holds two blocks and strips of ``cells`` pairs and returns one row a point and block pair.
    """
    from .learners import block_pairs, sides

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        left, right = sides(batches)
        if not left.num_rows or not right.num_rows:
            return
        (ia, xa, za), (ib, xb, zb) = ((t["id"].to_numpy(), matrix_of(t["x"]), matrix_of(t["z"])) for t in (left, right))
        width = 2 + 2 * dim
        out = {"a": np.zeros((len(ia), width)), "b": np.zeros((len(ib), width))}
        step = max(1, cells // len(ib))
        for at in range(0, len(ia), step):
            here = slice(at, at + step)
            i, z = ia[here], za[here]
            delta = 1 - xa[here] @ xb.T
            apart = [z[:, k, None] - zb[None, :, k] for k in range(dim)]
            d = sum(x * x for x in apart)
            np.sqrt(d, out=d)
            same = key[0].as_py() == key[1].as_py()
            w = None if weight is None else weight(i[:, None], ib[None]).astype(np.float64)
            if same:
                w = (i[:, None] < ib[None]) * (1.0 if w is None else w)
            miss = delta - d
            out["a"][here, -1] += np.einsum("ij,ij->i", miss, miss) if w is None else np.einsum("ij,ij,ij->i", w, miss, miss)
            out["a"][here, 0] += d.shape[1] if w is None else w.sum(1)
            out["b"][:, 0] += d.shape[0] if w is None else w.sum(0)
            ratio = np.maximum(delta - heat, 0) if heat else delta
            d[d <= 1e-12] = np.inf
            ratio /= d
            if w is not None:
                ratio *= w
            for k, x in enumerate(apart):
                for col, c in ((1 + k, w), (1 + dim + k, ratio)) if weight else ((1 + dim + k, ratio),):
                    out["a"][here, col] += np.einsum("ij,ij->i", c, x)
                    out["b"][:, col] -= np.einsum("ij,ij->j", c, x)
        for ids, sums in ((ia, out["a"]), (ib, out["b"])):
            met = sums[:, 0] > 0
            lists = [pa.array(list(sums[met, lo : lo + dim]), pa.list_(pa.float64())) for lo in (1, 1 + dim)]
            yield pa.RecordBatch.from_arrays([pa.array(ids[met]), pa.array(sums[met, 0]), *lists, pa.array(sums[met, -1])], names=["id", "t", "m", "r", "s"])

    both = points.select("id", "x").join(place.select("id", "z"), "id")
    rows = block_pairs(both, block).groupBy("p", "q").applyInArrow(run, "id long, t double, m array<double>, r array<double>, s double")
    added = lambda c: F.array(*[F.sum(F.col(c)[k]) for k in range(dim)]).alias(c)
    return rows.groupBy("id").agg(F.sum("t").alias("t"), added("m"), added("r"), F.sum("s").alias("s"))


def mds_moved(sums: DataFrame, place: DataFrame, dim: int, weighted: bool = False) -> DataFrame:
    """Places after one round from :func:`mds_sums`: as :func:`mds_step`, or as :func:`weighted_step`."""
    if not weighted:
        n = place.count()
        return sums.select("id", F.transform("r", lambda v: v / n).alias("z"))
    pull = F.zip_with("m", "r", lambda m, r: (r - m) / (2 * F.col("t")))
    return place.join(sums, "id", "left").select("id", F.coalesce(F.zip_with("z", pull, lambda a, b: a + b), "z").alias("z"))


def mds_points(points: DataFrame, dim: int = 2, iters: int = 5, anneal: float | None = None) -> tuple[DataFrame, list[float]]:
    """As :func:`mds` over the cosine dissimilarities of points, which are computed anew in every round and never written."""
    place, history, heat = cut(mds_start(points.select("id"), dim), "mds"), [], anneal or 0.0
    for t in range(iters + 1):
        sums = mds_sums(points, place, dim, heat=heat * float(np.sqrt(2 * dim)) if heat > 1e-3 else 0.0)
        sums = cut(sums, "mds")
        if t:
            history.append(float(sums.agg(F.sum("s")).first()[0]))
        if t < iters:
            place = cut(mds_moved(sums, place, dim), "mds")
        heat /= 2
    return place, history


# Markov chains -------------------------------------------------------------------------------------


def metropolis(spark, logp, n: int, chains: int = 4, seed: int = 0, width: float = 1.0, burn: int = 200) -> DataFrame:
    """``(chain, step, x)``: random-walk Metropolis-Hastings, one chain per group, seeded by its number."""

    def run(t):
        import pyarrow as pa

        c = t["chain"][0].as_py()
        rng, x, out = np.random.default_rng((seed, c)), 0.0, np.empty(n)
        for k in range(-burn, n):
            y = x + width * rng.standard_normal()
            if np.log(rng.random()) < logp(y) - logp(x):
                x = y
            if k >= 0:
                out[k] = x
        return pa.table({"chain": pa.array(np.full(n, c), pa.int32()), "step": pa.array(np.arange(n), pa.int32()), "x": out})

    base = spark.range(chains).select(F.col("id").cast("int").alias("chain"))
    return base.groupBy("chain").applyInArrow(run, "chain int, step int, x double")


def metropolis_means(data: DataFrame, key: str, value: str, n: int, seed: int = 0, burn: int = 200) -> DataFrame:
    """``(key, n, mean, se, step, x)``: one chain per group of ``data``, drawn from the posterior of the group's mean.

    The density needs a group's count, mean and deviation only, which are summed over all rows; a chain starts three standard
    errors off. Groups of fewer than two values or without spread have no chain.
    """
    v = F.col(value)
    stats = data.groupBy(F.col(key).cast("string").alias("key")).agg(F.count(v).alias("n"), F.avg(v).alias("mean"), (F.stddev_samp(v) / F.sqrt(F.count(v))).alias("se")).where("n > 1 and se > 0")

    def run(t):
        import zlib

        k, count, mean, se = (t[c][0].as_py() for c in ("key", "n", "mean", "se"))
        rng, x, out = np.random.default_rng((seed, zlib.crc32(str(k).encode()))), mean - 3 * se, np.empty(n)
        for step in range(-burn, n):
            y = x + 2.4 * se * rng.standard_normal()
            if np.log(rng.random()) < ((x - mean) ** 2 - (y - mean) ** 2) / (2 * se * se):
                x = y
            if step >= 0:
                out[step] = x
        return pa.table({"key": pa.array([k] * n, pa.string()), "n": pa.array(np.full(n, count), pa.int64()), "mean": np.full(n, mean), "se": np.full(n, se), "step": pa.array(np.arange(n), pa.int32()), "x": out})

    return stats.groupBy("key").applyInArrow(run, "key string, n long, mean double, se double, step int, x double")
