"""Stock estimators and slower ways of running a loop, as comparisons."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _vectors(points: DataFrame) -> DataFrame:
    from pyspark.ml.functions import array_to_vector

    return points.withColumn("features", array_to_vector("x"))


def stock_kmeans(points: DataFrame, k: int, iters: int = 10, seed: int = 1):
    """MLlib K-means: ``(centres, cost)``."""
    from pyspark.ml.clustering import KMeans

    m = KMeans(k=k, maxIter=iters, seed=seed, tol=0.0).fit(_vectors(points))
    return np.array(m.clusterCenters()), float(m.summary.trainingCost)


def stock_als(r: DataFrame, dim: int, lam: float, iters: int):
    """MLlib ALS: ``(model, train error)``."""
    from pyspark.ml.recommendation import ALS

    data = r.select(F.col("u").cast("int").alias("u"), F.col("i").cast("int").alias("i"), F.col("r").cast("float").alias("r"))
    m = ALS(rank=dim, regParam=lam, maxIter=iters, userCol="u", itemCol="i", ratingCol="r", nonnegative=False, seed=1).fit(data)
    return m, float(m.transform(data).agg(F.sqrt(F.avg((F.col("r") - F.col("prediction")) ** 2))).first()[0])


def stock_lda(bow: DataFrame, topics: int, iters: int = 5):
    """MLlib topic model on hashed words: perplexity bound."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.feature import HashingTF

    docs = bow.groupBy("doc").agg(F.flatten(F.collect_list(F.array_repeat("word", F.col("n").cast("int")))).alias("words"))
    v = HashingTF(inputCol="words", outputCol="features", numFeatures=4096).transform(docs)
    return LDA(k=topics, maxIter=iters, seed=1).fit(v).logPerplexity(v)


def stock_gmm(points: DataFrame, k: int, iters: int = 5) -> float:
    from pyspark.ml.clustering import GaussianMixture

    return float(GaussianMixture(k=k, maxIter=iters, seed=1).fit(_vectors(points)).summary.logLikelihood)


def stock_pca(points: DataFrame, r: int) -> np.ndarray:
    from pyspark.ml.feature import PCA

    return np.array(PCA(k=r, inputCol="features", outputCol="z").fit(_vectors(points)).pc.toArray())


def stock_rules(baskets: DataFrame, minsup: float, minconf: float) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    sets = baskets.groupBy("basket").agg(F.collect_set("item").alias("items"))
    return FPGrowth(itemsCol="items", minSupport=minsup, minConfidence=minconf).fit(sets).associationRules


def stock_classifier(points: DataFrame, kind: str):
    """Training accuracy of MLlib's forest, multilayer perceptron, linear SVM (two classes) or logistic regression."""
    from pyspark.ml import classification as M

    data = _vectors(points).select("features", F.col("y").cast("double").alias("label"))
    dim, classes = points.select(F.size("x")).first()[0], int(points.agg(F.max("y")).first()[0]) + 1
    est = {"rf": lambda: M.RandomForestClassifier(numTrees=5, maxDepth=3, seed=1), "mlp": lambda: M.MultilayerPerceptronClassifier(layers=[dim, 8, classes], maxIter=20, seed=1), "svm": lambda: M.LinearSVC(maxIter=10), "mlr": lambda: M.LogisticRegression(maxIter=10)}[kind]()
    model = est.fit(data)
    # a summary of two classes holds the session, which no task can take once a query has observed metrics
    model._java_obj.setSummary(points.sparkSession._jvm.scala.Option.empty())
    out = model.transform(data)
    return float(out.agg(F.avg((F.col("prediction") == F.col("label")).cast("double"))).first()[0])


def serial_kmeans(x: np.ndarray, mu: np.ndarray, rounds: int) -> list[float]:
    """Brute force on one array: cost at each assignment."""
    out = []
    for _ in range(rounds):
        d = ((x[:, None] - mu[None]) ** 2).sum(2)
        c = d.argmin(1)
        out.append(float(d[np.arange(len(x)), c].sum()))
        mu = np.stack([x[c == k].mean(0) if (c == k).any() else mu[k] for k in range(len(mu))])
    return out


def disk_kmeans(points: DataFrame, k: int, rounds: int) -> list[float]:
    """Classic map/reduce: the points are written and reread every round, nothing is cached."""
    from ..operators.kmeans import seed, step
    from ..plans.loop import iterate

    return iterate(points, seed(points, k), lambda p, m, t: step(p, m, "bcast_reduce"), rounds, tol=-1.0, materialise="disk").history


def wandering_sgd(r: DataFrame, dim: int, epochs: int = 1, w: int = 4, **kw):
    """Column blocks hop between workers in random order instead of along the ring."""
    from ..operators.factorise import sgd

    return sgd(r, dim, epochs=epochs, w=w, routing="random", **kw)
