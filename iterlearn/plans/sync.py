"""Comparison of synchronisation models and of execution modes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

#: Synchronisation models of matrix factorisation as parameters of the SGD operator.
SYNC = {"rotation": {"sync": "rotation", "inner": "async"}, "locking": {"sync": "rotation", "inner": "locking"}, "asynchronous": {"sync": "async", "inner": "async"}}


def compare_sync(ratings: DataFrame, dim: int = 2, epochs: int = 2, gamma: float = 0.005, w: int = 2, models: tuple[str, ...] = ("rotation", "locking", "asynchronous", "allreduce"), chunk: int = 256) -> DataFrame:
    """``(sync, epoch, visits, rmse)``: the objective per round under each model (allreduce: summed full gradients)."""
    from ..operators.factorise import gd, sgd

    rows, n = [], ratings.count()
    for m in models:
        if m == "allreduce":
            rows += [(m, t + 1, n, x) for t, x in enumerate(gd(ratings, dim, gamma / 10, rounds=epochs)[2])]
        else:
            rows += [(m, x["epoch"], x["visits"], x["rmse"]) for x in sgd(ratings, dim, gamma=gamma, epochs=epochs, w=w, chunk=chunk, **SYNC[m])[2]]
    return ratings.sparkSession.createDataFrame(rows, "sync string, epoch int, visits long, rmse double")


def in_mode(points: DataFrame, mode: str, w: int = 4) -> DataFrame:
    """Input laid out for a mode: one partition (batch) or w of them (distributed). Streams come from a source."""
    if mode == "batch":
        return points.coalesce(1)
    if mode == "distributed":
        return points.repartition(w, "id")
    raise ValueError(mode)


def kmeans_by_mode(points: DataFrame, k: int, rounds: int = 2, w: int = 4) -> dict[str, list[float]]:
    """Costs per round in batch and distributed mode; they agree up to the order of sums."""
    from ..operators.kmeans import kmeans

    return {m: kmeans(in_mode(points, m, w), k, max_iter=rounds, tol=-1.0)[1] for m in ("batch", "distributed")}


def agree(costs: dict[str, list[float]], tol: float = 1e-8) -> bool:
    first, *rest = costs.values()
    return all(np.allclose(first, r, atol=tol) for r in rest)
