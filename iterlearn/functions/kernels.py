"""Dense kernels: matrix products, rank updates, distances, solvers; and layout conversion.

Each kernel has a relational form over ``(i, j, v)`` entries, for matrices of any size, and an
array form over Arrow batches for the narrow side of a worker.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def gemm(a: DataFrame, b: DataFrame, c: DataFrame | None = None, alpha: float = 1.0, beta: float = 0.0, ta: bool = False, tb: bool = False) -> DataFrame:
    """alpha op(A) op(B) + beta C over entries ``(i, j, v)``: one join on the inner index, one aggregation."""
    row, inner = ("j", "i") if ta else ("i", "j")
    inner_b, col = ("j", "i") if tb else ("i", "j")
    left = a.select(F.col(row).alias("i"), F.col(inner).alias("k"), F.col("v").alias("p"))
    right = b.select(F.col(inner_b).alias("k"), F.col(col).alias("j"), F.col("v").alias("q"))
    prod = left.join(right, "k").groupBy("i", "j").agg((F.sum(F.col("p") * F.col("q")) * alpha).alias("v"))
    if c is None or not beta:
        return prod
    return prod.unionByName(c.select("i", "j", (F.col("v") * beta).alias("v"))).groupBy("i", "j").agg(F.sum("v").alias("v"))


def syrk(a: DataFrame, c: DataFrame | None = None, alpha: float = 1.0, beta: float = 0.0) -> DataFrame:
    """alpha A A' + beta C, lower half only: half of the product rows of :func:`gemm`."""
    left = a.select("i", F.col("j").alias("k"), F.col("v").alias("p"))
    right = a.select(F.col("i").alias("j"), F.col("j").alias("k"), F.col("v").alias("q"))
    prod = left.join(right, "k").where("i >= j").groupBy("i", "j").agg((F.sum(F.col("p") * F.col("q")) * alpha).alias("v"))
    if c is None or not beta:
        return prod
    return prod.unionByName(c.where("i >= j").select("i", "j", (F.col("v") * beta).alias("v"))).groupBy("i", "j").agg(F.sum("v").alias("v"))


def syr1(x: DataFrame, a: DataFrame, alpha: float = 1.0) -> DataFrame:
    """A + alpha x x' over entries ``(i, v)`` and ``(i, j, v)``, lower half; the vector is small and goes to every worker."""
    y = x.select(F.col("i").alias("j"), F.col("v").alias("w"))
    outer = x.join(F.broadcast(y), F.col("i") >= F.col("j")).select("i", "j", (F.col("v") * F.col("w") * alpha).alias("v"))
    return a.where("i >= j").select("i", "j", "v").unionByName(outer).groupBy("i", "j").agg(F.sum("v").alias("v"))


def sqdist_matrix(x: np.ndarray, mu: np.ndarray) -> np.ndarray:
    """All squared distances through one matrix product."""
    return np.maximum(np.einsum("ij,ij->i", x, x)[:, None] - 2 * (x @ mu.T) + np.einsum("ij,ij->i", mu, mu)[None], 0)


def solve_spd(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Batched A^-1 b by Cholesky; a singular matrix raises."""
    low = np.linalg.cholesky(a)
    y = np.linalg.solve(low, b[..., None])
    return np.linalg.solve(np.swapaxes(low, -1, -2), y)[..., 0]


def matrix_of(column, strategy: str = "bulk", chunk: int = 4096) -> np.ndarray:
    """Rows of an Arrow list column as one matrix: one bulk reshape of the flat buffer, or discrete
    copies of ``chunk`` rows into a preallocated matrix (a smaller peak of extra memory)."""
    n = len(column)
    if not n:
        return np.zeros((0, 0))
    whole = column.combine_chunks() if hasattr(column, "combine_chunks") else column
    if strategy == "bulk":
        return np.asarray(whole.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(n, -1)
    dim = len(whole[0].as_py())
    out = np.empty((n, dim))
    for at in range(0, n, chunk):
        part = whole.slice(at, chunk)
        out[at : at + len(part)] = np.asarray(part.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(len(part), dim)
    return out


def plan_batches(rows: int, dim: int, cap: int = 2 << 30) -> int:
    """Number of batches so that none exceeds the buffer cap."""
    return max(1, math.ceil(rows * dim * 8 / cap))


def long_matrix(points: DataFrame) -> DataFrame:
    """``(i, j, v)`` from ``(id, x)``."""
    return points.select(F.col("id").alias("i"), F.posexplode("x").alias("j", "v"))
