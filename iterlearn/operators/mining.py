"""Outliers and association rules."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def outliers_uv(data: DataFrame, col: str, method: str = "z", by: list[str] | None = None, cut: float | None = None) -> DataFrame:
    """Rows outside the group's range. "z": mean and sample deviation (cut 3); "iqr": quartiles (1.5);
    "mad": median and scaled median deviation (3.5). Group statistics are one row a group, broadcast under a size check."""
    from ..plans.collectives import bcast

    by = by or []
    key = by or ["_all"]
    df = data if by else data.withColumn("_all", F.lit(1))
    if method == "z":
        s = df.groupBy(*key).agg(F.avg(col).alias("c"), F.stddev_samp(col).alias("s"))
        test = F.abs(F.col(col) - F.col("c")) > (cut or 3.0) * F.col("s")
    elif method == "iqr":
        s = df.groupBy(*key).agg(F.percentile(col, F.array(F.lit(0.25), F.lit(0.75))).alias("q")).select(*key, F.col("q")[0].alias("c"), F.col("q")[1].alias("s"))
        width = (cut or 1.5) * (F.col("s") - F.col("c"))
        test = (F.col(col) < F.col("c") - width) | (F.col(col) > F.col("s") + width)
    elif method == "mad":
        med = df.groupBy(*key).agg(F.median(col).alias("c"))
        dev = df.join(bcast(med), key).groupBy(*key).agg(F.first("c").alias("c"), F.median(F.abs(F.col(col) - F.col("c"))).alias("s"))
        s, test = dev, F.abs(F.col(col) - F.col("c")) > (cut or 3.5) * 1.4826 * F.col("s")
    else:
        raise ValueError(method)
    return df.join(bcast(s), key).where(test).select(*data.columns)


def outliers_mv(data: DataFrame, cols: list[str], cut: float) -> DataFrame:
    """Rows with their squared Mahalanobis distance, where it is above ``cut``: moments in one pass, then a filter in the JVM."""
    stats = data.agg(*[F.avg(c).alias(f"m_{c}") for c in cols], *[F.covar_samp(a, b).alias(f"c_{a}_{b}") for i, a in enumerate(cols) for b in cols[: i + 1]]).first()
    n = len(cols)
    c = np.zeros((n, n))
    for i, a in enumerate(cols):
        for j, b in enumerate(cols[: i + 1]):
            c[i, j] = c[j, i] = stats[f"c_{a}_{b}"]
    inv = np.linalg.inv(c)
    z = [F.col(x) - stats[f"m_{x}"] for x in cols]
    d2 = sum((z[i] * z[j] * float(inv[i, j]) for i in range(n) for j in range(n)), F.lit(0.0))
    return data.withColumn("d2", d2).where(F.col("d2") > cut)


def itemsets(baskets: DataFrame, minsup: int, max_len: int = 3) -> list[DataFrame]:
    """Frequent item sets by level: ``(items sorted array, n)``. A level joins frequent sets that share all
    but the last item, prunes by subsets, then counts in the baskets."""
    b = baskets.select("basket", "item").distinct()
    level = b.groupBy("item").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= minsup).select(F.array("item").alias("items"), "n")
    out = [level]
    held = b.join(level.select(F.col("items")[0].alias("item")), "item", "left_semi")
    sets = held.select("basket", F.array("item").alias("items"))
    for k in range(2, max_len + 1):
        grown = sets.join(held, "basket").where(F.col("item") > F.element_at("items", -1)).select("basket", F.concat("items", F.array("item")).alias("items"))
        if k > 2:  # every subset one shorter must be frequent
            prev = out[-1].select(F.col("items").alias("sub"))
            for drop in range(k - 2):
                sub = F.expr(f"filter(items, (x, i) -> i <> {drop})")
                grown = grown.withColumn("sub", sub).join(prev, "sub", "left_semi").drop("sub")
        level = grown.groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= minsup)
        out.append(level)
        sets = grown.join(level.select("items"), "items", "left_semi").select("basket", "items")
    return out


def assoc_rules(baskets: DataFrame, minsup: int, minconf: float = 0.0, max_len: int = 2) -> DataFrame:
    """``(lhs array, rhs, support, confidence, lift)`` with one item on the right."""
    levels = itemsets(baskets, minsup, max_len)
    total = baskets.select("basket").distinct().count()
    every = levels[0]
    for x in levels[1:]:
        every = every.unionByName(x)
    rules = None
    for x in levels[1:]:
        r = x.select("items", "n", F.explode("items").alias("rhs")).select(F.expr("filter(items, x -> x <> rhs)").alias("lhs"), "rhs", "n")
        rules = r if rules is None else rules.unionByName(r)
    left = every.select(F.col("items").alias("lhs"), F.col("n").alias("nl"))
    right = levels[0].select(F.col("items")[0].alias("rhs"), F.col("n").alias("nr"))
    r = rules.join(left, "lhs").join(right, "rhs")
    out = r.select("lhs", "rhs", (F.col("n") / total).alias("support"), (F.col("n") / F.col("nl")).alias("confidence"), (F.col("n") / F.col("nl") * total / F.col("nr")).alias("lift"))
    return out.where(F.col("confidence") >= minconf)
