"""Readers and writers for points, sparse matrices, edge lists and models."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = " ") -> DataFrame:
    """``(id, x)``. Formats: parquet, orc, json (fields id and x), or text: an id and coordinates a line."""
    if fmt in ("parquet", "orc", "json"):
        return spark.read.format(fmt).schema("id long, x array<double>").load(path)
    cells = F.split(F.trim("value"), sep)
    return spark.read.text(path).where(F.trim("value") != "").select(cells[0].cast("long").alias("id"), F.slice(cells, F.lit(2), F.size(cells) - 1).cast("array<double>").alias("x"))


def write_points(df: DataFrame, path: str, fmt: str = "parquet", sep: str = " ") -> None:
    if fmt in ("parquet", "orc", "json"):
        df.select("id", "x").write.format(fmt).mode("overwrite").save(path)
    else:
        df.select(F.concat_ws(sep, F.col("id").cast("string"), F.concat_ws(sep, F.col("x").cast("array<string>")))).write.mode("overwrite").text(path)


def read_coo(spark: SparkSession, path: str, fmt: str = "csv", sep: str = ",") -> DataFrame:
    """``(u, i, r)`` sparse entries."""
    r = spark.read.schema("u long, i long, r double")
    return r.option("sep", sep).csv(path) if fmt == "csv" else r.format(fmt).load(path)


def read_edges(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """``(src, dst)`` with src < dst from lines of two ids; loops, repeats and lines that start with # go."""
    lines = spark.read.text(path).where(~F.col("value").startswith("#"))
    c = F.split(F.trim("value"), sep)
    e = lines.select(c[0].cast("long").alias("a"), c[1].cast("long").alias("b")).where("a <> b")
    return e.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def save_model(df: DataFrame, path: str, round_no: int) -> None:
    """Write one round of a model; only that round's partition is replaced."""
    df.withColumn("round", F.lit(round_no)).write.partitionBy("round").option("partitionOverwriteMode", "dynamic").mode("overwrite").parquet(path)


def load_model(spark: SparkSession, path: str, round_no: int | None = None) -> DataFrame:
    """One round of a saved model, the last if none is named (partition pruning does the rest)."""
    df = spark.read.parquet(path)
    return df.where(F.col("round") == (round_no if round_no is not None else df.agg(F.max("round")).first()[0]))


def generated_points(spark: SparkSession, n: int, dim: int, seed: int = 1, parts: int | None = None) -> DataFrame:
    """Synthetic points for scale runs: coordinates are hashes of (id, d, seed), so any row can be made anywhere."""
    x = F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: F.pmod(F.xxhash64(F.col("id"), d, F.lit(seed)), F.lit(1_000_003)) / 1_000_003.0 - 0.5)
    return spark.range(0, n, 1, parts or spark.sparkContext.defaultParallelism).select("id", x.alias("x"))
