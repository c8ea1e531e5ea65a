"""Uniform shuffle with exact shard sizes through a hypergeometric communication matrix.

The rows lie in source partitions of n_p rows; shard s is to hold m_s rows, the sizes differing by
at most one. A uniform random assignment sends a multivariate-hypergeometric number of rows of
each partition to each shard, so those counts are drawn first (rows of the matrix sum to n_p,
columns to m_s). Each partition then orders its rows at random on its own (no exchange) and cuts
that order at its counts; the rows are exchanged, and each shard orders what it got once more, in
blocks: a row's random block, then its rank there, with block offsets from a small table, so no
task ever holds a shard. Only id, size, checksum and position move; texts do not.

Main path: DataFrame functions only. The matrix has one row per source partition, at most
``max_blocks`` (the input is coalesced to that, without a shuffle); it is drawn on the driver from
partition counts and handed over as a literal.

Edge cases: a null text counts as empty; null ids, repeated rows and ties are ordered by their
position in the source partition; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize


def communication_matrix(sources: list[int], targets: list[int], seed: int) -> list[list[int]]:
    """Exact draw of the counts that each source sends to each target."""
    import numpy as np

    if sum(sources) != sum(targets):
        raise ValueError("sources and targets must hold the same number of rows")
    rng, left, out = np.random.default_rng(seed), np.array(targets, np.int64), []
    for n in sources:
        out.append([])
        rest, want = int(left.sum()), n
        for s, m in enumerate(left.tolist()):  # chain of binary draws, each below the generator's range
            rest -= m
            got = want if not rest else int(_draw(rng, m, rest, want))
            out[-1].append(got)
            left[s] -= got
            want -= got
    return out


def _draw(rng, good: int, bad: int, n: int, limit: int = 10**9, step: int = 10**6) -> int:
    """Hypergeometric draw. Urns beyond the generator's range are drawn ball by ball in steps:
    distinct uniform positions, those below ``good`` counted, the urn reduced - exact at any size."""
    got = 0
    while n:
        if not good or not bad:
            return got + (n if good else 0)
        if max(good, bad) < limit:
            return got + int(rng.hypergeometric(good, bad, n))
        take, taken = min(n, step), set()
        while len(taken) < take:
            taken.update(rng.integers(0, good + bad, take - len(taken)).tolist())
        x = sum(p < good for p in taken)
        got, good, bad, n = got + x, good - x, bad - (take - x), n - take
    return got


def shard_rows(docs: DataFrame, shards: int = 8, id_col: str = "doc_id", text_col: str = "text", seed: int = 11, block_rows: int = 200_000, max_blocks: int = 4096) -> DataFrame:
    """``(doc_id, size, text_crc32, shard, slot)`` for every row."""
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    local = rows.coalesce(max_blocks).withColumn("at", F.monotonically_increasing_id())  # tells repeated rows apart
    local = local.sortWithinPartitions(F.xxhash64("doc_id", "text_crc32", "at", F.lit(seed)), "at").drop("at")
    place = F.monotonically_increasing_id()
    local = local.select("*", place.alias("place")).select("doc_id", "size", "text_crc32", F.shiftright("place", 33).cast("int").alias("source"), F.col("place").bitwiseAND(F.lit((1 << 33) - 1)).alias("rank"))
    local = materialize(local, "sources")
    counts = sorted((r.source, r.n) for r in local.groupBy("source").agg(F.count(F.lit(1)).alias("n")).collect())
    total = sum(n for _, n in counts)
    sizes = [total // shards + (s < total % shards) for s in range(shards)]
    matrix = communication_matrix([n for _, n in counts], sizes, seed)
    cuts = [{"source": p, "cuts": [sum(row[: s + 1]) for s in range(shards)]} for (p, _), row in zip(counts, matrix, strict=True)]
    literal = spark.range(1).select(F.inline(F.from_json(F.lit(json.dumps(cuts)), "array<struct<source:int,cuts:array<long>>>")))
    dealt = local.join(F.broadcast(literal), "source") if max_blocks * shards <= 4_000_000 else local.join(literal, "source")
    shard = F.size(F.filter("cuts", lambda c: c <= F.col("rank"))).cast("int")
    parts = max(1, -(-total // (shards * block_rows)))
    again = F.xxhash64("doc_id", "text_crc32", F.lit(seed + 1), "source", "rank")
    dealt = dealt.select("doc_id", "size", "text_crc32", shard.alias("shard"), again.alias("key"), F.pmod(F.shiftright(again, 20), F.lit(parts)).alias("part"), "source", "rank")
    held = dealt.groupBy("shard", "part").agg(F.count(F.lit(1)).alias("n"))
    offset = held.select("shard", "part", F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
    inner = F.row_number().over(Window.partitionBy("shard", "part").orderBy("key", "source", "rank")) - 1
    ranked = dealt.withColumn("inner", inner).join(offset, ["shard", "part"])
    return ranked.select("doc_id", "size", "text_crc32", "shard", (F.col("offset") + F.col("inner")).alias("slot"))
