"""Shared plumbing of the training-data operators: shared-folder tables, package shipping,
Arrow text access and distributed connected components.

Every operator narrows its input to the columns it names first, so extra columns with clashing
names never reach a join. Intermediate tables that are read more than once, or that cut lineage,
are written as Parquet to the folder that ``spark.checkpoint.dir`` names; that folder is shared by
all executors, so a lost executor costs a re-read and not a recomputation.
"""

from __future__ import annotations

import io
import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()
_PACKAGE = Path(__file__).resolve().parents[1]


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in executors, once per application."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    target = Path(tempfile.mkdtemp(prefix="iterlearn-")) / f"{_PACKAGE.name}_{uuid.uuid4().hex[:8]}.zip"
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        for p in sorted(_PACKAGE.rglob("*.py")):
            z.write(p, f"{_PACKAGE.name}/{p.relative_to(_PACKAGE)}")
    target.write_bytes(data.getvalue())
    spark.sparkContext.addPyFile(str(target))
    _SHIPPED.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of the cluster; a temporary one only where the session names none and all run on this machine."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if not named:
        option = sc._jsc.sc().getCheckpointDir()
        if option.isDefined():
            return option.get()
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="iterlearn-shared-")
        sc.setCheckpointDir(named)
        return sc._jsc.sc().getCheckpointDir().get()
    return named


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and return the table read back (lineage ends there)."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._iterlearn_path = path
    return back


def discard(df: DataFrame) -> None:
    """Delete a table written by :func:`materialize` that nothing reads any more."""
    path = getattr(df, "_iterlearn_path", None)
    if path:
        jvm, conf = df.sparkSession._jvm, df.sparkSession.sparkContext._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def training_row(doc_id: Column, modulus: int, held: int) -> Column:
    """True for rows that may be learned from: CRC-32 of the id's decimal text mod ``modulus`` differs from ``held``."""
    return F.crc32(doc_id.cast("string")) % modulus != held


_REMEMBERED: dict[str, object] = {}


def worker(fn, name: str = "", clear=None):
    """Wrap a task function over Arrow batches for reused Python workers.

    At its start what other operators remember there (word caches) is dropped, so caches of several
    stages never add up; at its end unused memory goes back to the system.
    """

    def run(batches):
        import ctypes

        import pyarrow as pa

        for other in [k for k in _REMEMBERED if k != name]:
            _REMEMBERED.pop(other)()
        if clear:
            _REMEMBERED[name] = clear
        try:
            yield from fn(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library: it trims by itself or not at all
                pass

    return run


def text_bytes(column) -> list[bytes]:
    """UTF-8 bytes of an Arrow string column; null becomes empty."""
    import pyarrow as pa

    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return [b or b"" for b in column.cast(kind).to_pylist()]


def blocks(batch, limit: int = 16 << 20, column: int = 1):
    """Slices of an Arrow batch of about ``limit`` bytes of text each (a longer text is alone)."""
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if held and held + n > limit:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < batch.num_rows:
        yield batch.slice(start)


def _stars(e: DataFrame) -> bool:
    """Is every node either a root or tied to exactly one root?"""
    one, none = F.lit(1), F.lit(0)
    ends = e.select(F.col("u").alias("x"), one.alias("down"), none.alias("up")).unionByName(e.select(F.col("v").alias("x"), none.alias("down"), one.alias("up")))
    return ends.groupBy("x").agg(F.sum("down").alias("down"), F.max("up").alias("up")).where("down > 1 or (down > 0 and up > 0)").isEmpty()


def connected_components(edges: DataFrame, a: str, b: str, max_rounds: int = 40) -> DataFrame:
    """Components of an undirected graph as ``(node, root)``, root being the least node.

    Alternating large-star and small-star contractions. Each half is one aggregation (combined
    before the shuffle, so a hub costs one row a task) and one equi-join that AQE can split; the
    edge table is rewritten to the shared folder each round. Nodes without edges are not returned.
    Self-loops and repeated edges are allowed; edges with a null end are ignored.
    """
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where(f"{a} is not null and {b} is not null and u > v").distinct()
    e = materialize(e, "cc")
    for _ in range(max_rounds):
        if _stars(e):
            break
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = materialize(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct(), "cc")
        discard(e)
        e = after
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
