"""Table scans with explicit schemas, and the inputs that the algorithms derive from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id long, ts timestamp, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Scan of one table; the schema is read from the file (types of keys and times differ between writers) and checked by name."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    missing = {c.split()[0] for c in SCHEMAS[name].split(", ")} - set(df.columns)
    if missing:
        raise ValueError(f"{name} lacks {sorted(missing)}")
    return df


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Register tables as temporary views for the SQL surface."""
    for n in names:
        load(spark, sf_dir, n).createOrReplaceTempView(n)


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(id, x array<double>, y)``: embeddings in double precision."""
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"), F.col("label").alias("y"))


def points_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(id, d, x)``: one row per coordinate, d from 0."""
    return points(spark, sf_dir).select("id", F.posexplode("x").alias("d", "x"))


def ratings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(u, i, r)``: average quantity / 10 by customer and part, aggregated before it meets another key.

    orders is joined by key (shuffle or broadcast as statistics say); the only wide state is one row a pair.
    """
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    j = li.join(o, li.l_orderkey == o.o_orderkey)
    return j.groupBy(F.col("o_custkey").alias("u"), F.col("l_partkey").alias("i")).agg((F.avg("l_quantity") / 10).alias("r"), (F.min("l_orderkey") % 10 == 0).alias("test"))


def copurchase(spark: SparkSession, sf_dir: str, weight: int = 2) -> DataFrame:
    """``(src, dst)``, src < dst: parts that share at least ``weight`` orders."""
    li = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p")).distinct()
    other = li.select("o", F.col("p").alias("q"))
    return li.join(other, "o").where("p < q").groupBy(F.col("p").alias("src"), F.col("q").alias("dst")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= weight).select("src", "dst")


def bag_of_words(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id") -> DataFrame:
    """``(doc, word, n)`` of a table's texts: lower-case runs of a-z, counted per document."""
    words = F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), 1)
    d = load(spark, sf_dir, table).select(F.col(key).alias("doc"), F.explode(words).alias("word"))
    return d.groupBy("doc", "word").agg(F.count(F.lit(1)).alias("n"))


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(basket, item)``: distinct brands by order; part is joined on its key."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    p = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return li.join(p, li.l_partkey == p.p_partkey).select(F.col("l_orderkey").alias("basket"), F.col("p_brand").alias("item")).distinct()


def nearest_graph(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """``(src, dst)``, src < dst: union of each embedding's k nearest by dot product, ties by id.

    Exact search in blocks: the points travel as Arrow blocks, one product of matrices a block pair.
    """
    from ..operators.kmeans import top_neighbours

    n = top_neighbours(points(spark, sf_dir), k)
    return n.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def numbered(df: DataFrame, order: str) -> DataFrame:
    """Dense numbers from 0 by ``order`` for model-sized tables."""
    return df.withColumn("k", F.row_number().over(Window.orderBy(order)) - 1)
