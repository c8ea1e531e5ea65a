"""Queries of the relational operators and functions around the methods: one per operator."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import vector as V
from ..sources.tables import bag_of_words, copurchase, load, points, ratings, views
from .registry import COPURCHASE, POINTS, RATINGS, query

P = f"WITH p AS MATERIALIZED ({POINTS})"


@query(f"SELECT id, CAST(d AS INT) AS d, x FROM ({POINTS})")
def rel_explode(spark, sf_dir):
    return points(spark, sf_dir).select("id", F.posexplode("x").alias("d", "x"))


@query("SELECT vec_id AS id, array_to_string([round(CAST(v AS DOUBLE) * 1000)::BIGINT FOR v IN embedding], ',') AS x FROM embeddings")
def rel_implode(spark, sf_dir):
    long = points(spark, sf_dir).select("id", F.posexplode("x").alias("d", "x"))
    x = F.transform(F.array_sort(F.collect_list(F.struct("d", "x"))), lambda s: F.round(s["x"] * 1000).cast("long").cast("string"))
    return long.groupBy("id").agg(F.array_join(x, ",").alias("x"))


@query("SELECT vec_id AS id, vec_id % 10 = 0 AS test FROM embeddings")
def rel_split(spark, sf_dir):
    return points(spark, sf_dir).select("id", (F.pmod("id", F.lit(10)) == 0).alias("test"))


@query("SELECT l_orderkey, l_partkey, l_suppkey, l_returnflag, CASE WHEN l_quantity < 10 THEN 'low' WHEN l_quantity < 40 THEN 'mid' ELSE 'high' END AS band FROM lineitem WHERE l_discount BETWEEN 0.02 AND 0.07 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT DISTINCT FROM l_tax")
def rel_predicates(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").where(F.col("l_discount").between(0.02, 0.07) & F.col("l_returnflag").isin("A", "R") & F.col("l_linestatus").like("F%") & F.col("l_tax").eqNullSafe(F.col("l_tax")))
    return li.select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag", F.when(F.col("l_quantity") < 10, "low").when(F.col("l_quantity") < 40, "mid").otherwise("high").alias("band"))


_JOIN = "SELECT o_custkey AS u, sum(l_quantity) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def _joined(spark, sf_dir, hint):
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").hint(hint)
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_quantity").join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("u")).agg(F.sum("l_quantity").alias("q"))


@query(_JOIN)
def rel_hash_join(spark, sf_dir):
    return _joined(spark, sf_dir, "shuffle_hash")


@query(_JOIN)
def rel_smj(spark, sf_dir):
    return _joined(spark, sf_dir, "merge")


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def rel_broadcast_join(spark, sf_dir):
    n = load(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    return load(spark, sf_dir, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query(f"{P}, s AS (SELECT id AS c FROM (SELECT DISTINCT id FROM p) ORDER BY id LIMIT 5) SELECT a.id, s.c, round(sum((a.x - b.x) * (a.x - b.x)), 6) AS d2 FROM p a, s JOIN p b ON b.id = s.c WHERE a.d = b.d GROUP BY 1, 2")
def rel_bnlj(spark, sf_dir):
    p = points(spark, sf_dir)
    c = p.orderBy("id").limit(5).select(F.col("id").alias("c"), F.col("x").alias("mu"))
    return p.crossJoin(F.broadcast(c)).select("id", "c", F.round(V.sqdist("x", "mu"), 6).alias("d2"))


@query("SELECT a.s_suppkey AS i, b.s_suppkey AS j FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
def rel_theta(spark, sf_dir):
    s = load(spark, sf_dir, "supplier")
    a, b = s.select(F.col("s_suppkey").alias("i"), F.col("s_nationkey").alias("k")), s.select(F.col("s_suppkey").alias("j"), F.col("s_nationkey").alias("k"))
    return a.join(b, "k").where("i < j").select("i", "j")


@query("SELECT a.s_suppkey AS i, b.s_suppkey AS j FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 25")
def rel_range(spark, sf_dir):
    """Range join: cells as wide as the radius, each row sent to its own and the next cell."""
    s = load(spark, sf_dir, "supplier").select("s_suppkey", "s_acctbal", F.floor(F.col("s_acctbal") / 25).alias("cell"))
    a = s.select(F.col("s_suppkey").alias("i"), F.col("s_acctbal").alias("x"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    b = s.select(F.col("s_suppkey").alias("j"), F.col("s_acctbal").alias("y"), "cell")
    return a.join(b, "cell").where("i < j and abs(x - y) <= 25").select("i", "j")


@query("SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")
def rel_semi(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").where("l_quantity > 45").select("l_partkey")
    return load(spark, sf_dir, "part").join(li, F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def rel_anti(spark, sf_dir):
    o = load(spark, sf_dir, "orders").where("o_orderstatus = 'F'").select("o_custkey")
    return load(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey, coalesce(n, 0) AS n FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey")
def rel_outer(spark, sf_dir):
    n = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count(F.lit(1)).alias("n"))
    return load(spark, sf_dir, "customer").join(n, "c_custkey", "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@query("SELECT p.event_id, v.event_id AS model FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN (SELECT event_id, ts, user_id, row_number() OVER (PARTITION BY user_id, ts ORDER BY event_id DESC) AS k FROM events WHERE event_type = 'view') v ON v.user_id = p.user_id AND v.k = 1 AND v.ts = (SELECT max(ts) FROM events w WHERE w.event_type = 'view' AND w.user_id = p.user_id AND w.ts <= p.ts)")
def rel_asof(spark, sf_dir):
    """Latest view at or before each purchase of the user: one sort per user, no pairs."""
    e = load(spark, sf_dir, "events").where("event_type in ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("model", last).where("event_type = 'purchase'").select("event_id", "model")


@query("SELECT a.event_id AS e0, b.event_id AS e1 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def rel_interval(spark, sf_dir):
    """Interval join by user and hour bucket, so a busy user's rows split by time."""
    e = load(spark, sf_dir, "events")
    hour = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 3600)
    a = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("e0"), F.col("ts").alias("t0"), F.explode(F.array(hour, hour + 1)).alias("h"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("e1"), F.col("ts").alias("t1"), hour.alias("h"))
    return a.join(b, ["user_id", "h"]).where("t1 >= t0 and t1 <= t0 + interval 1 hour").select("e0", "e1")


@query(f"WITH e AS MATERIALIZED ({COPURCHASE}), w AS MATERIALIZED (SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON x.dst = y.src) SELECT a, b, c FROM w SEMI JOIN e ON e.src = w.a AND e.dst = w.c")
def rel_self_chain(spark, sf_dir):
    e = copurchase(spark, sf_dir)
    x, y, z = e.toDF("a", "b"), e.toDF("b", "c"), e.toDF("a", "c")
    return x.join(y, "b").join(z, ["a", "c"], "left_semi").select("a", "b", "c")


@query(f"{P}, s AS (SELECT DISTINCT id AS c FROM p ORDER BY 1 LIMIT 10), q AS (SELECT a.id, s.c, sum((a.x - b.x) * (a.x - b.x)) AS d2 FROM p a, s JOIN p b ON b.id = s.c WHERE a.d = b.d GROUP BY 1, 2) SELECT id, c, CAST(k AS INT) AS k FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d2, c) AS k FROM q) WHERE k <= 3")
def rel_lateral(spark, sf_dir):
    """Three nearest of ten centres per point, kept in the row: no shuffle."""
    p = points(spark, sf_dir)
    c = p.orderBy("id").limit(10).select(F.struct(F.col("id").alias("c"), F.col("x").alias("mu")).alias("s")).agg(F.collect_list("s").alias("cs"))
    best = F.slice(F.array_sort(F.transform("cs", lambda s: F.struct(V.sqdist(F.col("x"), s["mu"]).alias("d2"), s["c"].alias("c")))), 1, 3)
    return p.crossJoin(F.broadcast(c)).select("id", F.posexplode(best).alias("k", "s")).select("id", F.col("s.c").alias("c"), (F.col("k") + 1).alias("k"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q, min(l_partkey) AS lo, max(l_partkey) AS hi FROM lineitem GROUP BY 1, 2")
def rel_agg_hash(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"))


@query("SELECT o_custkey AS u, array_to_string(list_sort(list(o_orderkey)), ',') AS orders FROM orders GROUP BY 1")
def rel_agg_sort(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("u")).agg(F.array_join(F.transform(F.sort_array(F.collect_list("o_orderkey")), lambda x: x.cast("string")), ",").alias("orders"))


@query("SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")
def rel_distinct(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").distinct()


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def rel_count_distinct(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("SELECT l_returnflag, true AS close FROM lineitem GROUP BY 1")
def rel_approx_distinct(spark, sf_dir):
    """The sketch lies within a tenth of the exact count."""
    g = load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.countDistinct("l_partkey").alias("b"))
    return g.select("l_returnflag", (F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("close"))


@query("SELECT l_returnflag, round(avg(l_quantity), 8) AS m, round(var_samp(l_quantity), 6) AS v, round(covar_samp(l_quantity, l_extendedprice), 3) AS c, round(corr(l_quantity, l_extendedprice), 8) AS r FROM lineitem GROUP BY 1")
def rel_moments(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.avg("l_quantity"), 8).alias("m"), F.round(F.var_samp("l_quantity"), 6).alias("v"), F.round(F.covar_samp("l_quantity", "l_extendedprice"), 3).alias("c"), F.round(F.corr("l_quantity", "l_extendedprice"), 8).alias("r"))


@query("SELECT event_type, round(quantile_cont(value, 0.25), 6) AS q1, round(quantile_cont(value, 0.5), 6) AS q2, round(quantile_cont(value, 0.9), 6) AS q9 FROM events GROUP BY 1")
def rel_quantiles(spark, sf_dir):
    q = F.percentile("value", F.array(*map(F.lit, (0.25, 0.5, 0.9))))
    return load(spark, sf_dir, "events").groupBy("event_type").agg(q.alias("q")).select("event_type", *[F.round(F.col("q")[k], 6).alias(n) for k, n in enumerate(("q1", "q2", "q9"))])


def _counted(spark, sf_dir):
    return load(spark, sf_dir, "lineitem")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rel_rollup(spark, sf_dir):
    return _counted(spark, sf_dir).rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def rel_cube(spark, sf_dir):
    return _counted(spark, sf_dir).cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, CAST(l_linenumber AS INT) AS l_linenumber, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linenumber), ())")
def rel_grouping_sets(spark, sf_dir):
    views(spark, sf_dir, "lineitem")
    return spark.sql("SELECT l_returnflag, CAST(l_linenumber AS INT) AS l_linenumber, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linenumber), ())")


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def rel_pivot(spark, sf_dir):
    return _counted(spark, sf_dir).groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0)


@query("SELECT l_suppkey, sum(l_quantity) FILTER (l_returnflag = 'R') AS returned, count(*) FILTER (l_discount > 0.05) AS cheap FROM lineitem GROUP BY 1")
def rel_filtered_agg(spark, sf_dir):
    return _counted(spark, sf_dir).groupBy("l_suppkey").agg(F.sum(F.when(F.col("l_returnflag") == "R", F.col("l_quantity"))).alias("returned"), F.count_if(F.col("l_discount") > 0.05).alias("cheap"))


@query("SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS k FROM orders) WHERE k = 1")
def rel_argmin(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("o_orderkey"))


@query("SELECT o_orderkey, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER v AS INT) AS rk, CAST(dense_rank() OVER v AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderstatus)")
def rel_rank(spark, sf_dir):
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderstatus")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"))


@query("SELECT event_id, round(value - lag(value) OVER w, 6) AS change, lead(event_id) OVER w AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def rel_lag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, sf_dir, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(w), 6).alias("change"), F.lead("event_id").over(w).alias("next"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS running FROM events")
def rel_frame_rows(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@query("SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour FROM (SELECT event_id, event_type, date_trunc('second', ts) AS ts FROM events)")
def rel_frame_range(spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy("s").rangeBetween(-3600, 0)
    return load(spark, sf_dir, "events").withColumn("s", F.unix_seconds(F.date_trunc("second", F.col("ts").cast("timestamp")))).select("event_id", F.count(F.lit(1)).over(w).alias("hour"))


@query("SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders")
def rel_sort(spark, sf_dir):
    """Global order without one big task: range partitions, ranks inside, offsets from partition counts."""
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    parts = o.sparkSession.sparkContext.defaultParallelism
    s = o.repartitionByRange(parts, F.desc("o_totalprice"), "o_orderkey").withColumn("part", F.spark_partition_id()).persist()
    n = {r.part: r.n for r in s.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
    before = {p: sum(v for q, v in n.items() if q < p) for p in n}
    off = F.element_at(F.create_map(*[F.lit(x) for p in sorted(before.items()) for x in p]), F.col("part")) if before else F.lit(0)
    inside = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return s.select("o_orderkey", (inside + off).cast("long").alias("place"))


@query("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def rel_limit(spark, sf_dir):
    return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10).select("o_orderkey")


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20")
def rel_topk(spark, sf_dir):
    return load(spark, sf_dir, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").limit(20).select("c_custkey", "c_acctbal")


@query("SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3")
def rel_topk_group(spark, sf_dir):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(spark, sf_dir, "customer").withColumn("k", F.row_number().over(w)).where("k <= 3").select("c_nationkey", "c_custkey")


@query("SELECT true AS ordered, count(*) AS n FROM lineitem")
def rel_sort_within(spark, sf_dir):
    """Local order inside blocks: every block is sorted after a pass, no global exchange."""
    s = load(spark, sf_dir, "lineitem").select("l_partkey").repartition(4, "l_partkey").sortWithinPartitions("l_partkey")

    def check(batches):
        import pyarrow as pa

        last, fine, n = -1, True, 0
        for b in batches:
            v = b.column(0).to_pylist()
            fine = fine and all(x <= y for x, y in zip([last, *v], v, strict=False))
            last, n = (v[-1] if v else last), n + len(v)
        yield pa.RecordBatch.from_arrays([pa.array([fine]), pa.array([n])], names=["f", "n"])

    return s.mapInArrow(check, "f boolean, n long").agg(F.bool_and("f").alias("ordered"), F.sum("n").alias("n"))


@query("SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 48 UNION ALL SELECT p_partkey FROM part WHERE p_size = 1")
def rel_union(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").where("l_quantity > 48").select(F.col("l_partkey").alias("k")).unionByName(load(spark, sf_dir, "part").where("p_size = 1").select(F.col("p_partkey").alias("k")))


@query("SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT ALL SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")
def rel_intersect(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    return li.where("l_returnflag = 'R'").select(F.col("l_partkey").alias("k")).intersectAll(li.where("l_returnflag = 'A'").select(F.col("l_partkey").alias("k")))


@query("SELECT l_partkey AS k FROM lineitem WHERE l_returnflag = 'R' EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")
def rel_except(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    return li.where("l_returnflag = 'R'").select(F.col("l_partkey").alias("k")).exceptAll(li.where("l_returnflag = 'A'").select(F.col("l_partkey").alias("k")))


@query("SELECT l_orderkey, l_partkey, l_suppkey, round(sqrt(l_quantity), 9) AS a, round(exp(l_discount), 9) AS b, round(log2(l_extendedprice), 9) AS c, round(pow(l_tax, 2), 9) AS d, CAST(sign(l_discount - 0.05) AS INT) AS e, l_orderkey % 7 AS f FROM lineitem")
def fn_math(spark, sf_dir):
    c = F.col
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.round(F.sqrt("l_quantity"), 9).alias("a"), F.round(F.exp("l_discount"), 9).alias("b"), F.round(F.log2("l_extendedprice"), 9).alias("c"), F.round(F.pow("l_tax", F.lit(2)), 9).alias("d"), F.signum(c("l_discount") - 0.05).cast("int").alias("e"), F.pmod("l_orderkey", F.lit(7)).alias("f"))


@query("SELECT p_partkey, p_partkey & 255 AS a, p_partkey | 1024 AS b, xor(p_partkey, 77) AS c, (p_partkey << 3) AS d, (p_partkey >> 2) AS e, CAST(bit_count(p_partkey) AS INT) AS f FROM part")
def fn_bits(spark, sf_dir):
    c = F.col("p_partkey")
    return load(spark, sf_dir, "part").select("p_partkey", c.bitwiseAND(255).alias("a"), c.bitwiseOR(1024).alias("b"), c.bitwiseXOR(77).alias("c"), F.shiftleft(c, 3).alias("d"), F.shiftright(c, 2).alias("e"), F.bit_count(c).alias("f"))


@query("SELECT p_partkey, md5(p_name) AS m, sha256(p_name) AS s, (p_partkey * 2654435761 + 40503) % 65536 AS h FROM part")
def fn_hash(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("s"), ((F.col("p_partkey") * 2654435761 + 40503) % 65536).alias("h"))


@query("SELECT doc_id, len(regexp_extract_all(lower(text), '[a-z]+')) AS words, upper(trim(source)) AS source, CAST(levenshtein(source, lang) AS INT) AS d FROM documents".replace("len(", "CAST(len(", 1).replace("'[a-z]+')) AS words", "'[a-z]+')) AS INT) AS words"))
def fn_string(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", F.size(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), 1)).alias("words"), F.upper(F.trim("source")).alias("source"), F.levenshtein("source", "lang").alias("d"))


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, CAST(datediff('day', TIMESTAMP '1992-01-01', o_orderdate) AS INT) AS d, o_orderdate + INTERVAL 36 HOUR AS t FROM orders")
def fn_date(spark, sf_dir):
    o = F.col("o_orderdate")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.year(o).alias("y"), F.date_trunc("month", o).cast("timestamp").alias("m"), F.datediff(o, F.lit("1992-01-01")).alias("d"), (o + F.expr("interval 36 hours")).alias("t"))


@query("SELECT vec_id AS id, round(list_sum([CAST(v AS DOUBLE) * v FOR v IN embedding]), 6) AS n2, CAST(len([v FOR v IN embedding IF v > 0]) AS INT) AS pos, round(CAST(embedding[3] AS DOUBLE), 6) AS third FROM embeddings".replace("CAST(v AS DOUBLE) * v FOR", "CAST(v AS DOUBLE) * CAST(v AS DOUBLE) FOR"))
def fn_array(spark, sf_dir):
    return points(spark, sf_dir).select("id", F.round(V.total(F.transform("x", lambda v: v * v)), 6).alias("n2"), F.size(F.filter("x", lambda v: v > 0)).alias("pos"), F.round(F.element_at("x", 3), 6).alias("third"))


@query("SELECT doc, CAST(count(*) AS INT) AS size, CAST(sum(n * n) AS DOUBLE) AS norm2 FROM (SELECT doc_id AS doc, word, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM documents) GROUP BY 1, 2) GROUP BY 1")
def fn_map(spark, sf_dir):
    """Sparse rows as maps: size and self product."""
    m = bag_of_words(spark, sf_dir).groupBy("doc").agg(F.map_from_entries(F.collect_list(F.struct("word", F.col("n").cast("double")))).alias("m"))
    return m.select("doc", F.size("m").alias("size"), V.sparse_dot("m", "m").alias("norm2"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_variant(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@query(f"{P}, m AS (SELECT d, avg(x) AS mu FROM p GROUP BY 1) SELECT id, round(sum(x * mu), 6) AS dot, round(sqrt(sum(x * x)), 6) AS norm, round(sum((x - mu) * (x - mu)), 6) AS d2, round(sum(x * mu) / (sqrt(sum(x * x)) * sqrt(sum(mu * mu))), 6) AS cosine, round(sum(2 * x + mu), 5) AS axpy FROM p JOIN m USING (d) GROUP BY 1")
def fn_vector(spark, sf_dir):
    p = points(spark, sf_dir)
    m = p.select(F.posexplode("x").alias("d", "v")).groupBy("d").agg(F.avg("v").alias("v")).agg(F.transform(F.array_sort(F.collect_list(F.struct("d", "v"))), lambda s: s["v"]).alias("mu"))
    return p.crossJoin(F.broadcast(m)).select("id", F.round(V.dot("x", "mu"), 6).alias("dot"), F.round(V.norm("x"), 6).alias("norm"), F.round(V.sqdist("x", "mu"), 6).alias("d2"), F.round(V.cosine("x", "mu"), 6).alias("cosine"), F.round(V.total(V.axpy(F.lit(2.0), "x", "mu")), 5).alias("axpy"))


@query("WITH RECURSIVE t AS (SELECT 0 AS s UNION ALL SELECT s + 1 FROM t WHERE s < 3) SELECT CAST(s AS INT) AS step, CAST(p_partkey % 4 AS INT) AS home, count(*) AS n FROM t, part GROUP BY 1, 2")
def sql_surface(spark, sf_dir):
    """SQL text with a temporary view and a recursive expression."""
    views(spark, sf_dir, "part")
    return spark.sql("WITH RECURSIVE t AS (SELECT 0 AS s UNION ALL SELECT s + 1 FROM t WHERE s < 3) SELECT CAST(s AS INT) AS step, CAST(p_partkey % 4 AS INT) AS home, count(*) AS n FROM t CROSS JOIN part GROUP BY 1, 2")


@query("SELECT r_name, CAST(unnest(range(1, 4)) AS INT) AS k FROM region")
def sql_udtf(spark, sf_dir):
    """A Python table function with a lateral argument."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="k int")
    class Upto:
        def eval(self, n: int):
            for k in range(1, n + 1):
                yield (k,)

    spark.udtf.register("upto", Upto)
    views(spark, sf_dir, "region")
    return spark.sql("SELECT r_name, u.k FROM region, LATERAL upto(3) u")


@query(f"{P} SELECT label AS y, CAST(d AS INT) AS d, round(sum(x), 6) AS s FROM p JOIN (SELECT vec_id AS id, label FROM embeddings) USING (id) GROUP BY 1, 2")
def udaf_vector_sum(spark, sf_dir):
    """Element-wise vector sum per class: exploded, combined before the shuffle."""
    return points(spark, sf_dir).select("y", F.posexplode("x").alias("d", "x")).groupBy("y", "d").agg(F.round(F.sum("x"), 6).alias("s"))


@query(f"WITH r AS ({RATINGS}) SELECT u, count(*) AS n, round(avg(r), 9) AS mean FROM r GROUP BY 1")
def ratings_by_user(spark, sf_dir):
    return ratings(spark, sf_dir).groupBy("u").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("r"), 9).alias("mean"))


