"""Relational operators that users need around samples: joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import relational as rel
from ..operators.baselines import uniform_bernoulli
from ..sources.points import load
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(text: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if text:
            ORACLE_SQL[f.__name__] = text
        return f

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _r(c, n: int = 4):
    return F.round(c, n)


@query("SELECT n_name, count(*) AS orders, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_broadcast(spark, sf_dir):
    o, c, n = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer"), table(spark, sf_dir, "nation")
    joined = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return joined.groupBy("n_name").agg(F.count(F.lit(1)).alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT count(*) AS lines, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def join_shuffled(spark, sf_dir):
    li, o = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    return li.join(o.hint("merge"), li.l_orderkey == o.o_orderkey).agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("SELECT doc_id FROM documents WHERE NOT EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_anti")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def join_semi(spark, sf_dir):
    o = table(spark, sf_dir, "orders").where("o_totalprice > 400000")
    return table(spark, sf_dir, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT coalesce(a.p_size, b.l) AS size, coalesce(a.n, 0) AS parts, coalesce(b.n, 0) AS lines FROM (SELECT p_size, count(*) AS n FROM part GROUP BY 1) a FULL JOIN (SELECT CAST(l_quantity AS INTEGER) AS l, count(*) AS n FROM lineitem GROUP BY 1) b ON a.p_size = b.l")
def join_full_outer(spark, sf_dir):
    a = table(spark, sf_dir, "part").groupBy("p_size").agg(F.count(F.lit(1)).alias("pn"))
    b = table(spark, sf_dir, "lineitem").groupBy(F.col("l_quantity").cast("int").alias("l")).agg(F.count(F.lit(1)).alias("ln"))
    return a.join(b, F.col("p_size") == F.col("l"), "full").select(F.coalesce("p_size", "l").alias("size"), F.coalesce("pn", F.lit(0)).alias("parts"), F.coalesce("ln", F.lit(0)).alias("lines"))


@query("SELECT e.event_id, max(p.event_id) AS last_purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts OR (p.ts = e.ts AND p.event_id <= e.event_id)) AND NOT EXISTS (SELECT 1 FROM events q WHERE q.user_id = e.user_id AND q.event_type = 'purchase' AND (q.ts < e.ts OR (q.ts = e.ts AND q.event_id <= e.event_id)) AND (q.ts > p.ts OR (q.ts = p.ts AND q.event_id > p.event_id))) GROUP BY e.event_id")
def join_as_of(spark, sf_dir):
    """For each event the user's last purchase up to it."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    p = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("order_id"), F.col("event_id").alias("last_purchase"))
    left = e.withColumn("order_id", F.col("event_id")).select("user_id", "ts", "order_id", "event_id")
    return rel.as_of(left, p, ["user_id"], ["ts", "order_id"], ["last_purchase"]).select("event_id", "last_purchase")


@query("SELECT b.bucket, count(*) AS n FROM (SELECT i AS bucket, i / 10.0 AS lo, (i + 1) / 10.0 AS hi FROM range(0, 10) t(i)) b JOIN (" + sql.load_sql("orders2d") + ") p ON p.x1 >= b.lo AND p.x1 < b.hi GROUP BY b.bucket")
def join_range(spark, sf_dir):
    """Points in boxes by cells of the boxes' grid and an exact test."""
    boxes = spark.range(10).select(F.col("id").alias("bucket"), (F.col("id") / 10.0).alias("lo"), ((F.col("id") + 1) / 10.0).alias("hi"))
    return rel.range_join(load(spark, sf_dir, "orders2d"), boxes, "x1", "lo", "hi", 0.05).groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(*) AS pairs FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND b.o_orderdate > a.o_orderdate AND b.o_orderdate <= a.o_orderdate + INTERVAL 7 DAY")
def join_interval(spark, sf_dir):
    """Orders of a customer within seven days after another, by customer and week."""
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate")
    return rel.interval_join(o, o, "o_custkey", "o_orderdate", 7).agg(F.count(F.lit(1)).alias("pairs"))


@query(f"WITH pts AS ({sql.load_sql('supplier1d')}) SELECT pid, pid2 FROM (SELECT a.pid, b.pid AS pid2, row_number() OVER (PARTITION BY a.pid ORDER BY round(abs(a.x0 - b.x0), 12), b.pid) AS rn FROM pts a JOIN pts b ON a.pid <> b.pid) t WHERE rn = 1")
def join_nearest(spark, sf_dir):
    """Each point's nearest other point: neighbours in the order along the only dimension."""
    return rel.nearest_on_line(load(spark, sf_dir, "supplier1d"), "x0").select("pid", "pid2")


@query("SELECT r_name, n_name, round(sum(c_acctbal), 2) AS balance, CAST(grouping(r_name) * 2 + grouping(n_name) AS BIGINT) AS level FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, sf_dir):
    c, n, r = table(spark, sf_dir, "customer"), table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    j = c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.round(F.sum("c_acctbal"), 2).alias("balance"), F.grouping_id().alias("level"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, CAST(NULL AS INTEGER) AS l_linenumber, count(*) AS n FROM lineitem GROUP BY 1, 2 UNION ALL SELECT NULL, NULL, l_linenumber, count(*) FROM lineitem GROUP BY l_linenumber")
def agg_grouping_sets(spark, sf_dir):
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("_grouped_lines")
    return spark.sql("SELECT l_returnflag, l_linestatus, l_linenumber, count(*) AS n FROM _grouped_lines GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linenumber))")


@query("SELECT l_returnflag, round(avg(l_quantity), 4) AS mean, round(stddev_samp(l_extendedprice), 2) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(quantile_cont(l_extendedprice, 0.95), 2) AS q95, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def agg_statistics(spark, sf_dir):
    q = F.col("l_quantity")
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(_r(F.avg(q)).alias("mean"), _r(F.stddev_samp("l_extendedprice"), 2).alias("sd"), _r(F.corr(q, F.col("l_extendedprice")), 6).alias("r"), _r(F.regr_slope(F.col("l_extendedprice"), q)).alias("slope"), _r(F.percentile("l_extendedprice", 0.95), 2).alias("q95"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, min(value) AS low, max(value) AS high, arg_max(event_id, value) AS top_event FROM events GROUP BY 1")
def agg_extremes(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.min("value").alias("low"), F.max("value").alias("high"), F.max_by("event_id", "value").alias("top_event"))


@query("SELECT o_orderstatus, sum(CASE WHEN o_orderpriority = '1-URGENT' THEN 1 ELSE 0 END) AS urgent, sum(CASE WHEN o_orderpriority <> '1-URGENT' THEN 1 ELSE 0 END) AS other FROM orders GROUP BY 1")
def pivot_counts(spark, sf_dir):
    o = table(spark, sf_dir, "orders").withColumn("kind", F.when(F.col("o_orderpriority") == "1-URGENT", "urgent").otherwise("other"))
    p = o.groupBy("o_orderstatus").pivot("kind", ["urgent", "other"]).count()
    return p.select("o_orderstatus", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("urgent", "other")])


@query(f"WITH pts AS ({sql.load_sql('part2d')}) SELECT pid, 'x0' AS dim, round(x0, 9) AS value FROM pts UNION ALL SELECT pid, 'x1', round(x1, 9) FROM pts")
def unpivot_coordinates(spark, sf_dir):
    return load(spark, sf_dir, "part2d").unpivot("pid", ["x0", "x1"], "dim", "value").withColumn("value", F.round("value", 9))


@query("SELECT o_custkey, o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate) AS rk, round(sum(o_totalprice) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS moving, lag(o_orderkey) OVER w AS prev FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_frames(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    rank = F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderdate"))
    return table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("rn"), rank.alias("rk"), F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("moving"), F.lag("o_orderkey").over(w).alias("prev"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS week FROM events")
def window_range_days(spark, sf_dir):
    """Events of a user in the seven days up to each: a local density in time."""
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-7 * 86400 * 1_000_000, 0)
    return table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(w).alias("week"))


@query("SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS INTEGER) AS quarter, round(percent_rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice), 9) AS pr, round(cume_dist() OVER (PARTITION BY p_brand ORDER BY p_retailprice), 9) AS cd FROM part")
def window_distribution(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_retailprice")
    return table(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query(f"WITH pts AS ({sql.load_sql('lineitem2d')}) SELECT pid, row_number() OVER (ORDER BY x1, x0, pid) - 1 AS rank FROM pts")
def sort_global_rank(spark, sf_dir):
    """Exact ranks over all rows without one task that orders them."""
    from ..operators.index import global_rank

    return global_rank(load(spark, sf_dir, "lineitem2d"), "x1", "x0", "pid").select("pid", "rank")


@query("SELECT l_orderkey, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey LIMIT 25")
def sort_top_k(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice").orderBy(F.desc("l_extendedprice"), "l_orderkey").limit(25)


@query("SELECT c_nationkey AS nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def set_intersect(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("nationkey")).intersect(table(spark, sf_dir, "supplier").select("s_nationkey"))


@query("SELECT n_nationkey AS nationkey FROM nation EXCEPT SELECT s_nationkey FROM supplier")
def set_except(spark, sf_dir):
    return table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nationkey")).exceptAll(table(spark, sf_dir, "supplier").select("s_nationkey").distinct())


@query("SELECT DISTINCT lang, source FROM documents")
def set_distinct(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("lang", "source").dropDuplicates()


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_coordinate(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT doc_id, length(text) AS chars, md5(text) AS digest, substr(text, 1, 8) AS head FROM documents")
def text_functions(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", F.length("text").cast("long").alias("chars"), F.md5("text").alias("digest"), F.substring("text", 1, 8).alias("head"))


@query("SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n FROM orders GROUP BY 1")
def date_months(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count(F.lit(1)).alias("n"))


@query("WITH p AS (" + sql.load_sql("lineitem2d") + f") SELECT count(*) AS n, round(count(*) * (SELECT count(*) FROM p) / 6000.0, 6) AS estimate FROM p WHERE {sql.uniform01_sql(7, 9, 'pid')} < 6000.0 / (SELECT count(*) FROM p) AND x0 BETWEEN 0.2 AND 0.4")
def estimate_from_sample(spark, sf_dir):
    """A count over a box, estimated from a weighted sample."""
    points = load(spark, sf_dir, "lineitem2d")
    n = points.count()
    inside = uniform_bernoulli(points, 6000, 7, n).where("x0 between 0.2 and 0.4")
    return inside.agg(F.count(F.lit(1)).alias("n"), F.round(F.count(F.lit(1)) * F.lit(n) / 6000.0, 6).alias("estimate"))


@query("SELECT approx.event_type, abs(approx.n - exact.n) <= 0.1 * exact.n AS near FROM (SELECT event_type, count(DISTINCT user_id) AS n FROM events GROUP BY 1) exact JOIN (SELECT event_type, count(DISTINCT user_id) AS n FROM events GROUP BY 1) approx USING (event_type)")
def agg_approximate(spark, sf_dir):
    e = table(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.countDistinct("user_id").alias("n"))
    return e.select("event_type", (F.abs(F.col("a") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


@query(f"WITH {sql.indexed('orders2d')}, b AS (SELECT leaf_id, count(*) AS f FROM idx GROUP BY leaf_id) SELECT leaf_id, CAST(k AS INTEGER) AS draw_no, CAST(floor({sql.uniform01_sql(7, 2, 'leaf_id', 'k')} * f) AS INTEGER) AS slot FROM b, range(1, 5) t(k)")
def sql_leaf_draws(spark, sf_dir):
    """Four draws of each leaf of the orders by a table function, from SQL."""
    from ..operators.index import leaf_boxes
    from .index import packed

    rel.register(spark)
    leaf_boxes(packed(spark, sf_dir, "orders2d")).select("leaf_id", "f").createOrReplaceTempView("_drawn_leaves")
    return spark.sql("SELECT t.leaf_id, t.draw_no, t.slot FROM _drawn_leaves d, LATERAL leaf_draws(d.leaf_id, d.f, 4, 7) t")
