"""Planted clusters, clusterers and the experiment tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.clusterers import assign_clusters, cluster, kmeans
from ..operators.index import build_directory, index_stats
from ..operators.samplers import leaf_pass
from ..plans import experiments as ex
from ..plans import measures
from ..plans.spec import SampleSpec, max_fanout
from ..sources.planted import Plan, metro, one_big, planted, planted_sql, spread_centres, truth, two
from ..sources.points import load
from . import sql
from .index import packed

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
#: Published workloads: shares in per cent, noise in per cent, dimensions, and kernels for skewed sizes.
SHARES, NOISES, DIMS, SKEWED_KERNELS = (1.0, 1.5, 2.0, 3.0, 4.0), (0.0, 10.0, 20.0, 30.0, 40.0, 60.0, 80.0), (5, 8, 10, 12, 15), 3000
#: A tenth of the sizes, for queries with SQL twins, packings and k-means only; the ``nc_`` ones are whole.
SMALL = one_big(big=5_000, small=50)


_KEYS = "SELECT o_orderkey AS r FROM orders"


def _planted(plan: Plan):
    """A point of the plan for each order."""
    return lambda spark, sf_dir: planted(spark, plan, spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("id")))


for _name, _plan in (("one_big", one_big()), ("two", two()), ("five_dims", one_big(5, 25.0, 5_000, 50)), ("metro", metro(0.1))):
    QUERIES[f"planted_{_name}"] = _planted(_plan)
    ORACLE_SQL[f"planted_{_name}"] = planted_sql(_plan, _KEYS)


def planted_leaf_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected draws of the pass by planted cluster: small clusters get many times their share."""
    from ..operators.samplers import expected_draws

    points = planted(spark, SMALL).persist()
    bench = ex.Bench(points.drop("true_id"))
    spec = SampleSpec(60)
    d, s = bench.directory(spec)
    rows = bench.indexed.join(expected_draws(d, spec, s).select("leaf_id", (F.col("expected") / F.col("f")).alias("e")), "leaf_id").join(points.select("pid", "true_id"), "pid")
    return rows.groupBy("true_id").agg(F.round(F.sum("e"), 6).alias("expected"))


QUERIES["planted_expected_share"] = planted_leaf_counts
ORACLE_SQL["planted_expected_share"] = (
    f"WITH {sql.indexed('', f_max=max_fanout(3), points=planted_sql(SMALL), dims=3)}, {sql.directory(3)} "
    "SELECT true_id, round(sum(60.0 / mass * bias_g), 6) AS expected FROM idx JOIN dir USING (leaf_id) JOIN (SELECT pid, true_id FROM pts) l USING (pid), st GROUP BY true_id"
)


def small_cluster_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two clusters, 510 points: sample points in each by pass and uniform sampling."""
    return ex.small_cluster_share(spark, two(), 510)


QUERIES["small_cluster_share"] = small_cluster_share


def nc_skewed_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.quality(spark, one_big(), list(SHARES), kernels=SKEWED_KERNELS)


def nc_skewed_sizes_closest_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.quality(spark, one_big(), list(SHARES), clusterer="closest_pairs", kernels=SKEWED_KERNELS)


def nc_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.noise_table(spark, one_big(), list(NOISES), 2.0)


def nc_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.dims_table(spark, [one_big(d, 25.0) for d in DIMS], 2.0)


def nc_metro(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three large centres among towns and rural noise; only these three count."""
    plan = metro()
    bench = ex.Bench(planted(spark, plan).drop("true_id").persist())
    parts = [bench.sample(m, SampleSpec(1000, 1.0, 9)).select(F.lit(m).alias("method"), "x0", "x1") for m in ex.METHODS]
    found = cluster(ex.union(parts), 43, by=["method"])
    heads = spark.createDataFrame([(k, *c) for k, c, _, _ in truth(plan)[:3]], "true_id int, t0 double, t1 double")
    return measures.count_correct(found, heads, 0.01, ["method"])


def size_error_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ex.size_error_curve(ex.Bench(planted(spark, one_big()).drop("true_id")), [1.0, 2.0, 3.0, 4.0, 5.0], 3)
    return rows.select("m_pct", "m", F.round("error_pct", 6).alias("error_pct"), F.round("theory_pct", 6).alias("theory_pct"))


def grouping_matters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.grouping_matters(spark, SMALL)


def cluster_kmeans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kmeans(planted(spark, SMALL).drop("true_id"), 9)


for _f in (nc_skewed_sizes, nc_skewed_sizes_closest_pairs, nc_noise, nc_dims, nc_metro, size_error_curve, grouping_matters, cluster_kmeans):
    QUERIES[_f.__name__] = _f


def nc_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ex.pivoted(nc_skewed_sizes(spark, sf_dir), "m_pct")


QUERIES["nc_pivot"] = nc_pivot
#: Radii of the large cluster and of the small ones; the published ones aren't printed.
RADII = ((0.06, 0.008), (0.05, 0.008), (0.08, 0.008), (0.06, 0.012), (0.05, 0.01))


def nc_radii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One per cent of the published data with other radii."""
    return ex.radii_table(spark, list(RADII))


QUERIES["nc_radii"] = nc_radii


def nc_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One-to-one matching: centres of lineitem's points in five slabs, each found twice, against those of every second point."""
    points = load(spark, sf_dir, "lineitem2d").withColumn("slab", F.least(F.lit(4), F.floor(F.col("x0") * 5)).cast("int"))
    centre = points.groupBy("slab").agg(F.avg("x0").alias("c0"), F.avg("x1").alias("c1"))
    found = centre.select(F.explode(F.array(F.col("slab"), F.col("slab") + 5)).alias("cluster_id"), "c0", "c1").withColumn("c0", F.col("c0") + F.when(F.col("cluster_id") > 4, 0.005).otherwise(0.0))
    known = points.where("pid % 2 = 0").groupBy("slab").agg(F.avg("x0").alias("t0"), F.avg("x1").alias("t1")).withColumnRenamed("slab", "true_id")
    return measures.count_correct(found, known)


QUERIES["nc_match"] = nc_match
ORACLE_SQL["nc_match"] = (
    f"WITH pts AS (SELECT *, least(4, floor(x0 * 5)) AS slab FROM ({sql.load_sql('lineitem2d')}) p), c AS (SELECT slab, avg(x0) AS c0, avg(x1) AS c1 FROM pts GROUP BY slab), "
    "k AS (SELECT slab, avg(x0) AS t0, avg(x1) AS t1 FROM pts WHERE pid % 2 = 0 GROUP BY slab) "
    "SELECT CAST(count(*) AS INTEGER) AS nc FROM k WHERE EXISTS (SELECT 1 FROM c WHERE least(pow(c0 - t0, 2), pow(c0 + 0.005 - t0, 2)) + pow(c1 - t1, 2) <= 0.0001)"
)


def clusters_assigned(spark: SparkSession, sf_dir: str) -> DataFrame:
    centres = spark.createDataFrame([(k, *c) for k, c in enumerate(spread_centres(4, 2))], "cluster_id int, c0 double, c1 double")
    return assign_clusters(load(spark, sf_dir, "orders2d"), centres)


QUERIES["clusters_assigned"] = clusters_assigned
_C = " UNION ALL ".join(f"SELECT {k} AS cluster_id, {c[0]!r} AS c0, {c[1]!r} AS c1" for k, c in enumerate(spread_centres(4, 2)))
ORACLE_SQL["clusters_assigned"] = f"WITH pts AS ({sql.load_sql('orders2d')}), cen AS ({_C}) SELECT pid, CAST(cluster_id AS INTEGER) AS cluster_id FROM (SELECT pid, cluster_id, row_number() OVER (PARTITION BY pid ORDER BY round((x0 - c0) * (x0 - c0) + (x1 - c1) * (x1 - c1), 12), cluster_id) AS rn FROM pts, cen) t WHERE rn = 1"


def rare_group_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled documents in a density-biased sample against their share of all."""
    spec = SampleSpec(200, -0.5, 5)
    indexed = packed(spark, sf_dir, "documents2d")
    d = build_directory(indexed, spec)
    sample = leaf_pass(indexed, d, spec, index_stats(d, max_fanout(2)))
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select(F.col("doc_id").alias("pid"), "toxic")
    both = labels.agg(F.lit("all").alias("set"), F.count(F.lit(1)).alias("labelled"), F.sum("toxic").alias("toxic"))
    return both.unionByName(sample.join(labels, "pid").agg(F.lit("sample").alias("set"), F.count(F.lit(1)).alias("labelled"), F.sum("toxic").alias("toxic")))


QUERIES["rare_group_share"] = rare_group_share
_p = f"{sql.indexed('documents2d')}, {sql.directory(2, -0.5)}, {sql.counts('200', 5)}, {sql.draws(5)}"
ORACLE_SQL["rare_group_share"] = f"WITH {_p} SELECT 'all' AS \"set\", count(*) AS labelled, CAST(sum(toxic) AS BIGINT) AS toxic FROM labels UNION ALL SELECT 'sample', count(*), CAST(sum(toxic) AS BIGINT) FROM drw JOIN idx USING (leaf_id, slot) JOIN labels ON doc_id = pid"
