"""The leaf store, sampling inside a box, scripted runs of the worked example, and Spark's own counts of what is read."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index as ix
from ..operators import samplers as sp
from ..plans import measures
from ..plans.spec import SampleSpec, max_fanout
from ..sources import leafstore
from ..sources.points import load
from ..sources.workdir import fresh_path
from . import sql
from .index import packed
from .sampling import EXAMPLE, M, SEED, _base, _index, _pass

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def _stored(spark: SparkSession, indexed: DataFrame, per_block: int) -> DataFrame:
    path = fresh_path(spark, "store")
    leafstore.save(indexed, path, per_block)
    return leafstore.load(spark, path)


def leafstore_fetch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every seventh leaf out of a store with blocks of sixteen leaves."""
    store = _stored(spark, packed(spark, sf_dir, "lineitem2d"), 16)
    hits = store.select("leaf_id").distinct().where("leaf_id % 7 = 3")
    return leafstore.fetch_leaves(store, hits).select("pid", "leaf_id", "slot")


QUERIES["leafstore_fetch"] = leafstore_fetch
ORACLE_SQL["leafstore_fetch"] = f"WITH {sql.indexed('lineitem2d')} SELECT pid, leaf_id, slot FROM idx WHERE leaf_id % 7 = 3"


def leafstore_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pass over a store: one join of draws and points, which prunes blocks without a draw."""
    spec = SampleSpec(40, 1.0, SEED)
    i, d, s = _index(spark, sf_dir, "lineitem2d", spec)
    return sp.leaf_pass(_stored(spark, i, 8), d, spec, s).select("pid", "leaf_id", "draw_no")


QUERIES["leafstore_pass"] = leafstore_pass
ORACLE_SQL["leafstore_pass"] = f"WITH {_pass(m=40)}, {sql.draws(SEED)} SELECT pid, leaf_id, CAST(draw_no AS INTEGER) AS draw_no FROM drw JOIN idx USING (leaf_id, slot)"


def leafstore_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The store as a data source of its own, whose leaf filters reach the files."""
    path = fresh_path(spark, "store")
    leafstore.save(packed(spark, sf_dir, "orders2d"), path, 32)
    leafstore.register(spark)
    return spark.read.format("leafstore").load(path.removeprefix("file://").removeprefix("file:")).where("leaf_id in (5, 40, 90)").select("pid", "leaf_id", "slot")


QUERIES["leafstore_source"] = leafstore_source
ORACLE_SQL["leafstore_source"] = f"WITH {sql.indexed('orders2d')} SELECT pid, leaf_id, slot FROM idx WHERE leaf_id IN (5, 40, 90)"

BOX = {"x0": (0.2, 0.6), "x1": (0.1, 0.5)}


def leaf_pass_in_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample of the points inside a box only; leaves whose boxes lie outside aren't fetched."""
    spec = SampleSpec(M, 1.0, SEED)
    i, d, _ = _index(spark, sf_dir, "lineitem2d", spec)
    inside, held = sp.within_box(i, d, BOX)
    return sp.leaf_pass(inside, held, spec, ix.index_stats(held, max_fanout(2))).select("pid", "leaf_id", "draw_no")


QUERIES["leaf_pass_in_box"] = leaf_pass_in_box
_in = " AND ".join(f"{c} BETWEEN {a} AND {b}" for c, (a, b) in BOX.items())
ORACLE_SQL["leaf_pass_in_box"] = (
    f"WITH {_base()}, sub AS (SELECT pid, x0, x1, leaf_id, CAST(row_number() OVER (PARTITION BY leaf_id ORDER BY slot) - 1 AS INTEGER) AS slot FROM idx WHERE {_in}), "
    "cut AS (SELECT leaf_id, CAST(count(*) AS INTEGER) AS f FROM sub GROUP BY leaf_id), "
    + sql.counts(str(M), SEED).replace("FROM st)", "FROM (SELECT CAST(sum(cut.f) AS DOUBLE) AS points, sum(cut.f * bias_g) AS mass FROM cut JOIN dir USING (leaf_id)) sb)", 1).replace("FROM dir, tr)", "FROM (SELECT leaf_id, cut.f, bias_g, log_dens FROM cut JOIN dir USING (leaf_id)) db, tr)", 1)
    + f", {sql.draws(SEED)} SELECT pid, leaf_id, CAST(draw_no AS INTEGER) AS draw_no FROM drw JOIN sub USING (leaf_id, slot)"
)


def _example(spark: SparkSession) -> DataFrame:
    boxes = spark.createDataFrame([(k, f, f / v) for k, f, v in EXAMPLE], "leaf_id long, f int, dens double").withColumn("log_dens", F.log("dens"))
    return ix.normalise(boxes, 1.0)


def scripted_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The worked example with numbers given by the events: what each descent meets and takes."""
    part = lambda k: F.col("event_id") * k % 100 / 100.0
    script = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("iter"), (F.col("value") - F.floor("value")).alias("u_child"), part(13).alias("u_abort"), part(29).alias("u_accept"), part(53).alias("u_slot"))
    return sp.scripted_descents(_example(spark), script, 4).select("iter", "leaf_id", "outcome", "slot")


QUERIES["scripted_descent"] = scripted_descent
ORACLE_SQL["scripted_descent"] = (
    "WITH e AS (SELECT event_id AS iter, CAST(floor((value - floor(value)) * 3) AS BIGINT) AS leaf_id, event_id * 13 % 100 / 100.0 AS u_abort, event_id * 29 % 100 / 100.0 AS u_accept, event_id * 53 % 100 / 100.0 AS u_slot FROM events), "
    "o AS (SELECT *, CASE WHEN u_abort > f / 4.0 THEN 'aborted' WHEN u_accept < g THEN 'taken' ELSE 'rejected' END AS outcome FROM e JOIN (VALUES (0, 4, 2 / 3.0), (1, 3, 1.0), (2, 2, 2 / 9.0)) d(leaf_id, f, g) USING (leaf_id)) "
    "SELECT iter, leaf_id, outcome, CAST(CASE WHEN outcome = 'taken' THEN floor(u_slot * f) ELSE -1 END AS INTEGER) AS slot FROM o"
)


def scripted_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as leaves, with counts and slots that their keys give: up to three points of each."""
    numbers = F.array(*[F.col("o_custkey") * 37 * k % 100 / 100.0 for k in (1, 2, 3)])
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    counts = orders.select(F.col("o_orderkey").alias("leaf_id"), (1 + F.col("o_custkey") % 9).cast("int").alias("f"), (F.col("o_orderkey") % 4).cast("int").alias("draws"), numbers.alias("u_slot"))
    return sp.scripted_slots(counts).select("leaf_id", "draw_no", "slot")


QUERIES["scripted_pass"] = scripted_pass
ORACLE_SQL["scripted_pass"] = "SELECT o_orderkey AS leaf_id, CAST(k AS INTEGER) AS draw_no, CAST(floor((o_custkey * 37 * k % 100 / 100.0) * (1 + o_custkey % 9)) AS INTEGER) AS slot FROM orders, (VALUES (1), (2), (3)) t(k) WHERE k <= o_orderkey % 4"


def random_vs_expected(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leaves that are fetched when counts are random, and when each leaf gets its expected count, rounded up where it isn't whole."""
    out = None
    for m in (100, 300, 600):
        spec = SampleSpec(m, 1.0, SEED)
        _, d, s = _index(spark, sf_dir, "lineitem2d", spec)
        random = sp.leaf_pass_counts(d, spec, s).agg(F.count(F.when(F.col("draws") > 0, 1)).alias("random"))
        expected = sp.expected_draws(d, spec, s).agg(F.count(F.when(F.ceil("expected") > 0, 1)).alias("expected"))
        row = random.crossJoin(expected).select(F.lit(m).alias("m"), "random", "expected")
        out = row if out is None else out.unionByName(row)
    return out


QUERIES["random_vs_expected_leaves"] = random_vs_expected
ORACLE_SQL["random_vs_expected_leaves"] = " UNION ALL ".join(f"SELECT * FROM (WITH {_pass(m=m)} SELECT CAST({m} AS INTEGER) AS m, count(*) FILTER (draws > 0) AS random, (SELECT count(*) FROM dir) AS expected FROM cnt) q{m}" for m in (100, 300, 600))


def expected_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean sample size over twenty seeds."""
    sizes = None
    for seed in range(20):
        spec = SampleSpec(M, 1.0, seed)
        _, d, s = _index(spark, sf_dir, "events2d", spec)
        row = sp.leaf_pass_counts(d, spec, s).agg(F.sum("draws").alias("size"))
        sizes = row if sizes is None else sizes.unionByName(row)
    return sizes.agg(F.round(F.avg("size"), 6).alias("mean_size"))


QUERIES["criterion_expected_size"] = expected_size
_sizes = " UNION ALL ".join(f"SELECT * FROM (WITH {sql.counts(str(M), s)} SELECT sum(draws) AS size FROM cnt) q{s}" for s in range(20))
ORACLE_SQL["criterion_expected_size"] = f"WITH {sql.indexed('events2d')}, {sql.directory(2)} SELECT round(avg(size), 6) AS mean_size FROM ({_sizes}) z"


def store_io(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partitions, files and rows that Spark reads for samples of growing size over a store; fewer blocks, less input."""
    spec = SampleSpec(0, 1.0, SEED)
    i, d, s = _index(spark, sf_dir, "lineitem2d", spec)
    store, path, rows = _stored(spark, i, 8), fresh_path(spark, "directory"), []
    leafstore.save_directory(d, path)
    d = spark.read.parquet(path)  # over a cached table, Spark's run-time pruning finds no broadcast to reuse
    for m in (5, 20, 80, 320):
        got = measures.spark_metrics(sp.leaf_pass(store, d, SampleSpec(m, 1.0, SEED), s))
        rows.append((m, got["rows"], got["files"], got["read_rows"], got["bytes"]))
    return spark.createDataFrame(rows, "m int, sampled long, files long, read_rows long, bytes long")


QUERIES["store_io"] = store_io
