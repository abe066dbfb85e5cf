"""Directories, packings, hierarchy, statistics and upkeep."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import zkey
from ..operators import index as ix
from ..plans.spec import SampleSpec, max_fanout
from ..sources.points import RECIPES, load
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
#: Densities are compared at nine significant places; ties of rounding are rarer than that.
ROUND = 6


def packed(spark: SparkSession, sf_dir: str, name: str, packing: str = "curve") -> DataFrame:
    points, f = load(spark, sf_dir, name), max_fanout(RECIPES[name].dims)
    return {"curve": ix.pack_curve, "tiles": ix.pack_tiles, "random": ix.pack_random, "hilbert": lambda p, n: ix.pack_curve(p, n, "hilbert"), "insert": ix.pack_insert}[packing](points, f)


def _shown(directory: DataFrame) -> DataFrame:
    return directory.select("leaf_id", "f", *[F.round(c, ROUND).alias(c) for c in ("log_vol", "log_dens", "bias_g")])


def _directory(name: str, packing: str = "curve", a: float = 1.0, how: str | None = None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _shown(ix.build_directory(packed(spark, sf_dir, name, packing), SampleSpec(0, a, norm=how)))

    return run


def _directory_sql(name: str, packing: str = "curve", a: float = 1.0, how: str | None = None) -> str:
    d = RECIPES[name].dims
    return f"WITH {sql.indexed(name, packing)}, {sql.directory(d, a, how)} SELECT leaf_id, f, {', '.join(f'round({c}, {ROUND}) AS {c}' for c in ('log_vol', 'log_dens', 'bias_g'))} FROM dir"


for _name in RECIPES:
    QUERIES[f"leaf_directory_{_name}"] = _directory(_name)
    ORACLE_SQL[f"leaf_directory_{_name}"] = _directory_sql(_name)
for _packing in ("tiles", "random"):
    QUERIES[f"leaf_directory_{_packing}"] = _directory("lineitem2d", _packing)
    ORACLE_SQL[f"leaf_directory_{_packing}"] = _directory_sql("lineitem2d", _packing)
QUERIES["leaf_directory_tiles3d"] = _directory("lineitem3d", "tiles")
ORACLE_SQL["leaf_directory_tiles3d"] = _directory_sql("lineitem3d", "tiles")
for _how, _a in (("q95", 1.0), ("min", -0.5), ("q05", -0.5)):
    QUERIES[f"normalise_{_how}"] = _directory("events2d", a=_a, how=_how)
    ORACLE_SQL[f"normalise_{_how}"] = _directory_sql("events2d", a=_a, how=_how)
QUERIES["leaf_directory_hilbert"] = _directory("lineitem2d", "hilbert")
QUERIES["leaf_directory_insert"] = _directory("events2d", "insert")


def normalise_sticky_max(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A density seen before that is higher than any now."""
    return _shown(ix.build_directory(packed(spark, sf_dir, "part2d"), SampleSpec(0, norm="sticky_max", prior=40.0)))


QUERIES["normalise_sticky_max"] = normalise_sticky_max
ORACLE_SQL["normalise_sticky_max"] = f"WITH {sql.indexed('part2d')}, {sql.directory(2)} SELECT leaf_id, f, round(log_vol, 6) AS log_vol, round(log_dens, 6) AS log_dens, round(least(1.0, exp(log_dens - greatest(40.0, log_norm))), 6) AS bias_g FROM dens, nrm"


def max_fanouts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of a page, and the leaves that lineitem's points would fill."""
    pages = spark.createDataFrame([(d, max_fanout(d)) for d in (1, 2, 3, 5, 8, 10, 12, 15)], "dims int, f_max int")
    points = load(spark, sf_dir, "lineitem2d").agg(F.count(F.lit(1)).alias("n"))
    return pages.crossJoin(F.broadcast(points)).select("dims", "f_max", F.ceil(F.col("n") / F.col("f_max")).alias("leaves"))  # one row


QUERIES["max_fanouts"] = max_fanouts
ORACLE_SQL["max_fanouts"] = (
    f"WITH p AS (SELECT count(*) AS n FROM ({sql.load_sql('lineitem2d')}) l) SELECT CAST(d AS INTEGER) AS dims, CAST(4096 // (16 * d + 8) AS INTEGER) AS f_max, "
    "CAST(ceil(n / (4096 // (16 * d + 8))) AS BIGINT) AS leaves FROM (VALUES (1), (2), (3), (5), (8), (10), (12), (15)) t(d), p"
)


def hierarchy_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ix.build_hierarchy(ix.leaf_boxes(packed(spark, sf_dir, "lineitem2d")), max_fanout(2))


QUERIES["hierarchy_nodes"] = hierarchy_nodes
ORACLE_SQL["hierarchy_nodes"] = (
    f"WITH RECURSIVE {sql.indexed('lineitem2d')}, {sql.directory(2)}, "
    "lv AS (SELECT 0 AS level, leaves AS n FROM st UNION ALL SELECT level + 1, CAST(ceil(n / 102.0) AS BIGINT) FROM lv WHERE n > 1), "
    "top AS (SELECT max(level) AS h FROM lv), "
    "nodes AS (SELECT level, n, unnest(range(0, n)) AS node_id FROM lv) "
    "SELECT CAST(nodes.level AS INTEGER) AS level, CAST(node_id AS BIGINT) AS node_id, CAST(CASE WHEN nodes.level = h THEN -1 ELSE node_id // 102 END AS BIGINT) AS parent_id, "
    "CAST(CASE WHEN nodes.level = h THEN 0 ELSE node_id % 102 END AS INTEGER) AS child_ord, "
    "CAST(CASE WHEN nodes.level = 0 THEN dir.f ELSE least(102, b.n - node_id * 102) END AS INTEGER) AS fanout "
    "FROM nodes CROSS JOIN top LEFT JOIN lv b ON b.level = nodes.level - 1 LEFT JOIN dir ON nodes.level = 0 AND dir.leaf_id = node_id"
)


def index_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = ix.build_directory(packed(spark, sf_dir, "lineitem2d"))
    s = ix.index_stats(d, max_fanout(2))
    return spark.createDataFrame([(s.points, s.leaves, s.height, round(s.g_avg, 6), round(s.mass, 3))], "points long, leaves long, height int, g_avg double, mass double")


QUERIES["index_stats"] = index_stats
ORACLE_SQL["index_stats"] = (
    f"WITH RECURSIVE {sql.indexed('lineitem2d')}, {sql.directory(2)}, lv AS (SELECT 1 AS h, leaves AS n FROM st UNION ALL SELECT h + 1, CAST(ceil(n / 102.0) AS BIGINT) FROM lv WHERE n > 1) "
    "SELECT CAST(points AS BIGINT) AS points, CAST(leaves AS BIGINT) AS leaves, CAST((SELECT max(h) FROM lv) AS INTEGER) AS height, round(g_avg, 6) AS g_avg, round(mass, 3) AS mass FROM st"
)


def directory_footprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directory against upper levels of lineitem's points, all under one root; 15 % in five dimensions."""
    rows = []
    for name in ("lineitem2d", "lineitem3d", "lineitem5d"):
        d = RECIPES[name].dims
        leaves = -(-load(spark, sf_dir, name).count() // max_fanout(d))
        rows.append((d, leaves, round(ix.directory_footprint(leaves, d, 10**9, number_bytes=8 // 2)["ratio"], 6)))
    return spark.createDataFrame(rows, "dims int, leaves long, ratio double")


QUERIES["directory_footprint"] = directory_footprint
ORACLE_SQL["directory_footprint"] = " UNION ALL ".join(
    f"SELECT CAST({RECIPES[n].dims} AS INTEGER) AS dims, CAST(ceil(count(*) / {max_fanout(RECIPES[n].dims)}.0) AS BIGINT) AS leaves, round(12.0 / (16 * {RECIPES[n].dims}), 6) AS ratio FROM ({sql.load_sql(n)}) p{n}"
    for n in ("lineitem2d", "lineitem3d", "lineitem5d")
)


def leaf_representatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ix.leaf_representatives(packed(spark, sf_dir, "orders2d"))


QUERIES["leaf_representatives"] = leaf_representatives
ORACLE_SQL["leaf_representatives"] = (
    f"WITH {sql.indexed('orders2d')}, mid AS (SELECT leaf_id, avg(x0) AS m0, avg(x1) AS m1 FROM idx GROUP BY leaf_id) "
    "SELECT leaf_id, pid FROM (SELECT leaf_id, pid, row_number() OVER (PARTITION BY leaf_id ORDER BY round((x0 - m0) * (x0 - m0) + (x1 - m1) * (x1 - m1), 12), pid) AS rn FROM idx JOIN mid USING (leaf_id)) t WHERE rn = 1"
)


def core_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ix.leaf_boxes(packed(spark, sf_dir, "events2d"), core=0.8).select("leaf_id", "f", *[F.round(c, 9).alias(c) for c in ("lo0", "hi0", "lo1", "hi1")])


QUERIES["core_density_boxes"] = core_density
ORACLE_SQL["core_density_boxes"] = f"WITH {sql.indexed('events2d')} SELECT leaf_id, CAST(count(*) AS INTEGER) AS f, {', '.join(f'round(quantile_cont(x{j}, {q}), 9) AS {t}{j}' for j in (0, 1) for t, q in (('lo', 0.1), ('hi', 0.9)))} FROM idx GROUP BY leaf_id"


def grid_leaves(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ix.pack_grid(load(spark, sf_dir, "part2d"), 8).groupBy("leaf_id").agg(F.count(F.lit(1)).alias("f"))


QUERIES["leaf_grid_cells"] = grid_leaves


def updates_apply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every seventh point deleted and a third inserted anew: only their leaves change."""
    indexed = packed(spark, sf_dir, "events2d")
    gone = indexed.where("pid % 7 = 0").select(F.lit("delete").alias("op"), "pid", "x0", "x1")
    fresh = indexed.where("pid % 3 = 0").select(F.lit("insert").alias("op"), (F.col("pid") + 10_000_000).alias("pid"), "x0", "x1")
    return ix.apply_updates(indexed, gone.unionByName(fresh)).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("pid").alias("pids"), F.sum("pid").alias("pid_sum"))


QUERIES["updates_apply"] = updates_apply
ORACLE_SQL["updates_apply"] = (
    f"WITH {sql.indexed('events2d')}, al AS (SELECT pid FROM idx WHERE pid % 7 <> 0 UNION ALL SELECT pid + 10000000 FROM idx WHERE pid % 3 = 0) "
    "SELECT count(*) AS n, count(DISTINCT pid) AS pids, CAST(sum(pid) AS BIGINT) AS pid_sum FROM al"
)


def updates_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Overfull leaves are halved until none is; ids stay dense."""
    indexed = packed(spark, sf_dir, "part2d").withColumn("leaf_id", F.floor(F.col("leaf_id") / 3).cast("long"))
    out = ix.split_leaves(indexed, max_fanout(2)).groupBy("leaf_id").agg(F.count(F.lit(1)).alias("f"))
    return out.agg(F.sum("f").alias("points"), (F.max("leaf_id") - F.count(F.lit(1))).alias("gap"), (F.max("f") <= max_fanout(2)).alias("fits"))


QUERIES["updates_split"] = updates_split
ORACLE_SQL["updates_split"] = "SELECT count(*) AS points, CAST(-1 AS BIGINT) AS gap, true AS fits FROM part"


def curve_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders2d").select("pid", zkey(["x0", "x1"], 10).alias("zkey"))


QUERIES["curve_keys"] = curve_keys
ORACLE_SQL["curve_keys"] = f"WITH pts AS ({sql.load_sql('orders2d')}) SELECT pid, CAST({sql.zkey_sql(['x0', 'x1'], 10)} AS BIGINT) AS zkey FROM pts"
