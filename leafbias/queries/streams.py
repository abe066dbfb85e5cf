"""Streaming queries, run to the end of what there is."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import streaming as st
from ..functions.rng import ORDER, THIN, uniform01
from ..sources.workdir import fresh_path
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.event_stream(spark, f"{sf_dir}/events.parquet")


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = st.run_to_end(st.windowed_counts(_events(spark, sf_dir)), "complete")
    return rows.select(F.col("w.start").cast("timestamp_ntz").alias("day"), "event_type", "n", F.round("mean", 6).alias("mean"))


QUERIES["stream_tumbling"] = stream_tumbling
ORACLE_SQL["stream_tumbling"] = "SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n, round(avg(value), 6) AS mean FROM events GROUP BY 1, 2"


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = st.run_to_end(st.windowed_counts(_events(spark, sf_dir), "1 day", "6 hours"), "complete")
    return rows.groupBy("event_type").agg(F.sum("n").alias("n"))


QUERIES["stream_sliding"] = stream_sliding
ORACLE_SQL["stream_sliding"] = "SELECT event_type, CAST(4 * count(*) AS BIGINT) AS n FROM events GROUP BY 1"


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = st.run_to_end(st.sessions(_events(spark, sf_dir)), "complete")
    return rows.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("events"))


QUERIES["stream_sessions"] = stream_sessions
ORACLE_SQL["stream_sessions"] = "SELECT user_id, CAST(sum(fresh) AS BIGINT) AS sessions, count(*) AS events FROM (SELECT user_id, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) t GROUP BY 1"


def stream_deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.run_to_end(st.deduplicated(_events(spark, sf_dir))).agg(F.count(F.lit(1)).alias("n"))


QUERIES["stream_deduplicated"] = stream_deduplicated
ORACLE_SQL["stream_deduplicated"] = "SELECT count(DISTINCT event_id) AS n FROM events"


def stream_reservoir(spark: SparkSession, sf_dir: str) -> DataFrame:
    keep = st.stream_reservoir(None, 200)
    st.run_to_end(_events(spark, sf_dir), each=keep)
    return spark.createDataFrame([(e,) for _, e in keep.rows], "event_id long")


QUERIES["stream_reservoir"] = stream_reservoir
ORACLE_SQL["stream_reservoir"] = f"SELECT event_id FROM events ORDER BY {sql.uniform01_sql(7, ORDER, 'event_id')}, event_id LIMIT 200"


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events on the fly against a static table of users' first types."""
    static = spark.createDataFrame([("purchase", 1.0), ("view", 0.1)], "event_type string, rate double")
    joined = _events(spark, sf_dir).join(F.broadcast(static), "event_type").groupBy("event_type").agg(F.round(F.sum(F.col("value") * F.col("rate")), 4).alias("weighted"))
    return st.run_to_end(joined, "complete")


QUERIES["stream_static_join"] = stream_static_join
ORACLE_SQL["stream_static_join"] = "SELECT event_type, round(sum(value * CASE event_type WHEN 'purchase' THEN 1.0 ELSE 0.1 END), 4) AS weighted FROM events WHERE event_type IN ('purchase', 'view') GROUP BY 1"


def directory_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points inserted and deleted in micro-batches over an index of every second point; the last batch is replayed."""
    from ..operators.index import pack_curve
    from ..plans.spec import max_fanout
    from ..sources.points import load

    points = load(spark, sf_dir, "events2d")
    keeper = st.DirectoryKeeper(pack_curve(points.where("pid % 2 = 0"), max_fanout(2)), fresh_path(spark, "keeper"))
    gone = points.where("pid % 14 = 0").select(F.lit("delete").alias("op"), "pid", "x0", "x1")
    ops = gone.unionByName(points.where("pid % 2 = 1").select(F.lit("insert").alias("op"), "pid", "x0", "x1"))
    path = fresh_path(spark, "ops")
    ops.repartition(3, "pid").write.parquet(path)
    stream = spark.readStream.schema(ops.schema).option("maxFilesPerTrigger", 1).parquet(path)
    seen: list[int] = []

    def each(batch: DataFrame, number: int) -> None:
        keeper.apply(batch, number)
        seen.append(number)
        keeper.apply(batch, number)  # a replay

    st.run_to_end(stream, each=each, checkpoint=fresh_path(spark, "query"))
    return keeper.directory.select("leaf_id", "f", F.round("log_vol", 6).alias("log_vol"), F.round("log_dens", 6).alias("log_dens"))


QUERIES["directory_stream"] = directory_stream
_half = "SELECT * FROM (" + sql.load_sql("events2d") + ") h WHERE pid % 2 = 0"
_Z = sql.zkey_sql(["x0", "x1"])
ORACLE_SQL["directory_stream"] = (
    f"WITH {sql.indexed('events2d', points=_half)}, {sql.directory(2).replace('FROM idx GROUP BY', 'FROM now GROUP BY').replace('boxes AS', f'beg AS (SELECT leaf_id, min({_Z}) AS start_key FROM idx GROUP BY leaf_id), fresh AS (SELECT pid, x0, x1, {_Z} AS key FROM ({sql.load_sql('events2d')}) e WHERE pid % 2 = 1), now AS (SELECT pid, x0, x1, leaf_id FROM idx WHERE pid % 14 <> 0 UNION ALL SELECT pid, x0, x1, coalesce(max(leaf_id), 0) FROM fresh LEFT JOIN beg ON start_key <= key GROUP BY pid, x0, x1), boxes AS', 1)} "
    "SELECT leaf_id, f, round(log_vol, 6) AS log_vol, round(log_dens, 6) AS log_dens FROM dens"
)


def stream_leaf_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and extents of leaves as state; the last state of each leaf."""
    rows = _events(spark, sf_dir).select((F.col("user_id") % 50).cast("long").alias("leaf_id"), F.col("value").alias("x0"))
    sent = st.run_to_end(st.leaf_counters(rows), "update")
    return sent.groupBy("leaf_id").agg(F.max("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))


QUERIES["stream_leaf_counters"] = stream_leaf_counters
ORACLE_SQL["stream_leaf_counters"] = "SELECT CAST(user_id % 50 AS BIGINT) AS leaf_id, count(*) AS n, min(value) AS lo, max(value) AS hi FROM events GROUP BY 1"


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within a day after a click of the same user, both sides streams."""
    return st.run_to_end(st.followed(_events(spark, sf_dir), "click", "purchase"))


QUERIES["stream_stream_join"] = stream_stream_join
ORACLE_SQL["stream_stream_join"] = "SELECT a.user_id, a.event_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 DAY WHERE a.event_type = 'click' AND b.event_type = 'purchase'"


def stream_window_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sample of each day's events, biased by the day's count in cells of value: a grid kept by the stream."""
    cells = _events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w"), F.floor(F.col("value") / 10).alias("cell")).agg(F.count(F.lit(1)).alias("n"))
    held = st.run_to_end(cells, "complete")
    day = held.groupBy(F.col("w.start").alias("day")).agg(F.sum(F.sqrt("n")).alias("mass"))
    chance = held.select(F.col("w.start").alias("day"), "cell", "n").join(day, "day").select("day", "cell", (F.least(F.lit(1.0), 5 / F.col("mass") / F.sqrt("n"))).alias("p"))
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.date_trunc("day", F.col("ts").cast("timestamp")).alias("day"), F.floor(F.col("value") / 10).alias("cell"))
    return events.join(chance, ["day", "cell"]).where(uniform01(7, THIN, "event_id") < F.col("p")).select("event_id")


QUERIES["stream_window_sample"] = stream_window_sample
ORACLE_SQL["stream_window_sample"] = (
    "WITH e AS (SELECT event_id, date_trunc('day', ts) AS day, floor(value / 10) AS cell FROM events), c AS (SELECT day, cell, count(*) AS n FROM e GROUP BY 1, 2), d AS (SELECT day, sum(sqrt(n)) AS mass FROM c GROUP BY 1) "
    f"SELECT event_id FROM e JOIN c USING (day, cell) JOIN d USING (day) WHERE {sql.uniform01_sql(7, THIN, 'event_id')} < least(1.0, 5 / mass / sqrt(n))"
)
