"""Structured Streaming: leaf upkeep, windows and reservoirs over events."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import ORDER, uniform01


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A Parquet file or folder as a stream, with the schema of the files; times without a zone take the session's."""
    read = spark.read.parquet(path)
    first = read.inputFiles()[0]
    single = first.rstrip("/").endswith("/" + path.rstrip("/").rsplit("/", 1)[-1])
    folder, glob = path.rstrip("/").rsplit("/", 1) if single else (path, "*.parquet")
    rows = spark.readStream.schema(read.schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", glob).parquet(folder)
    return rows.withColumns({c: F.col(c).cast("timestamp") for c, t in rows.dtypes if t == "timestamp_ntz"})


def run_to_end(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None, checkpoint: str | None = None) -> DataFrame | None:
    """Runs what there is and stops; results lie as Parquet in the shared folder, never on the driver, unless ``each`` takes the batches.

    A batch is written under its number, so that a replay overwrites it. In mode "complete" the last one holds all, and alone stays.
    """
    from ..sources.workdir import fresh_path

    spark, path, seen = stream.sparkSession, None if each else fresh_path(stream.sparkSession, "stream"), set()

    def write(batch: DataFrame, number: int) -> None:
        at = f"{path}/batch={0 if mode == 'complete' else number}"
        batch.write.mode("overwrite").parquet(at)
        seen.add(at)

    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        writer = writer.option("checkpointLocation", checkpoint)
    writer.foreachBatch(each or write).start().awaitTermination()
    if each:
        return None
    return spark.read.schema(stream.schema).parquet(*sorted(seen)) if seen else spark.createDataFrame([], stream.schema)


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events and their mean in tumbling or sliding windows, with a watermark."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("mean"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(events: DataFrame, late: str | None = None) -> DataFrame:
    """One row of each event_id, however late. With ``late`` the state is bounded: rows behind the watermark are dropped, and copies further apart may stay."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if late else events.dropDuplicates(["event_id"])


class DirectoryKeeper:
    """Keeps points and directory of leaves over micro-batches of inserts and deletes.

    Both are logs of versions. A version holds the touched leaves only: all their points,
    and their rows of the directory; what is current of a leaf is its last version. A micro-batch
    is the version of its number, and its directory is written last, so that a batch that is
    replayed is skipped if it was finished and written again if not. The highest density ever
    seen stays the normaliser. Leaves keep their curve ranges; a leaf that lost all its points
    keeps its start with a count of zero.
    """

    def __init__(self, indexed: DataFrame, path: str, bias: float = 1.0):
        from ..operators.index import leaf_starts

        self.spark, self.path, self.bias = indexed.sparkSession, path.rstrip("/"), bias
        self.columns = [c for c in indexed.columns if c != "block_id"]
        if not self._done(0):
            indexed.select(self.columns).write.mode("overwrite").parquet(f"{self.path}/points/version=0")
            self._close(0, self.spark.read.parquet(f"{self.path}/points/version=0"), leaf_starts(indexed))

    def _done(self, version: int) -> bool:
        from ..sources.workdir import exists

        return exists(self.spark, f"{self.path}/directory/version={version}/_SUCCESS")

    def _close(self, version: int, points: DataFrame, starts: DataFrame) -> None:
        """Writes the directory rows of the leaves in ``starts`` (leaf_id, start_key), whose points are ``points``."""
        from ..operators.index import leaf_boxes, leaf_density

        dens = leaf_density(leaf_boxes(points)).join(starts, "leaf_id", "right").withColumn("f", F.coalesce("f", F.lit(0)))
        dens.repartition(1 if version else 8).sortWithinPartitions("leaf_id").write.mode("overwrite").parquet(f"{self.path}/directory/version={version}")

    @property
    def log(self) -> DataFrame:
        """The last row of every leaf, with its version."""
        rows = self.spark.read.parquet(f"{self.path}/directory")
        held = [c for c in rows.columns if c not in ("leaf_id", "version")]
        last = rows.groupBy("leaf_id").agg(F.max_by(F.struct(*held, "version"), "version").alias("r"))
        return last.select("leaf_id", "r.*")

    @property
    def points(self) -> DataFrame:
        """Current points: those of each leaf's last version."""
        rows = self.spark.read.parquet(f"{self.path}/points")
        return rows.join(self.log.select("leaf_id", "version"), ["leaf_id", "version"], "left_semi").select(self.columns)

    @property
    def directory(self) -> DataFrame:
        """Current directory, biased against the highest density of any version."""
        highest = self.spark.read.parquet(f"{self.path}/directory").agg(F.max("log_dens").alias("_top"))
        rows = self.log.where("f > 0").drop("start_key", "version").crossJoin(F.broadcast(highest))  # one row
        relative = F.col("log_dens") - F.col("_top")
        return rows.withColumn("dens_norm", F.exp(relative)).withColumn("bias_g", F.least(F.lit(1.0), F.exp(self.bias * relative))).drop("_top")

    def apply(self, ops: DataFrame, batch: int = 0) -> None:
        """One micro-batch of (op, pid, x0, ...); a batch number that is finished is skipped."""
        from ..operators.index import touched_leaves

        version = batch + 1
        if self._done(version):
            return
        starts = self.log.select("leaf_id", "start_key")
        moved, touched = touched_leaves(self.points, ops, starts)
        moved.select(self.columns).write.mode("overwrite").parquet(f"{self.path}/points/version={version}")
        hit = starts.join(touched, "leaf_id", "left_semi")
        self._close(version, self.spark.read.parquet(f"{self.path}/points/version={version}"), hit)


def leaf_counters(ops: DataFrame) -> DataFrame:
    """(leaf_id, n, lo, hi): counts and box of each leaf's inserts so far, kept as state of a stream of (leaf_id, x0).

    Every micro-batch sends the new state of the leaves that it touched.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, lo, hi = state.get if state.exists else (0, float("inf"), float("-inf"))
        for pdf in batches:
            n, lo, hi = n + len(pdf), min(lo, float(pdf["x0"].min())), max(hi, float(pdf["x0"].max()))
        state.update((n, lo, hi))
        yield pd.DataFrame({"leaf_id": [key[0]], "n": [n], "lo": [lo], "hi": [hi]})

    schema = "leaf_id long, n long, lo double, hi double"
    return ops.groupBy("leaf_id").applyInPandasWithState(update, schema, "n long, lo double, hi double", "update", "NoTimeout")


def followed(events: DataFrame, first: str, then: str, within: str = "1 day", late: str = "1 day") -> DataFrame:
    """(user_id, event_id, next_id): stream-stream join of two kinds of events of a user, the second within ``within`` after the first."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id"), F.col("event_id"), F.col("ts").alias("ts_a")).withWatermark("ts_a", late)
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("_user"), F.col("event_id").alias("next_id"), F.col("ts").alias("ts_b")).withWatermark("ts_b", late)
    on = (F.col("user_id") == F.col("_user")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on).select("user_id", "event_id", "next_id")


def stream_reservoir(events: DataFrame, m: int, seed: int = 7) -> Callable[[DataFrame, int], None]:
    """A batch function that keeps the m smallest hashes seen so far in ``keep.rows``."""

    def keep(batch: DataFrame, number: int) -> None:
        mine = batch.select("event_id", uniform01(seed, ORDER, "event_id").alias("key")).orderBy("key", "event_id").limit(m).collect()  # at most m rows
        keep.rows = sorted({(r["key"], r["event_id"]) for r in mine} | set(keep.rows))[:m]

    keep.rows = []
    return keep
