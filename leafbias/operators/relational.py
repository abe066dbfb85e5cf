"""Joins that Spark lacks, and the SQL surface."""

from __future__ import annotations

import hashlib
import math

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import DoubleType

from ..functions.rng import ABORT, CHILD, COUNT, SLOT, binomial_np, uniform01_np
from ..plans.spec import level_sizes


def as_of(left: DataFrame, right: DataFrame, keys: list[str], order: list[str], values: list[str]) -> DataFrame:
    """Each left row with the last right row of its keys that isn't after it: one union and one window, no pairs."""
    marked = left.select("*", *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values], F.lit(1).alias("_side"))
    carried = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in (*keys, *order)]
    other = right.select(*keys, *order, *carried, *values, F.lit(0).alias("_side"))
    w = Window.partitionBy(*keys).orderBy(*order, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    filled = marked.unionByName(other).withColumns({v: F.last(v, ignorenulls=True).over(w) for v in values})
    return filled.where("_side = 1").drop("_side")


def range_join(points: DataFrame, boxes: DataFrame, coord: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points with lo <= coord < hi: boxes enter the cells they touch, points their own, then the exact test."""
    cut = boxes.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    placed = points.withColumn("_cell", F.floor(F.col(coord) / width))
    return placed.join(cut, "_cell").where((F.col(coord) >= F.col(lo)) & (F.col(coord) < F.col(hi))).drop("_cell")


def interval_join(a: DataFrame, b: DataFrame, key: str, ts: str, days: int) -> DataFrame:
    """Pairs of one key with ts_a < ts_b <= ts_a + days: b enters its own slice of time, a the two that it reaches."""
    size = days * 86_400_000_000
    left = a.select(F.col(key), F.unix_micros(F.col(ts).cast("timestamp")).alias("_a")).withColumn("_slice", F.explode(F.array(F.floor(F.col("_a") / size), F.floor(F.col("_a") / size) + 1)))
    right = b.select(F.col(key), F.unix_micros(F.col(ts).cast("timestamp")).alias("_b")).withColumn("_slice", F.floor(F.col("_b") / size))
    return left.join(right, [key, "_slice"]).where((F.col("_b") > F.col("_a")) & (F.col("_b") <= F.col("_a") + size)).drop("_slice")


def _places(points: DataFrame, names: list[str]) -> DataFrame:
    """Distinct places with the two smallest pids there (``_second`` null where there is one point only)."""
    upto = Window.partitionBy(*names).orderBy("pid")
    two = points.select("pid", *names).withColumn("_n", F.row_number().over(upto)).where("_n <= 2")
    return two.groupBy(*names).agg(F.min("pid").alias("_first"), F.max(F.when(F.col("_n") == 2, F.col("pid"))).alias("_second"))


def _nearest_of_points(points: DataFrame, names: list[str], best: DataFrame) -> DataFrame:
    """(pid, pid2) from the nearest other place of each place: (names..., _first, _second, m), m null or a struct of gap and pid2."""
    copy = F.when(F.col("pid") == F.col("_first"), F.col("_second")).otherwise(F.col("_first"))
    own = F.when(F.col("_second").isNotNull(), F.struct(F.lit(0.0).alias("gap"), copy.alias("pid2")))
    found = points.select("pid", *names).join(best, names).select("pid", F.least(own, F.col("m")).alias("m"))
    return found.where("m is not null").select("pid", F.col("m.pid2").alias("pid2"))


def nearest_on_line(points: DataFrame, coord: str, pieces: int = 64) -> DataFrame:
    """(pid, pid2): the nearest other point along one coordinate; of equal ones the smallest pid.

    Places are ranked by the exact global order, and each meets its neighbours, then those
    beyond as long as any is as near. Copies are met within their place.
    """
    from .index import global_rank

    ranked = global_rank(_places(points, [coord]), coord, pieces=pieces).persist()
    other = lambda k: ranked.select(F.col("_first").alias("pid2"), F.col(coord).alias("_y"), F.explode(F.array(F.col("rank") - k, F.col("rank") + k)).alias("rank"))
    gap = F.round(F.abs(F.col(coord) - F.col("_y")), 12)
    best = ranked.join(other(1), "rank").groupBy("rank").agg(F.min(F.struct(gap.alias("gap"), F.col("pid2"))).alias("m")).persist()
    found, step = best, 2
    while True:
        tied = ranked.join(other(step), "rank").select("rank", F.struct(gap.alias("gap"), F.col("pid2")).alias("t"))
        tied = tied.join(best.select("rank", F.col("m.gap").alias("_g")), "rank").where(F.col("t.gap") == F.col("_g")).select("rank", F.col("t").alias("m")).persist()
        if tied.isEmpty():
            break
        found, step = found.unionByName(tied), step + 1
    m = found.groupBy("rank").agg(F.min("m").alias("m"))
    return _nearest_of_points(points, [coord], ranked.join(m, "rank", "left").drop("rank"))


def nearest_in_plane(points: DataFrame, per_dim: int | None = None) -> DataFrame:
    """(pid, pid2): the nearest other point in all dimensions; of equal ones the smallest pid.

    Places meet those of their own cell and of the ones around it. What is nearer than a
    cell is wide is settled; the rest goes on with cells twice as wide, until one covers
    everything. Cells are as many as give each about four places. Copies are met within their place.
    """
    names = [c for c in points.columns if c[0] == "x" and c[1:].isdigit()]
    places = _places(points, names).persist()
    per_dim = per_dim or max(1, math.ceil((places.count() / 4) ** (1 / len(names))))
    cell = {f"_g{j}": F.least(F.lit(per_dim - 1), F.floor(F.col(c) * per_dim)) for j, c in enumerate(names)}
    keys = list(cell)
    open_, wide, done = places.select("_first", *names), 1, []
    other = places.select(F.col("_first").alias("pid2"), *names).withColumns(cell).select("pid2", *[F.col(c).alias(f"_{c}") for c in names], *keys)
    away = sum(((F.col(c) - F.col(f"_{c}")) ** 2 for c in names), F.lit(0.0))
    while True:
        reach, theirs = open_.withColumns(cell), other
        for k in keys:
            theirs = theirs.withColumn(k, F.floor(F.col(k) / wide))
            reach = reach.withColumn(k, F.floor(F.col(k) / wide)).withColumn(k, F.explode(F.sequence(F.col(k) - 1, F.col(k) + 1)))
        best = reach.join(theirs, keys).where("_first <> pid2").groupBy("_first").agg(F.min(F.struct(F.round(away, 12).alias("gap"), F.col("pid2").alias("pid2"))).alias("m")).persist()
        if wide >= per_dim:
            done.append(best)
            break
        settled = best.where(F.col("m.gap") < F.lit((wide / per_dim) ** 2 - 1e-12))  # what rounds to the same isn't beyond
        done.append(settled)
        open_ = open_.join(settled.select("_first"), "_first", "left_anti").persist()
        if open_.isEmpty():
            break
        wide *= 2
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    return _nearest_of_points(points, names, places.join(out, "_first", "left"))


def theta_pairs(small: DataFrame, other: DataFrame, low: str, high: str) -> DataFrame:
    """Pairs with ``low`` of the first below ``high`` of the second; the first has to be small, and is sent out."""
    return other.join(F.broadcast(small), F.col(low) < F.col(high))


@udtf(returnType="leaf_id: bigint, draw_no: int, slot: int")
class LeafPass:
    """The leaf pass over a directory in SQL: leaf_pass(TABLE(SELECT leaf_id, f, bias_g ...), trials, points, seed)."""

    def eval(self, leaf: Row, trials: int, points: int, seed: int):
        import numpy as np

        key = np.array([leaf["leaf_id"]])
        draws = int(binomial_np(np.array([trials]), np.array([leaf["f"] / float(points) * leaf["bias_g"]]), seed, COUNT, key)[0])
        for k in range(1, draws + 1):
            yield leaf["leaf_id"], k, int(uniform01_np(seed, SLOT, key, np.array([k]))[0] * leaf["f"])


@udtf(returnType="iter: bigint, visits: int, leaf_id: bigint")
class TreeDescent:
    """Early-abort paths above the leaves: tree_descent(leaves, f_max, seed, first, count), or with a fixed height as the last."""

    def eval(self, leaves: int, f_max: int, seed: int, first: int, count: int, height: int | None = None):
        import numpy as np

        sizes = level_sizes(leaves, f_max, height)
        at = lambda stream, i, level: float(uniform01_np(seed, stream, np.array([i]), np.array([level]))[0])
        for i in range(first, first + count):
            node, visits = 0, 0
            for level in range(len(sizes) - 1, 0, -1):
                fan = sizes[level - 1] if level == len(sizes) - 1 else min(f_max, sizes[level - 1] - node * f_max)
                node = node * f_max + int(at(CHILD, i, level) * fan)
                visits += 1
                if level > 1 and at(ABORT, i, level) > min(f_max, sizes[level - 2] - node * f_max) / f_max:
                    node = None
                    break
            yield i, visits, node


@F.pandas_udf(DoubleType())
def weighted_median(value: pd.Series, weight: pd.Series) -> float:
    """The smallest value at which half of the weight is reached."""
    order = value.argsort(kind="stable")
    upto = weight.iloc[order].cumsum()
    return float(value.iloc[order][(upto >= upto.iloc[-1] / 2 - 1e-12).to_numpy()].iloc[0]) if len(value) else None


@udtf(returnType="leaf_id: bigint, draw_no: int, slot: int")
class LeafDraws:
    """Draws with replacement of one leaf: leaf_draws(leaf_id, f, draws, seed)."""

    def eval(self, leaf_id: int, f: int, draws: int, seed: int):
        for k in range(1, draws + 1):
            u = int(hashlib.md5(f"{seed}|2|{leaf_id}|{k}".encode()).hexdigest()[:13], 16) / 2**52
            yield leaf_id, k, int(u * f)


def register(spark: SparkSession) -> None:
    """Makes the table functions known to SQL."""
    spark.udtf.register("leaf_draws", LeafDraws)
    spark.udtf.register("leaf_pass", LeafPass)
    spark.udtf.register("tree_descent", TreeDescent)
    spark.udf.register("weighted_median", weighted_median)
