"""Baselines over flat points: uniform, grid-biased and kernel-biased sampling."""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import ORDER, THIN, uniform01
from ..sources.points import dims_of

#: Kernel centres up to which they are sent to every executor.
MAX_KERNELS = 20_000
#: Kernels up to which meeting all is quicker than looking for near ones; the sums are the same.
FEW = 2_000


def uniform_fixed(points: DataFrame, m: int, seed: int = 7) -> DataFrame:
    """Exactly m points, all equally likely: the m smallest hashes."""
    return points.orderBy(uniform01(seed, ORDER, "pid"), "pid").limit(m)


def uniform_bernoulli(points: DataFrame, m: int, seed: int = 7, n: int | None = None) -> DataFrame:
    """Each point by itself with probability m / N."""
    n = points.count() if n is None else n
    return points.where(uniform01(seed, THIN, "pid") < (m / n if n else 0.0))


def uniform_reservoir(points: DataFrame, m: int, seed: int = 7) -> DataFrame:
    """One pass: each partition keeps the m smallest keys in a heap, and the partitions' heaps merge."""
    columns = points.columns
    keyed = points.withColumn("_key", uniform01(seed, ORDER, "pid"))

    def keep(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        heap: list[tuple] = []
        for pdf in batches:
            for key, pid, row in zip(pdf["_key"], pdf["pid"], pdf.itertuples(index=False, name=None)):
                item = (-key, -pid, row)
                if len(heap) < m:
                    heapq.heappush(heap, item)
                elif heap and item > heap[0]:
                    heapq.heapreplace(heap, item)
        if heap:
            yield pd.DataFrame([x[2] for x in heap], columns=[*columns, "_key"])

    kept = keyed.mapInPandas(keep, ", ".join(f"{c} {t}" for c, t in keyed.dtypes))
    return kept.orderBy("_key", "pid").limit(m).drop("_key")


def cells(points: DataFrame, per_dim: int, slots: int | None = None) -> DataFrame:
    """Points with ``cell``: an equal-width cell, hashed into ``slots`` shared places if given."""
    parts = [F.least(F.lit(per_dim - 1), F.floor(F.col(c) * per_dim)).cast("string") for c in dims_of(points)]
    cell = F.concat_ws(",", *parts)
    if slots:
        cell = (F.conv(F.substring(F.md5(cell), 1, 13), 16, 10).cast("long") % slots).cast("string")
    return points.withColumn("cell", cell)


def grid_biased(points: DataFrame, m: int, e: float = 0.5, per_dim: int = 20, slots: int | None = None, seed: int = 7) -> DataFrame:
    """A point in a cell of n comes with probability alpha / n^e, clipped and rescaled to an expected m.

    Counts are combined before they are shuffled; cells join back on their key.
    """
    placed = cells(points, per_dim, slots)
    counts = placed.groupBy("cell").agg(F.count(F.lit(1)).alias("n"))
    hist = counts.groupBy("n").agg(F.count(F.lit(1)).alias("c")).withColumns({"f": F.col("n") ** -float(e)})
    alpha = _rescaled(hist.select((F.col("n") * F.col("c")).alias("w"), F.col("f").alias("rate")), m)
    p = F.least(F.lit(1.0), F.lit(alpha) * F.col("n") ** -float(e))
    return placed.join(counts, "cell").withColumn("incl_prob", p).where(uniform01(seed, THIN, "pid") < F.col("incl_prob")).withColumn("weight", 1 / F.col("incl_prob")).drop("n")


def _rescaled(rates: DataFrame, m: float, passes: int = 6) -> float:
    """alpha with sum of w min(1, alpha rate) = m, by a few aggregate passes."""
    alpha = None
    for _ in range(passes):
        full = (F.col("rate") * (alpha or 0.0)) >= 1
        r = rates.agg(F.sum(F.when(full, F.col("w")).otherwise(0.0)).alias("one"), F.sum(F.when(full, 0.0).otherwise(F.col("w") * F.col("rate"))).alias("rest")).first()
        if not r["rest"]:
            break
        new = max(0.0, m - (r["one"] or 0.0)) / r["rest"]
        if alpha is not None and abs(new - alpha) <= 1e-12 * new:
            break
        alpha = new
    return alpha or 0.0


def grid_one_pass(points: DataFrame, m: int, e: float = 0.5, per_dim: int = 20, seed: int = 7, slack: float = 3.0) -> DataFrame:
    """One scan: a generous provisional rate by the counts so far in each partition, thinned to m afterwards.

    An approximation: a partition's counts stand for all.
    """
    placed = cells(points, per_dim).withColumn("_u", uniform01(seed, THIN, "pid"))
    columns = placed.columns

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: dict[str, int] = {}
        for pdf in batches:
            rate = []
            for c in pdf["cell"]:
                seen[c] = seen.get(c, 0) + 1
                rate.append(seen[c] ** -e)
            pdf["_rate"] = rate
            yield pdf[pdf["_u"] < pdf["_rate"]][[*columns, "_rate"]]

    kept = placed.mapInPandas(scan, ", ".join(f"{c} {t}" for c, t in placed.dtypes) + ", _rate double")
    return kept.orderBy(F.col("_u") / F.col("_rate"), "pid").limit(m).drop("_u", "_rate", "cell")


def kernel_model(points: DataFrame, k: int = 1000, bw_scale: float = 1.0, seed: int = 11) -> tuple[DataFrame, list[float], int]:
    """(centres, bandwidths, N): a uniform subset and a rule-of-thumb width for each dimension."""
    names = dims_of(points)
    r = points.agg(F.count(F.lit(1)).alias("n"), *[F.stddev_samp(c).alias(c) for c in names]).first()
    if k > MAX_KERNELS:
        raise ValueError(f"at most {MAX_KERNELS} kernels are sent to the executors")
    widths = [max(1e-9, bw_scale * math.sqrt(5) * (r[c] or 0.0) * min(k, max(1, r["n"])) ** (-1 / (len(names) + 4))) for c in names]
    centres = uniform_fixed(points, k, seed).select(F.col("pid").alias("_k"), *[F.col(c).alias(f"_{c}") for c in names])
    return centres, widths, r["n"]


def _bumps(x: np.ndarray, centres: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """Sums of the product bumps of all ``centres`` at the points ``x``, some points at a time."""
    out = np.zeros(len(x))
    step = max(1, (1 << 17) // max(1, len(centres)))  # a block and its temporaries stay in a core's cache
    x, c = x / widths, centres / widths
    for i in range(0, len(x), step):
        value = np.ones((len(x[i : i + step]), len(c)))
        for j in range(len(widths)):
            z = x[i : i + step, j, None] - c[None, :, j]
            z *= z
            np.subtract(1.0, z, out=z)
            np.maximum(z, 0.0, out=z)
            value *= z
        out[i : i + step] = value.sum(axis=1)
    return out * np.prod(0.75 / widths)


def _bumps_near(x: np.ndarray, centres: np.ndarray, widths: np.ndarray, grid: dict[tuple, np.ndarray]) -> np.ndarray:
    """The same, meeting only centres of neighbouring cells in up to three dimensions."""
    keys = min(3, x.shape[1])
    cells, of = np.unique(np.floor(x[:, :keys] / widths[:keys]).astype(np.int64), axis=0, return_inverse=True)
    order = np.argsort(of.ravel(), kind="stable")
    cuts = np.searchsorted(of.ravel()[order], np.arange(len(cells) + 1))
    out, none = np.zeros(len(x)), np.zeros(0, np.int64)
    for k, cell in enumerate(cells.tolist()):
        near = np.concatenate([grid.get(tuple(c + s for c, s in zip(cell, shift)), none) for shift in itertools.product((-1, 0, 1), repeat=keys)])
        if len(near):
            mine = order[cuts[k] : cuts[k + 1]]
            out[mine] = _bumps(x[mine], centres[near], widths)
    return out


def kernel_density(points: DataFrame, k: int = 1000, bw_scale: float = 1.0, seed: int = 11, neighbourhood: str = "all") -> DataFrame:
    """Points with ``density`` from product bumps around the centres.

    The centres, at most ``MAX_KERNELS``, go out as one array, and each batch of points is
    summed where it is: nothing is shuffled or joined. "all" meets every centre, "cells"
    those of neighbouring cells in up to three dimensions.
    """
    names = dims_of(points)
    centres, widths, n = kernel_model(points, k, bw_scale, seed)
    scale = n / max(1, min(k, n))
    at = np.array([[r[f"_{c}"] for c in names] for r in centres.collect()], float).reshape(-1, len(names))  # at most MAX_KERNELS rows
    wide = np.array(widths)
    grid: dict[tuple, np.ndarray] = {}
    if neighbourhood == "cells":
        keys = min(3, len(names))
        for i, c in enumerate(np.floor(at[:, :keys] / wide[:keys]).astype(np.int64).tolist()):
            grid.setdefault(tuple(c), []).append(i)
        grid = {c: np.array(v) for c, v in grid.items()}
    sent = points.sparkSession.sparkContext.broadcast((at, wide, grid))

    @F.pandas_udf("double")
    def density(*coords: pd.Series) -> pd.Series:
        at, wide, grid = sent.value
        x = np.stack([c.to_numpy(float) for c in coords], axis=1)
        return pd.Series((_bumps_near(x, at, wide, grid) if neighbourhood == "cells" else _bumps(x, at, wide)) * scale)

    return points.withColumn("density", density(*names))


def kernel_biased(points: DataFrame, m: int, a: float = 1.0, k: int = 1000, bw_scale: float = 1.0, seed: int = 7, density_col: str | None = None, neighbourhood: str | None = None) -> DataFrame:
    """A point comes with probability alpha density^a, clipped and rescaled; the sum over all points is needed for every a.

    ``density_col`` names a density stored beforehand. For a < 0 densities are floored at the
    smallest positive one.
    """
    # the factor takes some passes over all densities, which are worked out once
    dense = points.withColumnRenamed(density_col, "density") if density_col else kernel_density(points, k, bw_scale, seed + 4, neighbourhood or ("all" if k <= FEW else "cells")).persist()
    floor = (dense.where("density > 0").agg(F.min("density")).first()[0] or 1.0) if a < 0 else 0.0
    rated = dense.withColumn("_rate", F.pow(F.greatest(F.col("density"), F.lit(floor)), F.lit(float(a))))
    alpha = _rescaled(rated.select(F.lit(1.0).alias("w"), F.col("_rate").alias("rate")), m)
    p = F.least(F.lit(1.0), F.lit(alpha) * F.col("_rate"))
    return rated.withColumn("incl_prob", p).where(uniform01(seed, THIN, "pid") < F.col("incl_prob")).withColumn("weight", 1 / F.col("incl_prob")).drop("_rate")
