"""Two clusterers that judge samples. They see samples only, a few thousand points, in one task."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.points import dims_of

#: Points that one task clusters.
MAX_SAMPLE = 10_000


def _representatives(x: np.ndarray, members: list[int], reps: int, shrink: float) -> np.ndarray:
    pts = x[members]
    mean = pts.mean(axis=0)
    if len(pts) > reps:
        far = [int(((pts - mean) ** 2).sum(axis=1).argmax())]
        gap = ((pts - pts[far[0]]) ** 2).sum(axis=1)
        while len(far) < reps:
            far.append(int(gap.argmax()))
            gap = np.minimum(gap, ((pts - pts[far[-1]]) ** 2).sum(axis=1))
        pts = pts[far]
    return pts + shrink * (mean - pts)


def scattered_reps(x: np.ndarray, k: int, reps: int = 10, shrink: float = 0.3, drop_at: float = 1 / 3, drop_late: int = 4) -> list[list[int]]:
    """Agglomeration by the closest representatives, with small clusters dropped on the way.

    Singletons go when the number of clusters falls to ``drop_at`` of the start, clusters under
    ``drop_late`` members when it falls to 4 k.
    """
    x = np.asarray(x, float)
    n = len(x)
    if n <= k:
        return [[i] for i in range(n)]
    members: list[list[int] | None] = [[i] for i in range(n)]
    held = [x[i : i + 1] for i in range(n)]
    gap = np.sqrt(np.maximum(0, (x * x).sum(1)[:, None] + (x * x).sum(1)[None] - 2 * x @ x.T))
    np.fill_diagonal(gap, np.inf)
    near, near_at = gap.min(axis=1), gap.argmin(axis=1)
    live, first, late = n, int(n * drop_at), max(k + 1, 4 * k)

    def drop(i: int) -> None:
        members[i] = None
        gap[i, :] = gap[:, i] = np.inf
        near[i] = np.inf

    def refresh(rows: np.ndarray) -> None:
        near[rows], near_at[rows] = gap[rows].min(axis=1), gap[rows].argmin(axis=1)

    while live > k:
        if live in (first, late):
            least = 2 if live == first else drop_late
            small = [i for i, m in enumerate(members) if m is not None and len(m) < least]
            small = small[: max(0, live - k)]
            for i in small:
                drop(i)
            live -= len(small)
            rows = np.array([i for i, m in enumerate(members) if m is not None])
            refresh(rows)
            first, late = (-1, late) if live <= first or least == 2 else (first, -1)
            if least != 2:
                late = -1
            continue
        i = int(near.argmin())
        j = int(near_at[i])
        if not np.isfinite(near[i]):
            break
        members[i] = members[i] + members[j]
        held[i] = _representatives(x, members[i], reps, shrink)
        drop(j)
        rows = np.array([r for r, m in enumerate(members) if m is not None and r != i])
        live -= 1
        if not len(rows):
            break
        stack = np.concatenate([held[r] for r in rows])
        owner = np.repeat(np.arange(len(rows)), [len(held[r]) for r in rows])
        d = np.sqrt(((stack[:, None, :] - held[i][None, :, :]) ** 2).sum(axis=2)).min(axis=1)
        low = np.full(len(rows), np.inf)
        np.minimum.at(low, owner, d)
        gap[i, rows] = gap[rows, i] = low
        stale = rows[(near_at[rows] == i) | (near_at[rows] == j)]
        better = rows[low < near[rows]]
        near[better], near_at[better] = gap[better, i], i
        if len(stale):
            refresh(stale)
        refresh(np.array([i]))
        first = -1 if live < first else first
    return [m for m in members if m is not None]


def closest_pairs(x: np.ndarray, k: int, stop: int | None = None, reps: int = 10, shrink: float = 0.3) -> list[list[int]]:
    """Nearest-neighbour components collapse to centres until few are left; then closest representatives merge."""
    x = np.asarray(x, float)
    groups = [[i] for i in range(len(x))]
    stop = stop or max(4 * k, 30)
    while len(groups) > stop:
        c = np.array([x[g].mean(axis=0) for g in groups])
        d = (c * c).sum(1)[:, None] + (c * c).sum(1)[None] - 2 * c @ c.T
        np.fill_diagonal(d, np.inf)
        label = np.arange(len(groups))
        to = d.argmin(axis=1)
        while True:
            new = np.minimum(label, label[to])
            np.minimum.at(new, to, label)
            if np.array_equal(new, label):
                break
            label = new
        merged: dict[int, list[int]] = {}
        for g, at in zip(groups, label):
            merged.setdefault(int(at), []).extend(g)
        if len(merged) < k:
            break
        groups = list(merged.values())
    big = [g for g in groups if len(g) >= 3] if sum(len(g) >= 3 for g in groups) >= k else groups
    held = [_representatives(x, g, reps, shrink) for g in big]
    while len(big) > k:
        best = (np.inf, 0, 1)
        for i in range(len(big)):
            for j in range(i + 1, len(big)):
                d = float(((held[i][:, None] - held[j][None]) ** 2).sum(axis=2).min())
                best = min(best, (d, i, j))
        _, i, j = best
        big[i] = big[i] + big.pop(j)
        held.pop(j)
        held[i] = _representatives(x, big[i], reps, shrink)
    return big


METHODS = {"scattered_reps": scattered_reps, "closest_pairs": closest_pairs}


def cluster(sample: DataFrame, k: int, method: str = "scattered_reps", by: list[str] | None = None, **options) -> DataFrame:
    """(by..., cluster_id, size, c0, c1, ...): found centres, one task for each group of ``by``.

    Samples of over ``MAX_SAMPLE`` distinct points are refused: cluster a sample of them.
    """
    names, by = dims_of(sample), by or []

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf[names].drop_duplicates().to_numpy()
        if len(x) > MAX_SAMPLE:
            raise ValueError(f"a sample of {len(x)} points; at most {MAX_SAMPLE} are clustered in a task")
        x = x[np.lexsort(x.T[::-1])]
        rows = [[*(pdf[b].iloc[0] for b in by), i, len(g), *x[g].mean(axis=0)] for i, g in enumerate(METHODS[method](x, k, **options))]
        return pd.DataFrame(rows, columns=[*by, "cluster_id", "size", *[f"c{j}" for j in range(len(names))]])

    kinds = dict(sample.dtypes)
    schema = ", ".join([*[f"{b} {kinds[b]}" for b in by], "cluster_id int", "size long", *[f"c{j} double" for j in range(len(names))]])
    grouped = sample.groupBy(*by) if by else sample.withColumn("_all", F.lit("all")).groupBy("_all")
    return grouped.applyInPandas(run, schema)


def assign_clusters(points: DataFrame, centres: DataFrame) -> DataFrame:
    """Every point with its nearest centre; the centres are few and sent out."""
    names = dims_of(points)
    away = sum(((F.col(c) - F.col(f"c{j}")) ** 2 for j, c in enumerate(names)), F.lit(0.0))
    joined = points.crossJoin(F.broadcast(centres))
    return joined.groupBy("pid").agg(F.min_by("cluster_id", F.struct(F.round(away, 12), F.col("cluster_id"))).alias("cluster_id"))


def kmeans(points: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """Reference clusterer: (cluster_id, c0, ...)."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    names = dims_of(points)
    model = KMeans(k=k, seed=seed).fit(VectorAssembler(inputCols=names, outputCol="features").transform(points))
    return points.sparkSession.createDataFrame([(i, *map(float, c)) for i, c in enumerate(model.clusterCenters())], ", ".join(["cluster_id int", *[f"c{j} double" for j in range(len(names))]]))
