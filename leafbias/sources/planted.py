"""Planted clusters with known centres, a deterministic function of row ordinals.

Ordinals below the sum of the sizes belong to clusters, one after the other; the noise
comes after them and is uniform. Coordinates are rounded to six decimals, so that Spark and
SQL agree.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import PLANT, normal01, normal01_sql, uniform01, uniform01_sql


@dataclass(frozen=True)
class Plan:
    """Sizes, centres and radii of the clusters; noise in per cent of the cluster points."""

    sizes: tuple[int, ...]
    centres: tuple[tuple[float, ...], ...]
    radii: tuple[float, ...]
    noise_pct: float = 0.0
    seed: int = 1

    @property
    def dims(self) -> int:
        return len(self.centres[0])

    @property
    def points(self) -> int:
        return sum(self.sizes)

    @property
    def rows(self) -> int:
        return self.points + round(self.points * self.noise_pct / 100)


def spread_centres(k: int, dims: int, apart: float = 0.25, seed: int = 3) -> tuple[tuple[float, ...], ...]:
    """k centres in [.1, .9]^dims at least ``apart`` from each other."""
    rng, out = np.random.default_rng(seed + 100 * dims + k), []
    for _ in itertools.count():
        c = rng.uniform(0.1, 0.9, dims)
        if all(np.linalg.norm(c - o) >= apart for o in out):
            out.append(np.round(c, 6))
            if len(out) == k:
                return tuple(tuple(float(x) for x in o) for o in out)


def one_big(dims: int = 3, noise_pct: float = 10.0, big: int = 50_000, small: int = 500, clusters: int = 8, wide: float = 0.06, narrow: float = 0.008, seed: int = 1) -> Plan:
    """One large cluster and several small, denser ones."""
    return Plan((big, *[small] * clusters), spread_centres(clusters + 1, dims), (wide, *[narrow] * clusters), noise_pct, seed)


def two(seed: int = 1) -> Plan:
    """50,000 and 1,000 points; the small cluster is twice as dense."""
    return Plan((50_000, 1_000), ((0.65, 0.5), (0.2, 0.5)), (0.12, 0.012), 0.0, seed)


def metro(scale: float = 1.0, seed: int = 1) -> Plan:
    """Three large centres, forty towns and much rural noise."""
    towns = spread_centres(43, 2, 0.07)
    sizes = tuple(round(scale * s) for s in (20_000, 18_000, 15_000, *[600] * 40))
    return Plan(sizes, towns, (0.02, 0.02, 0.02, *[0.006] * 40), 69.0, seed)


#: Keys of a table become ordinals by this prime, so that few keys reach all clusters.
STRIDE = 7919


def planted(spark: SparkSession, plan: Plan, keys: DataFrame | None = None) -> DataFrame:
    """(pid, true_id, x0, ...): pid is the ordinal, true_id -1 is noise.

    With ``keys`` (one column, id) there is a point for each key, whose ordinal follows from it.
    """
    r = F.col("id")
    ends = list(itertools.accumulate(plan.sizes))
    label = F.lit(-1)
    for k in reversed(range(len(ends))):
        label = F.when((r if keys is None else r * STRIDE % plan.rows) < ends[k], k).otherwise(label)
    rows = (spark.range(plan.rows) if keys is None else keys).withColumn("true_id", label)
    cols = []
    for j in range(plan.dims):
        centre = F.element_at(F.array(*[F.lit(c[j]) for c in plan.centres]), F.col("true_id") + 1)
        radius = F.element_at(F.array(*[F.lit(x) for x in plan.radii]), F.col("true_id") + 1)
        own = centre + radius * normal01(plan.seed, PLANT + j, r)
        cols.append(F.round(F.when(F.col("true_id") < 0, uniform01(plan.seed, PLANT + j, r)).otherwise(own), 6).alias(f"x{j}"))
    return rows.select(r.alias("pid"), "true_id", *cols)


def planted_sql(plan: Plan, keys: str | None = None) -> str:
    """DuckDB twin; ``keys`` is a SELECT of r."""
    ends = list(itertools.accumulate(plan.sizes))
    at = "r" if keys is None else f"r * {STRIDE} % {plan.rows}"
    label = "CASE " + " ".join(f"WHEN {at} < {e} THEN {k}" for k, e in enumerate(ends)) + " ELSE -1 END"
    cols = []
    for j in range(plan.dims):
        centre = "CASE true_id " + " ".join(f"WHEN {k} THEN {c[j]!r}" for k, c in enumerate(plan.centres)) + " END"
        radius = "CASE true_id " + " ".join(f"WHEN {k} THEN {x!r}" for k, x in enumerate(plan.radii)) + " END"
        cols.append(f"round(CASE WHEN true_id < 0 THEN {uniform01_sql(plan.seed, PLANT + j, 'r')} ELSE {centre} + {radius} * {normal01_sql(plan.seed, PLANT + j, 'r')} END, 6) AS x{j}")
    return f"SELECT r AS pid, true_id, {', '.join(cols)} FROM (SELECT r, {label} AS true_id FROM {f'range({plan.rows}) t(r)' if keys is None else f'({keys}) t'}) g"


def truth(plan: Plan) -> list[tuple[int, tuple[float, ...], float, int]]:
    """(true_id, centre, radius, size)."""
    return list(zip(range(len(plan.sizes)), plan.centres, plan.radii, plan.sizes))
