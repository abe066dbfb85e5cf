"""Uniform, grid-biased and kernel-biased sampling over flat points."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import ORDER, THIN
from ..operators import baselines as bl
from ..sources.points import load, load_sql
from . import sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
M, SEED = 600, 7
_PTS = f"pts AS ({load_sql('lineitem2d')})"
_EVT = f"pts AS ({load_sql('events2d')})"


def uniform_fixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bl.uniform_fixed(load(spark, sf_dir, "lineitem2d"), M, SEED).select("pid")


def uniform_bernoulli(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bl.uniform_bernoulli(load(spark, sf_dir, "lineitem2d"), M, SEED).select("pid")


def uniform_reservoir(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bl.uniform_reservoir(load(spark, sf_dir, "lineitem2d"), M, SEED).select("pid")


for _f in (uniform_fixed, uniform_bernoulli, uniform_reservoir):
    QUERIES[_f.__name__] = _f
_u = sql.uniform01_sql
ORACLE_SQL["uniform_fixed"] = ORACLE_SQL["uniform_reservoir"] = f"WITH {_PTS} SELECT pid FROM pts ORDER BY {_u(SEED, ORDER, 'pid')}, pid LIMIT {M}"
ORACLE_SQL["uniform_bernoulli"] = f"WITH {_PTS} SELECT pid FROM pts WHERE {_u(SEED, THIN, 'pid')} < {float(M)} / (SELECT count(*) FROM pts)"


def _grid(e: float, slots: int | None = None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return bl.grid_biased(load(spark, sf_dir, "events2d"), M, e, 20, slots, SEED).select("pid", F.round("incl_prob", 9).alias("incl_prob"))

    return run


def _grid_sql(e: float, slots: int | None = None) -> str:
    """Rescaling unrolled: each pass fixes the cells whose chance reached one."""
    cell = "concat_ws(',', CAST(CAST(least(19, floor(x0 * 20)) AS BIGINT) AS VARCHAR), CAST(CAST(least(19, floor(x1 * 20)) AS BIGINT) AS VARCHAR))"
    if slots:
        cell = f"CAST(CAST(('0x' || substr(md5({cell}), 1, 13)) AS BIGINT) % {slots} AS VARCHAR)"
    parts = [_EVT, f"c AS (SELECT pid, {cell} AS cell FROM pts)", f"n AS (SELECT cell, count(*) AS n, pow(count(*), {-float(e)}) AS r FROM c GROUP BY cell)", f"a0 AS (SELECT {float(M)} / sum(n * r) AS al FROM n)"]
    for k in range(1, 6):
        parts.append(f"a{k} AS (SELECT coalesce(greatest(0.0, {float(M)} - coalesce(sum(CASE WHEN r * al >= 1 THEN n END), 0)) / nullif(sum(CASE WHEN r * al < 1 THEN n * r END), 0), max(al)) AS al FROM n, a{k - 1})")
    return f"WITH {', '.join(parts)} SELECT pid, round(least(1.0, al * r), 9) AS incl_prob FROM c JOIN n USING (cell), a5 WHERE {_u(SEED, THIN, 'pid')} < least(1.0, al * r)"


for _tag, _e in (("e0", 0.0), ("e05", 0.5), ("e1", 1.0)):
    QUERIES[f"grid_exact_{_tag}"] = _grid(_e)
    ORACLE_SQL[f"grid_exact_{_tag}"] = _grid_sql(_e)
QUERIES["grid_hashed"] = _grid(0.5, 64)
ORACLE_SQL["grid_hashed"] = _grid_sql(0.5, 64)


def grid_one_pass(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bl.grid_one_pass(load(spark, sf_dir, "events2d"), M, 0.5, 20, SEED).select("pid")


QUERIES["grid_one_pass"] = grid_one_pass
K, SCALE = 1000, 1.0


def _kernel_density(near: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return bl.kernel_density(load(spark, sf_dir, "events2d"), K, SCALE, 11, near).select("pid", F.round("density", 2).alias("density"))

    return run


_KDE = (
    f"{_EVT}, w AS (SELECT count(*) AS n, greatest(1e-9, sqrt(5) * stddev_samp(x0) * pow({K}, -1.0 / 6)) AS b0, greatest(1e-9, sqrt(5) * stddev_samp(x1) * pow({K}, -1.0 / 6)) AS b1 FROM pts), "
    "ker AS (SELECT x0 AS k0, x1 AS k1 FROM pts ORDER BY {order}, pid LIMIT {k}), "
    "den AS (SELECT pid, sum(greatest(0, 1 - pow((x0 - k0) / b0, 2)) * 0.75 / b0 * greatest(0, 1 - pow((x1 - k1) / b1, 2)) * 0.75 / b1) * max(n) / {k}.0 AS density FROM pts, ker, w GROUP BY pid)"
)
for _near in ("all", "cells"):
    QUERIES[f"kernel_density_{_near}"] = _kernel_density(_near)
    ORACLE_SQL[f"kernel_density_{_near}"] = f"WITH {_KDE.format(order=_u(11, ORDER, 'pid'), k=K)} SELECT pid, round(density, 2) AS density FROM den"


def kernel_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bl.kernel_biased(load(spark, sf_dir, "events2d"), M, 0.5, K, SCALE, SEED).select("pid", F.round("incl_prob", 7).alias("incl_prob"))


QUERIES["kernel_sample"] = kernel_sample
_steps = [f"k0 AS (SELECT {float(M)} / sum(r) AS al FROM rt)"]
for _k in range(1, 6):
    _steps.append(f"k{_k} AS (SELECT coalesce(greatest(0.0, {float(M)} - count(CASE WHEN r * al >= 1 THEN 1 END)) / nullif(sum(CASE WHEN r * al < 1 THEN r END), 0), max(al)) AS al FROM rt, k{_k - 1})")
ORACLE_SQL["kernel_sample"] = f"WITH {_KDE.format(order=_u(11, ORDER, 'pid'), k=K)}, rt AS (SELECT pid, sqrt(density) AS r FROM den), {', '.join(_steps)} SELECT pid, round(least(1.0, al * r), 7) AS incl_prob FROM rt, k5 WHERE {_u(SEED, THIN, 'pid')} < least(1.0, al * r)"


def kernel_stored_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Density stored beforehand: the scan of all points and the sum for the exponent stay."""
    stored = bl.kernel_density(load(spark, sf_dir, "events2d"), K, SCALE, 11).withColumnRenamed("density", "stored")
    return bl.kernel_biased(stored, M, 0.5, seed=SEED, density_col="stored").select("pid", F.round("incl_prob", 7).alias("incl_prob"))


QUERIES["kernel_stored_density"] = kernel_stored_density
ORACLE_SQL["kernel_stored_density"] = ORACLE_SQL["kernel_sample"]
