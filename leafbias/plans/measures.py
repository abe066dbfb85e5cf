"""Criteria, cost models and quality measures of samples."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import distinct_hit
from ..sources.points import dims_of
from .spec import IndexStats, SampleSpec

# -- criteria -----------------------------------------------------------------


def within_uniform(sample_slots: DataFrame) -> DataFrame:
    """(leaf_id, chi2, freedom) of draws (leaf_id, f, slot) against equal slots."""
    hits = sample_slots.groupBy("leaf_id", "f", "slot").agg(F.count(F.lit(1)).alias("n"))
    per = hits.groupBy("leaf_id", "f").agg(F.sum("n").alias("total"), F.sum(F.col("n") * F.col("n")).alias("squares"))
    return per.select("leaf_id", (F.col("squares") * F.col("f") / F.col("total") - F.col("total")).alias("chi2"), (F.col("f") - 1).alias("freedom"))


def weight_mass(sample: DataFrame, directory: DataFrame) -> DataFrame:
    """(leaf_id, f, mass): weights of a leaf's draws add up to its fanout on average."""
    held = sample.groupBy("leaf_id").agg(F.sum("weight").alias("mass"))
    return directory.select("leaf_id", "f").join(held, "leaf_id", "left").select("leaf_id", "f", F.coalesce("mass", F.lit(0.0)).alias("mass"))


def bias_slope(expected: DataFrame) -> DataFrame:
    """One row: slope of ln(expected draws / f) over ln(density), which is the exponent where nothing is clipped."""
    return expected.where("expected > 0").agg(F.regr_slope(F.log(F.col("expected") / F.col("f")), F.col("log_dens")).alias("slope"))


def density_order(expected: DataFrame) -> DataFrame:
    """One row: correlation of the ranks of density and expected draws for each point."""
    by = lambda c: F.percent_rank().over(Window.orderBy(c))  # noqa: E731  one row for each leaf of a measured index
    return expected.select(by(F.round("log_dens", 9)).alias("a"), by(F.round(F.col("expected") / F.col("f"), 9)).alias("b")).agg(F.corr("a", "b").alias("rank_corr"))


def size_error(m: int, sizes: list[int]) -> float:
    """Mean of |s - m| / m in per cent."""
    return 100 * sum(abs(s - m) for s in sizes) / (len(sizes) * m) if m and sizes else 0.0


def size_error_theory(m: int) -> float:
    """What the binomial law gives for it, in per cent."""
    return 100 * math.sqrt(2 / (math.pi * m))


# -- cost models: referenced nodes, the root cached ---------------------------------


def cost_descent(stats: IndexStats, m: int, form: str = "derived") -> float:
    """Expected visits of non-root nodes by the early-abort descents for m points.

    "printed" keeps the published base, the average fanout where its share of the maximum
    is meant, and is far off.
    """
    h, beta, d = stats.height, stats.beta, stats.g_avg
    base = beta if form == "derived" else stats.f_avg
    tries = m * base ** (1 - h) / d if d else 0.0
    return tries * sum(beta**i for i in range(h - 1))


def cost_batch(stats: IndexStats, m: int, gross: float | None = None) -> float:
    """Expected distinct nodes of the batched descent, level by level."""
    sizes = stats.sizes
    trials = m / stats.acceptance if gross is None and stats.acceptance else (gross or 0.0)
    total = 0.0
    for n in reversed(sizes[:-1]):
        total += distinct_hit(trials, n)
        trials *= stats.beta
    return total


def cost_pass(stats: IndexStats, m: int, page_bytes: int = 4096, number_bytes: int = 8) -> float:
    """Expected leaves of the leaf pass by averages, and the pages of the directory."""
    t = stats.trials(m)
    f = stats.points / max(1, stats.leaves)
    return stats.leaves * (1 - (1 - min(1.0, f / max(1, stats.points) * stats.g_avg)) ** t) + directory_pages(stats.leaves, page_bytes, number_bytes)


def directory_pages(leaves: int, page_bytes: int = 4096, number_bytes: int = 8) -> int:
    """Pages of the directory: an address, a fanout and a density for each leaf."""
    return math.ceil(3 * leaves * number_bytes / page_bytes)


def touched_exact(directory: DataFrame, spec: SampleSpec, stats: IndexStats) -> DataFrame:
    """One row: expected leaves with a draw, summed over all leaves."""
    p = F.col("f") / float(max(1, stats.points)) * F.col("bias_g")
    return directory.agg(F.sum(-F.expm1(F.lit(float(round(stats.trials(spec.m)))) * F.log1p(-F.least(p, F.lit(1 - 1e-12))))).alias("leaves"))


def model_error(predicted: float, measured: float) -> float:
    return abs(predicted - measured) / measured if measured else 0.0


# -- quality -----------------------------------------------------------------------


def count_correct(found: DataFrame, truth: DataFrame, threshold: float = 0.01, by: list[str] | None = None) -> DataFrame:
    """(by..., nc): true centres with a found centre within ``threshold``, one to one, nearest pairs first.

    Both sides have a few rows for each group.
    """
    import pandas as pd

    by = by or []
    dims = [c for c in found.columns if c[0] == "c" and c[1:].isdigit()]
    away = sum(((F.col(c) - F.col(f"t{c[1:]}")) ** 2 for c in dims), F.lit(0.0))
    pairs = found.crossJoin(F.broadcast(truth)).withColumn("gap", F.sqrt(away)).where(F.col("gap") <= threshold)

    def match(pdf: pd.DataFrame) -> pd.DataFrame:
        used, hit = set(), set()
        for r in pdf.sort_values(["gap", "true_id", "cluster_id"]).itertuples():
            if r.true_id not in hit and r.cluster_id not in used:
                hit.add(r.true_id)
                used.add(r.cluster_id)
        return pd.DataFrame([[*(pdf[b].iloc[0] for b in by), len(hit)]], columns=[*by, "nc"])

    kinds = dict(found.dtypes)
    schema = ", ".join([*[f"{b} {kinds[b]}" for b in by], "nc int"])
    matched = (pairs.groupBy(*by) if by else pairs.withColumn("_all", F.lit("all")).groupBy("_all")).applyInPandas(match, schema)
    if not by:
        return matched
    return found.select(*by).distinct().join(matched, by, "left").select(*by, F.coalesce("nc", F.lit(0)).alias("nc"))


def share_by_truth(sample: DataFrame) -> DataFrame:
    """(true_id, n): sample points of each planted cluster."""
    return sample.groupBy("true_id").agg(F.count(F.lit(1)).alias("n"))


def density_fidelity(directory: DataFrame, indexed: DataFrame, plan) -> DataFrame:
    """One row: correlation of leaf log density and the planted log density at the points, over all points."""
    names = dims_of(indexed)
    total = F.lit(plan.rows - plan.points).cast("double")
    for size, centre, radius in zip(plan.sizes, plan.centres, plan.radii):
        away = sum(((F.col(c) - float(x)) ** 2 for c, x in zip(names, centre)), F.lit(0.0))
        total = total + size / (2 * math.pi) ** (len(names) / 2) / radius ** len(names) * F.exp(-away / (2 * radius * radius))
    return indexed.join(directory.select("leaf_id", "log_dens"), "leaf_id").agg(F.corr("log_dens", F.log(total + 1e-9)).alias("fidelity"))


# -- time --------------------------------------------------------------------------


def timed(work: Callable[[int], DataFrame], path: str, runs: int = 5) -> tuple[float, int]:
    """(mean seconds, rows of the last run); writing the sample counts. ``work`` gets the run's number as seed."""
    seconds, rows = [], 0
    for r in range(runs):
        began = time.perf_counter()
        df = work(r)
        df.write.mode("overwrite").parquet(path)
        seconds.append(time.perf_counter() - began)
        rows = df.sparkSession.read.parquet(path).count()
    return sum(seconds) / len(seconds), rows


def spark_metrics(df: DataFrame) -> dict[str, int]:
    """Runs ``df`` and reads from its plan what Spark counted: rows out, and files, rows and bytes of its scans, exchanged bytes, spill."""
    query = df._jdf.queryExecution()
    rows = query.executedPlan().executeCollect()
    out = {"rows": len(rows), "files": 0, "read_rows": 0, "bytes": 0, "shuffle_bytes": 0, "spill_bytes": 0}
    names = {"numFiles": "files", "filesSize": "bytes", "shuffleBytesWritten": "shuffle_bytes", "spillSize": "spill_bytes"}
    todo = [query.executedPlan()]
    while todo:
        node = todo.pop()
        kind = node.getClass().getSimpleName()
        metrics = node.metrics()
        for name, key in names.items():
            found = metrics.get(name)
            if found.isDefined() and (name != "numFiles" or "Scan" in kind):
                out[key] += found.get().value()
        if "Scan" in kind and metrics.get("numFiles").isDefined() and metrics.get("numOutputRows").isDefined():
            out["read_rows"] += metrics.get("numOutputRows").get().value()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
        elif hasattr(node, "plan") and kind.endswith("QueryStageExec"):
            todo.append(node.plan())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return out
