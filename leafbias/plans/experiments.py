"""The experiment workloads, re-expressed on planted clusters and the given tables."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.baselines import grid_biased, kernel_biased, uniform_fixed
from ..operators.clusterers import cluster
from ..operators.index import build_directory, index_stats, pack_curve, pack_random
from ..operators.samplers import descend_batch, descend_early_abort, leaf_pass, leaf_pass_counts, pick
from ..sources.planted import Plan, one_big, planted, truth
from ..sources.points import dims_of
from . import measures
from .spec import SampleSpec, max_fanout

METHODS = ("pass", "descent", "kernel", "grid", "uniform")
#: Settings of the baselines that suit the planted radii; they are published with every figure.
KERNELS, BANDWIDTH, GRID_CELLS, GRID_EXPONENT = 1000, 0.1, (5, 10, 20, 40), 0.5


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


class Bench:
    """A point set packed once, for any number of samplers."""

    def __init__(self, points: DataFrame, f_max: int | None = None, packing=pack_curve):
        self.points, self.f_max = points, f_max or max_fanout(len(dims_of(points)))
        self.indexed = packing(points, self.f_max).persist()
        self.directories: dict[tuple, tuple] = {}

    def directory(self, spec: SampleSpec):
        key = (spec.a, spec.how, spec.prior)
        if key not in self.directories:
            d = build_directory(self.indexed, spec).persist()
            self.directories[key] = (d, index_stats(d, self.f_max))
        return self.directories[key]

    def sample(self, method: str, spec: SampleSpec, kernels: int = KERNELS, bandwidth: float = BANDWIDTH, per_dim: int = GRID_CELLS[1]) -> DataFrame:
        """(pid, coordinates) by one of ``METHODS`` or "batch"."""
        names = ["pid", *dims_of(self.points)]
        if method == "uniform":
            return uniform_fixed(self.points, spec.m, spec.seed).select(*names)
        if method == "grid":
            return grid_biased(self.points, spec.m, GRID_EXPONENT, per_dim, max(1, self.points.count() // 5), spec.seed).select(*names)
        if method == "kernel":
            return kernel_biased(self.points, spec.m, spec.a, kernels, bandwidth, spec.seed).select(*names)
        if method in ("descent", "batch") and spec.a >= 0:
            spec = replace(spec, norm="q95")  # the densest leaf alone would reject nearly every path
        directory, stats = self.directory(spec)
        if method == "pass":
            return leaf_pass(self.indexed, directory, spec, stats).select(*names)
        draws = descend_early_abort(directory, spec, stats)[0] if method == "descent" else descend_batch(directory, spec, stats)[0]
        return pick(self.indexed, draws, spec.m * 1.5).select(*names)


def truth_table(spark: SparkSession, plan: Plan) -> DataFrame:
    names = [f"t{j}" for j in range(plan.dims)]
    return spark.createDataFrame([(k, *c) for k, c, _, _ in truth(plan)], ", ".join(["true_id int", *[f"{n} double" for n in names]]))


def quality(spark: SparkSession, plan: Plan, shares: list[float], methods: tuple[str, ...] = METHODS, clusterer: str = "scattered_reps", a: float = 1.0, seeds: int = 1, norm: str | None = None, kernels: int = KERNELS, threshold: float = 0.01) -> DataFrame:
    """(method, m_pct, noise_pct, dims, seed, nc): correct clusters found from each method's sample.

    The grid is tried with every number of cells in ``GRID_CELLS``; "grid" is the best of them.
    """
    bench = Bench(planted(spark, plan).drop("true_id").persist())
    parts = []
    for share in shares:
        for seed in range(seeds):
            spec = SampleSpec(round(plan.rows * share / 100), a, 100 + seed, norm)
            tried = [(m, m, GRID_CELLS[1]) for m in methods if m != "grid"] + [(f"grid_{c}", "grid", c) for c in GRID_CELLS if "grid" in methods]
            for label, m, per_dim in tried:
                parts.append(bench.sample(m, spec, kernels, per_dim=per_dim).select(F.lit(label).alias("method"), F.lit(float(share)).alias("m_pct"), F.lit(seed).alias("seed"), *dims_of(bench.points)))
    by = ["method", "m_pct", "seed"]
    found = cluster(union(parts), len(plan.sizes), clusterer, by)
    counted = measures.count_correct(found, truth_table(spark, plan), threshold, by)
    best = counted.groupBy(F.regexp_replace("method", "^grid_.*", "grid").alias("method"), "m_pct", "seed").agg(F.max("nc").alias("nc"))
    return best.select("method", "m_pct", F.lit(float(plan.noise_pct)).alias("noise_pct"), F.lit(plan.dims).alias("dims"), "seed", "nc")


def radii_table(spark: SparkSession, radii: list[tuple[float, float]], share: float = 1.0, methods: tuple[str, ...] = ("pass", "uniform"), **options) -> DataFrame:
    """(wide, narrow, method, nc): how the radii of the large and the small clusters move what is found."""
    rows = [quality(spark, one_big(wide=w, narrow=n), [share], methods, **options).select(F.lit(w).alias("wide"), F.lit(n).alias("narrow"), "method", "seed", "nc") for w, n in radii]
    return union(rows)


def pivoted(rows: DataFrame, column: str) -> DataFrame:
    """Mean NC: a row for each method, a column for each value of ``column``."""
    return rows.groupBy("method").pivot(column).agg(F.round(F.avg("nc"), 2)).orderBy("method")


def noise_table(spark: SparkSession, plan: Plan, noises: list[float], share: float = 2.0, **options) -> DataFrame:
    """NC for each share of noise; clean data takes the exponent for tiny clusters."""
    return union([quality(spark, replace(plan, noise_pct=float(p)), [share], a=-0.5 if p == 0 else 1.0, **options) for p in noises])


def dims_table(spark: SparkSession, plans: list[Plan], share: float = 2.0, **options) -> DataFrame:
    """NC for each number of dimensions, densities normalised by their 95 % value."""
    return union([quality(spark, p, [share], norm="q95", **options) for p in plans])


def size_error_curve(bench: Bench, shares: list[float], seeds: int = 5) -> DataFrame:
    """(m_pct, m, error_pct, theory_pct): how far sample sizes lie from what was asked, mean over seeds."""
    n = bench.points.count()
    rows = []
    for share in shares:
        m = round(n * share / 100)
        directory, stats = bench.directory(SampleSpec(m))
        sizes = [leaf_pass_counts(directory, SampleSpec(m, seed=200 + s), stats).agg(F.sum("draws")).first()[0] for s in range(seeds)]
        rows.append((float(share), m, measures.size_error(m, sizes), measures.size_error_theory(m)))
    return bench.points.sparkSession.createDataFrame(rows, "m_pct double, m long, error_pct double, theory_pct double")


def cost_curve(bench: Bench, shares: list[float], a: float = 1.0, seed: int = 7) -> DataFrame:
    """(method, m_pct, m, predicted, measured, leaf_pct): expected and counted nodes of the three index samplers."""
    n = bench.points.count()
    rows = []
    for share in shares:
        m = round(n * share / 100)
        spec = SampleSpec(m, a, seed, "q95" if a >= 0 else None)
        directory, stats = bench.directory(spec)
        counts = leaf_pass_counts(directory, spec, stats).where("draws > 0").count()
        pages = measures.directory_pages(stats.leaves)
        exact = measures.touched_exact(directory, spec, stats).first()[0]
        rows.append(("pass", share, m, exact + pages, counts + pages, 100 * counts / stats.leaves))
        _, seen = descend_batch(directory, spec, stats)
        met = union(seen).groupBy("level").count().collect() if seen else []
        leaves = sum(r["count"] for r in met if r["level"] == 0)
        rows.append(("batch", share, m, measures.cost_batch(stats, m), sum(r["count"] for r in met), 100 * leaves / stats.leaves))
        _, used = descend_early_abort(directory, spec, stats)
        r = used.agg(F.sum("visits").alias("v"), F.countDistinct("leaf_id").alias("l")).first()
        rows.append(("descent", share, m, measures.cost_descent(stats, m), r["v"] or 0, 100 * r["l"] / stats.leaves))
    return bench.points.sparkSession.createDataFrame([(a_, float(b), c, float(d), int(e), float(f)) for a_, b, c, d, e, f in rows], "method string, m_pct double, m long, predicted double, measured long, leaf_pct double")


def small_cluster_share(spark: SparkSession, plan: Plan, m: int, methods: tuple[str, ...] = ("pass", "uniform"), a: float = 1.0, seed: int = 7) -> DataFrame:
    """(method, true_id, n): points of each planted cluster in the sample."""
    points = planted(spark, plan).persist()
    bench = Bench(points.drop("true_id"))
    labels = points.select("pid", "true_id")
    parts = [measures.share_by_truth(bench.sample(x, SampleSpec(m, a, seed)).join(labels, "pid")).withColumn("method", F.lit(x)) for x in methods]
    return union(parts).select("method", "true_id", "n")


def grouping_matters(spark: SparkSession, plan: Plan) -> DataFrame:
    """(packing, fidelity): leaf densities follow the planted ones only if leaves group neighbours."""
    points = planted(spark, plan).drop("true_id").persist()
    parts = []
    for name, packing in (("curve", pack_curve), ("random", pack_random)):
        bench = Bench(points, packing=packing)
        directory, _ = bench.directory(SampleSpec(1))
        parts.append(measures.density_fidelity(directory, bench.indexed, plan).withColumn("packing", F.lit(name)))
    return union(parts).select("packing", "fidelity")
