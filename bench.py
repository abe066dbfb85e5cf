"""Times the headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Samplers run over an index that is there already and write their sample, which counts;
against sample size, number of points and dimensions, with densities stored beforehand and
with everything computed, each beside its baselines. ``holds`` says which published orderings
came out.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

LEAVES_PER_BLOCK = 256


def main() -> None:
    from pyspark.sql import DataFrame, SparkSession
    from pyspark.sql import functions as F

    from leafbias.operators import baselines, index, samplers
    from leafbias.plans.measures import size_error, spark_metrics, timed
    from leafbias.plans.spec import SampleSpec, max_fanout
    from leafbias.sources import leafstore
    from leafbias.sources.planted import one_big, planted
    from leafbias.sources.points import dims_of, load

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus, runs = os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_RUNS", "5"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    work = tempfile.mkdtemp(prefix="leafbias-bench-")
    seconds: dict[str, float] = {}
    notes: dict[str, float] = {}

    def stored(points: DataFrame, tag: str):
        """Store and directory of a point set, read from storage, with the index's statistics."""
        f_max = max_fanout(len(dims_of(points)))
        leafstore.save(index.pack_curve(points, f_max), f"{work}/{tag}", LEAVES_PER_BLOCK)
        indexed = leafstore.load(spark, f"{work}/{tag}")
        leafstore.save_directory(index.build_directory(indexed, SampleSpec(0, norm="q95")), f"{work}/{tag}-dir")
        directory = spark.read.parquet(f"{work}/{tag}-dir")
        return indexed, directory, index.index_stats(directory, f_max)

    def time_of(name: str, work_of, n: int = runs) -> int:
        seconds[name], rows = timed(work_of, f"{work}/out", n)
        return rows

    def three(tag: str, built, m: int) -> None:
        indexed, directory, stats = built
        spec = lambda s: SampleSpec(m, 1.0, 100 + s, "q95")
        rows = time_of(f"pass_{tag}", lambda s: samplers.leaf_pass(indexed, directory, spec(s), stats))
        notes[f"pass_size_error_pct_{tag}"] = size_error(m, [rows])
        time_of(f"batch_{tag}", lambda s: samplers.pick(indexed, samplers.descend_batch(directory, spec(s), stats)[0], m * 1.5))
        time_of(f"descent_{tag}", lambda s: samplers.pick(indexed, samplers.descend_early_abort(directory, spec(s), stats)[0], m * 1.5))

    def kernel_stored(tag: str, points: DataFrame, m: int) -> None:
        baselines.kernel_density(points, 1000, 0.3, 11, "cells").write.mode("overwrite").parquet(f"{work}/dens-{tag}")
        dense = spark.read.parquet(f"{work}/dens-{tag}").withColumnRenamed("density", "stored")
        time_of(f"kernel_stored_{tag}", lambda s: baselines.kernel_biased(dense, m, 1.0, seed=s, density_col="stored"))

    try:
        load(spark, sf_dir, "lineitem3d").repartition(int(cpus)).write.parquet(f"{work}/points3d")  # the table is one file
        points = spark.read.parquet(f"{work}/points3d")
        n = points.count()
        stored(points.limit(5000), "warm")
        began = time.perf_counter()
        whole = stored(points, "store")
        seconds["index_build"] = time.perf_counter() - began
        indexed, directory, stats = whole
        # time against sample size
        for pct in (1, 2, 4):
            three(f"{pct}pct", whole, n * pct // 100)
            spec = SampleSpec(n * pct // 100, 1.0, 100, "q95")
            notes[f"pass_leaf_pct_{pct}"] = 100 * samplers.leaf_pass_counts(directory, spec, stats).where("draws > 0").count() / stats.leaves
        m = n // 50
        # the baselines, and densities stored beforehand or not
        time_of("uniform_2pct", lambda s: baselines.uniform_fixed(points, m, s))
        time_of("grid_2pct", lambda s: baselines.grid_biased(points, m, 0.5, 20, n // 5, s))
        time_of("kernel_2pct", lambda s: baselines.kernel_biased(points, m, 1.0, 1000, 0.3, s), 1)
        kernel_stored("2pct", points, m)
        for tag, partitions in (("", cpus), ("_many_partitions", str(8 * int(cpus)))):  # what a buffer's size stands for here
            spark.conf.set("spark.sql.shuffle.partitions", partitions)
            time_of(f"pass_with_index_build_2pct{tag}", lambda s: samplers.sample_from_points(points, SampleSpec(m, 1.0, 7 + s, "q95"), max_fanout(3)), 1)
        spark.conf.set("spark.sql.shuffle.partitions", cpus)
        # time against the number of points
        for pct in (25, 50):
            some = points.where(F.pmod("pid", F.lit(100)) < pct).persist()
            k = some.count()
            three(f"2pct_n{pct}", stored(some, f"n{pct}"), k // 50)
            kernel_stored(f"2pct_n{pct}", some, k // 50)
            some.unpersist()
        # time against dimensions, 55,000 and 62,500 planted points
        for dims in (2, 5, 8):
            flat = planted(spark, one_big(dims, 10.0)).drop("true_id").persist()
            k = flat.count()
            three(f"2pct_d{dims}", stored(flat, f"d{dims}"), k // 50)
            kernel_stored(f"2pct_d{dims}", flat, k // 50)
            flat.unpersist()
        # a sample that is small beside the number of blocks reads few of them
        small = spark_metrics(samplers.leaf_pass(indexed, directory, SampleSpec(8, 1.0, 5, "q95"), stats))
        notes["rows_read_for_8_points_pct"] = 100 * small["read_rows"] / n
    finally:
        spark.stop()
        shutil.rmtree(work, ignore_errors=True)
    tags = [t[5:] for t in seconds if t.startswith("pass_") and f"batch_{t[5:]}" in seconds]
    holds = {f"pass_under_batch_{t}": seconds[f"pass_{t}"] < seconds[f"batch_{t}"] for t in tags}
    holds |= {f"descent_worst_{t}": seconds[f"descent_{t}"] > max(seconds[f"batch_{t}"], seconds[f"pass_{t}"]) for t in tags}
    holds |= {f"pass_under_stored_kernel_{t}": seconds[f"pass_{t}"] < seconds[f"kernel_stored_{t}"] for t in tags if f"kernel_stored_{t}" in seconds}
    holds["pass_with_index_build_under_kernel"] = seconds["pass_with_index_build_2pct"] < seconds["kernel_2pct"]
    holds["under_half_of_leaves_at_1pct"] = notes["pass_leaf_pct_1"] < 50
    out = {"metric": "sampler seconds, sample write included", "value": round(seconds["pass_2pct"], 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in seconds.items()}}
    print(json.dumps(out | {"notes": {k: round(v, 3) for k, v in notes.items()}, "holds": holds, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
