"""Indexes, samplers, baselines, clusterers and measures on small inputs."""

from __future__ import annotations

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from leafbias.functions.rng import binomial_inv, distinct_hit, uniform01
from leafbias.operators import baselines, clusterers, index, samplers
from leafbias.plans import measures
from leafbias.plans.spec import IndexStats, SampleSpec, level_sizes, max_fanout
from leafbias.queries.sampling import EXAMPLE
from leafbias.sources import leafstore
from leafbias.sources.planted import one_big, planted
from leafbias.sources.points import from_columns, load


@pytest.fixture(scope="module")
def points(spark):
    return planted(spark, one_big(2, 10.0, 1_500, 60, 4)).drop("true_id").persist()


@pytest.fixture(scope="module")
def packed(points):
    indexed = index.pack_curve(points, 20).persist()
    directory = index.build_directory(indexed, SampleSpec(0, norm="q95")).persist()
    return indexed, directory, index.index_stats(directory, 20)


def test_fanouts():
    assert [max_fanout(d) for d in (2, 3, 5, 8, 10, 12, 15)] == [102, 73, 46, 30, 24, 20, 16]
    assert level_sizes(589, 102) == [589, 6, 1] and level_sizes(1, 5) == [1]


def test_worked_example(spark):
    boxes = spark.createDataFrame([(k, f, float(np.log(f / v))) for k, f, v in EXAMPLE], "leaf_id long, f int, log_dens double")
    d = index.normalise(boxes, 1.0)
    s = index.index_stats(d, 4)
    assert math.isclose(s.trials(4), 324 / 55) and math.isclose(s.acceptance, 55 / 108) and s.height == 2
    g = {r.leaf_id: r.bias_g for r in d.collect()}
    assert all(math.isclose(g[k], v) for k, v in ((0, 2 / 3), (1, 1.0), (2, 2 / 9)))


def test_binomial(spark):
    rows = spark.range(4000).select(binomial_inv(F.lit(200), F.lit(0.4), 3, 1, "id").alias("a"), binomial_inv(F.lit(9), F.lit(0.1), 3, 2, "id").alias("b"), binomial_inv(F.lit(5), F.lit(1.0), 3, 2, "id").alias("one"), binomial_inv(F.lit(5), F.lit(0.0), 3, 2, "id").alias("none"), uniform01(1, 1, "id").alias("u")).toPandas()
    assert abs(rows.a.mean() - 80) < 0.5 and abs(rows.a.var() - 48) < 5
    assert abs(rows.b.mean() - 0.9) < 0.06 and set(rows.one) == {5} and set(rows.none) == {0}
    assert abs(rows.u.mean() - 0.5) < 0.02 and rows.u.between(0, 1).all()
    assert distinct_hit(5, 1) == 1 and math.isclose(distinct_hit(1, 10), 1)


def test_packings_are_dense(points, packed):
    n = points.count()
    for indexed in (packed[0], index.pack_tiles(points, 20), index.pack_random(points, 20), index.pack_curve(points, 20, "hilbert")):
        per = indexed.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("f"), F.min("slot").alias("lo"), F.max("slot").alias("hi")).toPandas()
        assert per.f.sum() == n and per.f.max() <= 20 and (per.hi - per.lo + 1 == per.f).all() and (per.lo == 0).all()
        assert sorted(per.leaf_id) == list(range(len(per)))


def test_expected_size_and_weights(packed):
    indexed, directory, stats = packed
    for a in (-0.5, -0.25, 0.0, 0.5, 1.0):
        spec = SampleSpec(200, a, 3)
        d = index.normalise(directory.drop("dens_norm", "bias_g"), a)
        s = index.index_stats(d, 20)
        assert d.agg(F.max("bias_g")).first()[0] <= 1.0
        total = samplers.expected_draws(d, spec, s).agg(F.sum("expected")).first()[0]
        assert math.isclose(total, 200, rel_tol=1e-9)
    sizes = [samplers.leaf_pass_counts(directory, SampleSpec(200, seed=k), stats).agg(F.sum("draws")).first()[0] for k in range(8)]
    assert abs(np.mean(sizes) - 200) < 4 * math.sqrt(200 / 8)
    mass = measures.weight_mass(samplers.leaf_pass(indexed, directory, SampleSpec(2000, 0.0, 1), index.index_stats(index.normalise(directory.drop("dens_norm", "bias_g"), 0.0), 20)), directory)
    assert mass.count() == stats.leaves


def test_scan_and_directory_agree(spark, packed, tmp_path):
    indexed, directory, stats = packed
    spec = SampleSpec(100, 1.0, 5, "q95")
    a = samplers.leaf_pass(indexed, directory, spec, stats, "scan")
    b = samplers.leaf_pass(indexed, directory, spec, stats)
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0
    leafstore.save(indexed, str(tmp_path / "store"))
    stored = leafstore.load(spark, str(tmp_path / "store"))
    c = samplers.leaf_pass(stored, directory, spec, stats)
    assert c.select(*b.columns).exceptAll(b).count() == 0 and c.count() == b.count()
    leafstore.register(spark)
    hit = spark.read.format("leafstore").load(str(tmp_path / "store")).where("leaf_id in (1, 3)")
    assert hit.count() == indexed.where("leaf_id in (1, 3)").count()


def test_descents(packed):
    indexed, directory, stats = packed
    spec = SampleSpec(150, 1.0, 2, "q95")
    draws, used = samplers.descend_early_abort(directory, spec, stats)
    assert draws.count() == 150 and samplers.pick(indexed, draws, 150).count() == 150
    visits = used.agg(F.sum("visits")).first()[0]
    assert measures.model_error(measures.cost_descent(stats, 150), visits) < 0.35
    net, seen = samplers.descend_batch(directory, spec, stats)
    assert abs(net.count() - 150) < 5 * math.sqrt(150) and len(seen) == stats.height - 1
    assert samplers.top_up(directory, spec, stats, exact=True).count() == 150


def test_single_leaf_is_a_root(spark):
    points = from_columns(spark.range(6).select("id", (F.col("id") * 1.5).alias("v")), "id", "v")
    indexed = index.pack_curve(points, 50)
    d = index.build_directory(indexed)
    s = index.index_stats(d, 50)
    assert (s.leaves, s.height, s.f_root) == (1, 1, 6)
    assert samplers.descend_early_abort(d, SampleSpec(4, 1.0, 1), s)[0].count() == 4
    assert samplers.leaf_pass(indexed, d, SampleSpec(0), s).count() == 0


def test_edges(spark):
    rows = spark.createDataFrame([(1, 0.5, 1.0), (2, None, 1.0), (3, float("nan"), 1.0), (4, float("inf"), 1.0), (5, 0.1, 1.0), (6, 0.1, 1.0)], "pid long, a double, b double")
    points = from_columns(rows, "pid", "a", "b")
    assert sorted(r.pid for r in points.collect()) == [1, 5, 6]
    d = index.build_directory(index.pack_curve(points, 2))
    assert d.where("isnan(log_dens) or log_dens = double('inf')").count() == 0
    with pytest.raises(Exception, match="not finite"):
        from_columns(rows, "pid", "a", "b", on_bad="error").collect()
    with pytest.raises(ValueError):
        SampleSpec(-1)
    empty = index.build_directory(index.pack_curve(points.where("false"), 2))
    assert index.index_stats(empty, 2).points == 0


def test_baselines(points):
    n = points.count()
    assert baselines.uniform_fixed(points, 100).count() == 100
    a, b = baselines.uniform_reservoir(points, 100), baselines.uniform_fixed(points, 100)
    assert a.exceptAll(b).count() == 0
    for e in (0.0, 0.5, 1.0):
        s = baselines.grid_biased(points, 300, e, 8)
        assert abs(s.count() - 300) < 5 * math.sqrt(300)
    k = baselines.kernel_density(points, 60, 0.5, 3)
    c = baselines.kernel_density(points, 60, 0.5, 3, "cells")
    both = k.join(c.select("pid", F.col("density").alias("d2")), "pid")
    assert both.where("abs(density - d2) > 1e-9 * (1 + density)").count() == 0
    assert abs(baselines.kernel_biased(points, 300, 0.0, 60).count() - 300) < 5 * math.sqrt(300)
    assert abs(baselines.uniform_bernoulli(points, 300, n=n).count() - 300) < 5 * math.sqrt(300)


def test_clusterers():
    rng = np.random.default_rng(0)
    centres = np.array([[0.1, 0.1], [0.5, 0.9], [0.9, 0.2], [0.4, 0.4]])
    x = np.concatenate([c + 0.01 * rng.normal(size=(40, 2)) for c in centres])
    for method in clusterers.METHODS.values():
        found = np.array([x[g].mean(axis=0) for g in method(x, 4)])
        assert all(np.linalg.norm(found - c, axis=1).min() < 0.01 for c in centres)


def test_updates(packed):
    indexed, _, _ = packed
    gone = indexed.where("leaf_id = 3").select(F.lit("delete").alias("op"), "pid", "x0", "x1")
    fresh = indexed.where("leaf_id = 5").select(F.lit("insert").alias("op"), (F.col("pid") + 10**6).alias("pid"), "x0", "x1")
    after = index.apply_updates(indexed, gone.unionByName(fresh))
    assert after.where("leaf_id = 3 and pid < 1000000").count() == 0
    calm = indexed.where("leaf_id > 8").select("pid", "leaf_id", "slot")
    assert calm.exceptAll(after.select("pid", "leaf_id", "slot")).count() == 0
    split = index.split_leaves(after, 20)
    per = split.groupBy("leaf_id").count().toPandas()
    assert per["count"].max() <= 20 and sorted(per.leaf_id) == list(range(len(per))) and per["count"].sum() == after.count()


def test_published_forms():
    s = IndexStats(1000, 100, 20, 5, 3, 106, 10.0, 0.25, 250.0)
    assert measures.cost_descent(s, 10) > measures.cost_descent(s, 10, "printed")
    assert samplers.gross_size(SampleSpec(10), s, "printed") < samplers.gross_size(SampleSpec(10), s, "average")
    assert math.isclose(measures.size_error_theory(1000), 2.523, abs_tol=0.001)
    assert math.isclose(index.directory_footprint(10**6, 5, 10**9)["ratio"], 0.15)


def test_recipes(spark, sf):
    for name in ("orders2d", "part2d", "supplier1d", "documents2d", "embed5d"):
        p = load(spark, sf, name)
        assert p.count() > 0 and p.agg(F.min("x0"), F.max("x0")).first() == (0.0, 1.0)


def test_quality_workloads_are_whole(monkeypatch):
    """The registered workloads ask for the published sizes, shares, noise, dimensions, methods, kernels and threshold."""
    from leafbias.plans import experiments as ex
    from leafbias.queries import quality as q

    asked = []

    def quality(spark, plan, shares, methods=ex.METHODS, clusterer="scattered_reps", a=1.0, seeds=1, norm=None, kernels=ex.KERNELS, threshold=0.01):
        asked.append((plan.dims, plan.noise_pct, plan.sizes, tuple(shares), methods, clusterer, kernels, threshold))

    monkeypatch.setattr(ex, "quality", quality)
    monkeypatch.setattr(ex, "union", list)
    sizes, shares = (50_000, *[500] * 8), (1.0, 1.5, 2.0, 3.0, 4.0)
    for name in ("nc_skewed_sizes", "nc_skewed_sizes_closest_pairs", "nc_noise", "nc_dims"):
        q.QUERIES[name](None, "")
    want = [(3, 10.0, sizes, shares, ex.METHODS, c, 3000, 0.01) for c in ("scattered_reps", "closest_pairs")]
    want += [(3, n, sizes, (2.0,), ex.METHODS, "scattered_reps", 1000, 0.01) for n in (0.0, 10.0, 20.0, 30.0, 40.0, 60.0, 80.0)]
    want += [(d, 25.0, sizes, (2.0,), ex.METHODS, "scattered_reps", 1000, 0.01) for d in (5, 8, 10, 12, 15)]
    assert asked == want


def test_quality_at_published_size(spark):
    """50,000 and 8 x 500 points with 10 % noise: one per cent finds the clusters, and no fewer than uniform sampling."""
    from leafbias.plans import experiments as ex

    nc = {r.method: r.nc for r in ex.quality(spark, one_big(), [1.0], ("pass", "grid", "uniform")).collect()}
    assert nc["pass"] >= 8 and nc["pass"] >= nc["uniform"] >= nc["grid"]
