"""Leaf stores of any block size, global ranks, quantiles, other packings, and upkeep over replayed batches."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from leafbias.operators import index, samplers
from leafbias.plans import measures
from leafbias.plans.spec import SampleSpec
from leafbias.sources import leafstore
from leafbias.sources.planted import one_big, planted
from leafbias.streaming import DirectoryKeeper


@pytest.fixture(scope="module")
def points(spark):
    return planted(spark, one_big(2, 10.0, 1_500, 60, 4)).drop("true_id").persist()


@pytest.fixture(scope="module")
def indexed(points):
    return index.pack_curve(points, 20).persist()


def test_fetch_over_any_block_size(spark, indexed, tmp_path):
    hits = indexed.select("leaf_id").distinct().where("leaf_id % 5 = 2")
    want = indexed.join(hits, "leaf_id", "left_semi").count()
    for per in (1, 3, 16, 1024):
        leafstore.save(indexed, f"{tmp_path}/s{per}", per)
        store = leafstore.load(spark, f"{tmp_path}/s{per}")
        assert leafstore.leaves_per_block(store) == per
        assert leafstore.fetch_leaves(store, hits).count() == want == leafstore.fetch_leaves(store, hits, 50).count()
    plain = spark.read.parquet(f"{tmp_path}/s3")  # without the layout nothing is pruned, and nothing lost
    assert leafstore.leaves_per_block(plain) is None and leafstore.fetch_leaves(plain, hits).count() == want


def test_blocks_are_pruned(spark, indexed, tmp_path):
    leafstore.save(indexed, f"{tmp_path}/store", 4)
    leafstore.save_directory(index.build_directory(indexed), f"{tmp_path}/directory")
    store, directory = leafstore.load(spark, f"{tmp_path}/store"), spark.read.parquet(f"{tmp_path}/directory")
    stats = index.index_stats(directory, 20)
    met = measures.spark_metrics(samplers.leaf_pass(store, directory, SampleSpec(6, 1.0, 5), stats))
    assert 0 < met["read_rows"] < indexed.count() / 2


@pytest.mark.parametrize("parts", [1, 4, 13])
def test_global_rank(spark, monkeypatch, parts):
    rows = [(i, (i * 7919) % 5 if i % 9 else None, float((i * 104729) % 11)) for i in range(900)]
    df = spark.createDataFrame(rows, "pid long, a long, b double").repartition(parts)
    want = {r[0]: k for k, r in enumerate(sorted(rows, key=lambda r: (r[1] is not None, r[1] or 0, r[2], r[0])))}
    for size in (10**6, 50):  # one piece, and pieces that cut within ties
        monkeypatch.setattr(index, "PIECE_ROWS", size)
        assert {r.pid: r["rank"] for r in index.global_rank(df, "a", "b", "pid").collect()} == want
    assert index.global_rank(df.where("false"), "a", "pid").count() == 0


def test_exact_quantile(spark, monkeypatch):
    x = np.random.default_rng(4).normal(size=5000)
    df = spark.createDataFrame([(float(v),) for v in x], "v double")
    for whole in (10**6, 100):
        monkeypatch.setattr(index, "WHOLE", whole)
        for q in (0.05, 0.5, 0.95):
            assert np.isclose(index.exact_quantile(df, "v", q, "z").first().z, np.quantile(x, q), rtol=1e-12)
    assert index.exact_quantile(df.limit(1), "v", 0.95, "z").first().z == df.limit(1).first().v


def test_other_packings(points):
    n = points.count()
    grown = index.pack_insert(points, 20, region_points=600).groupBy("leaf_id").count().toPandas()
    assert grown["count"].sum() == n and grown["count"].max() <= 20 and sorted(grown.leaf_id) == list(range(len(grown)))
    boxes = index.pack_minskew(points, 40)
    per = boxes.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("f"), F.max("slot").alias("top")).toPandas()
    assert per.f.sum() == n and (per.top + 1 == per.f).all() and sorted(per.leaf_id) == list(range(len(per))) and 20 < len(per) <= 40
    # cut where counts differ, boxes hold more even cells than as many boxes of an even grid
    rng = np.random.default_rng(1)
    cells = {(int(i), int(j)): int(n) for i, j, n in zip(*np.unravel_index(range(144), (12, 12)), np.where(rng.random(144) < 0.1, 500, rng.integers(0, 9, 144)))}

    def loss(of):
        return sum(np.var([cells[c] for c in cells if of[c] == k]) * sum(of[c] == k for c in cells) for k in set(of.values()))

    cut = index.skew_cuts(cells, 12, 2, 16)
    assert len(set(cut.values())) == 16 and set(cut) == set(cells)
    assert loss(cut) < 0.6 * loss({(i, j): i // 3 * 4 + j // 3 for i, j in cells})


def test_condense(indexed):
    thin = indexed.where("leaf_id % 4 <> 0 or slot < 3")
    out = index.condense_leaves(thin, 20)
    per = out.groupBy("leaf_id").count().toPandas()
    assert per["count"].sum() == thin.count() and per["count"].max() <= 20
    assert (per["count"] < 8).sum() < (thin.groupBy("leaf_id").count().toPandas()["count"] < 8).sum() / 4
    assert sorted(r.pid for r in out.collect()) == sorted(r.pid for r in thin.collect())


def test_batched_descent_holds_nodes(indexed):
    """Rows are nodes, not trials; counts of a level add up to what reached it."""
    directory = index.build_directory(indexed, SampleSpec(0, norm="q95"))
    stats = index.index_stats(directory, 20)
    spec = SampleSpec(4000, 1.0, 3, "q95")
    net, seen = samplers.descend_batch(directory, spec, stats)
    total = round(samplers.gross_size(spec, stats))
    assert seen[0].agg(F.sum("reached")).first()[0] == total
    assert seen[-1].count() <= stats.leaves and total > 10 * stats.leaves
    assert abs(net.count() - 4000) < 5 * 4000**0.5
    # the split over children is even: a chi-square over leaves under equal parents
    reach = seen[-1].where(f"node < {stats.leaves // 20 * 20}").toPandas()
    assert reach.groupby(reach.node // 20).reached.apply(lambda r: ((r - r.mean()) ** 2).sum() / r.mean()).mean() < 2 * 19


def test_keeper_survives_replays(spark, indexed, tmp_path):
    keeper = DirectoryKeeper(indexed, str(tmp_path / "keeper"))
    fresh = indexed.where("leaf_id = 7").select(F.lit("insert").alias("op"), (F.col("pid") + 10**7).alias("pid"), "x0", "x1")
    gone = indexed.where("leaf_id = 3").select(F.lit("delete").alias("op"), "pid", "x0", "x1")
    keeper.apply(fresh, 0)
    keeper.apply(gone, 1)
    before = sorted(map(tuple, keeper.points.select("pid", "leaf_id", "slot").collect()))
    for batch, ops in ((0, fresh), (1, gone)):
        keeper.apply(ops, batch)
        assert sorted(map(tuple, keeper.points.select("pid", "leaf_id", "slot").collect())) == before
    again = DirectoryKeeper(indexed, str(tmp_path / "keeper"))  # a driver started anew goes on
    assert sorted(map(tuple, again.points.select("pid", "leaf_id", "slot").collect())) == before
    assert again.points.where("leaf_id = 3").count() == 0 and again.directory.where("leaf_id = 3").count() == 0
    rebuilt = index.leaf_density(index.leaf_boxes(again.points)).select("leaf_id", "f", F.round("log_dens", 9))
    held = again.directory.select("leaf_id", "f", F.round("log_dens", 9))
    assert held.exceptAll(rebuilt).count() == 0 and rebuilt.exceptAll(held).count() == 0
    # a version holds touched leaves only
    assert spark.read.parquet(f"{tmp_path}/keeper/points/version=1").select("leaf_id").distinct().count() <= 3
    once = spark.read.parquet(f"{tmp_path}/keeper/directory")
    assert once.agg(F.max("log_dens")).first()[0] >= held.agg(F.max(F.col("f") * 0)).first()[0]


def test_bucketed_join_moves_nothing(spark, indexed, tmp_path):
    a = leafstore.save_bucketed(indexed.select("leaf_id", "x0"), "bucketed_points", f"{tmp_path}/a", 4)
    b = leafstore.save_bucketed(index.leaf_boxes(indexed), "bucketed_boxes", f"{tmp_path}/b", 4)
    joined = a.join(b.hint("merge"), "leaf_id")
    assert joined.count() == indexed.count()
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    for t in ("bucketed_points", "bucketed_boxes"):
        spark.sql(f"DROP TABLE {t}")


def test_nearest_in_plane(spark):
    from leafbias.operators.relational import nearest_in_plane

    x = np.random.default_rng(6).random((200, 2)) ** 3
    x[:5] = x[5:10]  # ties
    df = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(x)], "pid long, x0 double, x1 double")
    gap = np.round(((x[:, None] - x[None]) ** 2).sum(-1), 12)
    np.fill_diagonal(gap, 9)
    for per_dim in (4, 64):
        assert {r.pid: r.pid2 for r in nearest_in_plane(df, per_dim).collect()} == dict(enumerate(gap.argmin(axis=1).tolist()))


def test_nearest_on_line_with_copies(spark):
    """Copies, equal distances on both sides, and places that round to the same: the smallest pid of all."""
    from leafbias.operators.relational import nearest_on_line

    x = [0.0, 0.5, 0.5, 1.0, 0.5, 0.25, 0.75, 0.5, 0.1, 0.1 + 1e-14, 0.1 + 2e-14, 0.4, 1.0]
    pid = [40, 7, 9, 3, 5, 20, 21, 6, 33, 32, 31, 30, 2]
    df = spark.createDataFrame(list(zip(pid, x)), "pid long, x0 double")
    brute = {p: min((round(abs(a - b), 12), q) for q, b in zip(pid, x) if q != p)[1] for p, a in zip(pid, x)}
    assert {r.pid: r.pid2 for r in nearest_on_line(df, "x0", 3).collect()} == brute


def test_nearest_in_plane_with_copies(spark):
    """Many copies of few places: they are met once, and no pairs of copies are made."""
    from leafbias.operators.relational import nearest_in_plane

    rng = np.random.default_rng(5)
    xy = np.concatenate([np.round(rng.random((30, 2)), 1).repeat(20, axis=0), [[0.0, 0.0], [1.0, 1.0]], np.round(rng.random((60, 2)), 3)])
    pid = rng.permutation(len(xy))
    df = spark.createDataFrame([(int(p), float(a), float(b)) for p, (a, b) in zip(pid, xy)], "pid long, x0 double, x1 double")
    gap = np.round(((xy[:, None] - xy[None]) ** 2).sum(axis=2), 12)
    np.fill_diagonal(gap, np.inf)
    brute = {int(p): int(min(pid[np.flatnonzero(g == g.min())])) for p, g in zip(pid, gap)}
    assert {r.pid: r.pid2 for r in nearest_in_plane(df).collect()} == brute
    alone = spark.createDataFrame([(k, 0.3, 0.3) for k in range(5_000)], "pid long, x0 double, x1 double")
    assert {(r.pid, r.pid2) for r in nearest_in_plane(alone).collect()} == {(0, 1), *((k, 0) for k in range(1, 5_000))}


@pytest.mark.parametrize("name", ["stream_sessions", "stream_deduplicated"])
def test_streams_end_in_storage(spark, sf, name):
    """Results of streams are files that tasks read, no table in the driver's memory."""
    from leafbias.queries import streams

    assert streams.QUERIES[name](spark, sf).inputFiles()


def test_deduplicated_over_files(spark, sf, tmp_path):
    """Files follow one another and hold all times: no event is too late, and copies in other files are dropped."""
    from leafbias.queries import streams

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.unionByName(events.where("event_id % 3 = 0")).repartition(4).write.parquet(str(tmp_path / "events.parquet"))
    assert streams.stream_deduplicated(spark, str(tmp_path)).first().n == events.select("event_id").distinct().count()
