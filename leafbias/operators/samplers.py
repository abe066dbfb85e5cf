"""The samplers over an index: leaf pass, early-abort descents, batched descents.

Samples have pid, leaf_id, draw_no, the coordinates, incl_prob (chance in one trial) and
weight (its reciprocal over the trials, so that weights of a leaf add up to its fanout on
average). Draws within a leaf are with replacement unless said otherwise.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import ABORT, ACCEPT, CHILD, COUNT, LEAF_SLOT, NODE, ORDER, SLOT, SPLIT, binomial_inv, binomial_np, uniform01
from ..plans.spec import IndexStats, SampleSpec
from ..sources.leafstore import on_blocks
from ..sources.points import dims_of


def whole_trials(t: float, spec: SampleSpec) -> int:
    """Whole number of trials: rounded, or randomised so that its mean is t."""
    if spec.rounding == "round":
        return round(t)
    import hashlib

    u = int(hashlib.md5(f"{spec.seed}|trials".encode()).hexdigest()[:13], 16) / 2**52
    return math.floor(t) + (u < t - math.floor(t))


def leaf_pass_counts(directory: DataFrame, spec: SampleSpec, stats: IndexStats) -> DataFrame:
    """Adds ``draws``: a Binomial(t, f/N g) count for each leaf, a function of seed and leaf alone."""
    t = whole_trials(stats.trials(spec.m), spec)
    p = F.col("f") / F.lit(float(max(1, stats.points))) * F.col("bias_g")
    return directory.withColumn("p_trial", p).withColumn("draws", binomial_inv(F.lit(t), F.col("p_trial"), spec.seed, COUNT, "leaf_id"))


def expected_draws(directory: DataFrame, spec: SampleSpec, stats: IndexStats, rounding: str = "randomized") -> DataFrame:
    """Expected counts instead of random ones: t f/N g for each leaf, rounded at random or by largest remainder."""
    mean = F.lit(stats.trials(spec.m)) * F.col("f") / F.lit(float(max(1, stats.points))) * F.col("bias_g")
    out = directory.withColumn("expected", mean)
    if rounding == "randomized":
        up = uniform01(spec.seed, COUNT, "leaf_id") < F.col("expected") - F.floor("expected")
        return out.withColumn("draws", F.floor("expected") + F.when(up, 1).otherwise(0))
    whole = out.agg(F.sum(F.floor("expected")).alias("w")).first()["w"] or 0
    rest = out.select("leaf_id", (F.col("expected") - F.floor("expected")).alias("_r")).orderBy(F.round("_r", 9).desc(), "leaf_id").limit(max(0, spec.m - whole)).select("leaf_id", F.lit(1).alias("_up"))
    return out.join(rest, "leaf_id", "left").withColumn("draws", F.floor("expected") + F.coalesce("_up", F.lit(0))).drop("_up")


def expand_draws(counts: DataFrame, seed: int, replacement: bool = True, stream: int = SLOT) -> DataFrame:
    """(leaf_id, f, draw_no, slot, ...) for every draw of a leaf."""
    # the optimiser turns "draws > 0" into a case expression; only the plain comparison lets it prune blocks
    drawn = counts.where("draws > 0 and f > 0")
    if replacement:
        rows = drawn.withColumn("draw_no", F.explode(F.sequence(F.lit(1), F.col("draws").cast("int"))))
        return rows.withColumn("slot", F.floor(uniform01(seed, stream, "leaf_id", "draw_no") * F.col("f")).cast("int"))
    rows = drawn.withColumn("slot", F.explode(F.sequence(F.lit(0), F.col("f") - 1)))
    order = Window.partitionBy("leaf_id").orderBy(uniform01(seed, stream, "leaf_id", "slot"), "slot")
    return rows.withColumn("draw_no", F.row_number().over(order)).where("draw_no <= draws")


def pick(indexed: DataFrame, draws: DataFrame, expected_rows: float | None = None) -> DataFrame:
    """Points of the draws by one equi-join on leaf and slot, and on the block over a leaf store.

    Few draws are sent to the points, many are shuffled; blocks without a draw aren't read.
    """
    cols, keys = on_blocks(indexed, draws.select("leaf_id", "slot", "draw_no", "incl_prob", "weight"), "leaf_id", "slot", expected=expected_rows)
    return indexed.join(cols, keys)


def leaf_pass(indexed: DataFrame, directory: DataFrame, spec: SampleSpec, stats: IndexStats, mode: str = "directory", replacement: bool = True, allocation: str = "binomial") -> DataFrame:
    """One pass over the leaves.

    ``mode="scan"`` visits every leaf and draws there; ``mode="directory"`` draws on the small
    directory and fetches only leaves with a draw. The same seed gives the same sample.
    """
    counts = leaf_pass_counts(directory, spec, stats) if allocation == "binomial" else expected_draws(directory, spec, stats, allocation)
    t = stats.trials(spec.m)
    counts = counts.withColumn("incl_prob", F.col("bias_g") / max(1, stats.points)).withColumn("weight", F.lit(max(1, stats.points) / t if t else 0.0) / F.col("bias_g"))
    if mode == "scan":
        every = indexed.join(counts.select("leaf_id", "f", "draws", "incl_prob", "weight"), "leaf_id")
        slots = expand_draws(counts.select("leaf_id", "f", "draws"), spec.seed, replacement).select("leaf_id", "slot", "draw_no")
        return every.join(slots, ["leaf_id", "slot"]).select("pid", "leaf_id", "draw_no", *dims_of(indexed), "incl_prob", "weight")
    rows = pick(indexed, expand_draws(counts, spec.seed, replacement), spec.m * 1.5 + 100)
    return rows.select("pid", "leaf_id", "draw_no", *dims_of(indexed), "incl_prob", "weight")


def paths(spark: SparkSession, spec: SampleSpec, stats: IndexStats, first: int, count: int, abort: bool = True) -> DataFrame:
    """Every descent in [first, first + count) above the leaves: (iter, visits, leaf_id).

    Nodes of the upper levels are runs of f_max children, the root holds all of its level's, so that their fanouts are
    arithmetic and nothing is joined. ``visits`` counts non-root nodes looked at; ``leaf_id``
    is null where the path was given up above the leaves.
    """
    sizes = stats.sizes
    rows = spark.range(first, first + count).select(F.col("id").alias("iter"), F.lit(0).cast("long").alias("node"), F.lit(0).alias("visits"))
    for level in range(len(sizes) - 1, 0, -1):
        fan = F.lit(sizes[level - 1]) if level == len(sizes) - 1 else F.least(F.lit(stats.f_max), F.lit(sizes[level - 1]) - F.col("node") * stats.f_max)
        child = F.col("node") * stats.f_max + F.floor(uniform01(spec.seed, CHILD, "iter", F.lit(level)) * fan)
        rows = rows.select("iter", child.cast("long").alias("node"), (F.col("visits") + F.when(F.col("node").isNotNull(), 1).otherwise(0)).alias("visits"))
        if level > 1 and abort:
            own = F.least(F.lit(stats.f_max), F.lit(sizes[level - 2]) - F.col("node") * stats.f_max)
            rows = rows.withColumn("node", F.when(uniform01(spec.seed, ABORT, "iter", F.lit(level)) <= own / stats.f_max, F.col("node")))
    return rows.withColumnRenamed("node", "leaf_id")


def descents(directory: DataFrame, spec: SampleSpec, stats: IndexStats, first: int, count: int, abort: bool = True) -> DataFrame:
    """Descents that pass the test of their leaf: (iter, leaf_id, f, bias_g). Only paths that reach a leaf meet the directory.

    Without ``abort`` fanouts are not compensated.
    """
    reached = paths(directory.sparkSession, spec, stats, first, count, abort).where(F.col("leaf_id").isNotNull()).select("iter", "leaf_id")
    out = reached.join(directory.select("leaf_id", "f", "bias_g"), "leaf_id")
    if abort and stats.height > 1:
        out = out.where(uniform01(spec.seed, ABORT, "iter", F.lit(1)) <= F.col("f") / stats.f_max)
    return out.select("iter", "leaf_id", "f", "bias_g")


def rounds_needed(spec: SampleSpec, stats: IndexStats) -> int:
    """Descents after which ``m`` have almost surely succeeded."""
    acceptance = stats.acceptance
    return math.ceil((spec.m + 4 * math.sqrt(spec.m) + 20) / acceptance) if acceptance else 0


def descend_early_abort(directory: DataFrame, spec: SampleSpec, stats: IndexStats, max_descents: int = 50_000_000, max_rounds: int = 8, abort: bool = True) -> tuple[DataFrame, DataFrame]:
    """(accepted draws, all paths up to the last one needed).

    Descents are independent, so that all run at once and the first ``m`` that succeed, by
    number, are those of one descent after the other. One job finds the number of the last
    of these; should too few succeed, more follow.
    """
    per_round = rounds_needed(spec, stats) if abort else math.ceil(spec.m / max(1e-9, stats.g_avg) * 1.5 + 100)
    if per_round > max_descents:
        raise ValueError(f"{per_round} descents are needed for {spec.m} points; the leaf pass needs none")

    def accepted(upto: int) -> DataFrame:
        return descents(directory, spec, stats, 0, upto, abort).where(uniform01(spec.seed, ACCEPT, "iter") < F.col("bias_g"))

    last = -1
    for r in range(1, max_rounds + 1):
        found = accepted(r * per_round).select("iter").orderBy("iter").limit(spec.m).agg(F.count(F.lit(1)), F.max("iter")).first()
        last = found[1] if found[1] is not None else -1
        if found[0] >= spec.m:
            break
    chance = F.col("bias_g") / (stats.f_root * float(stats.f_max) ** (stats.height - 1))
    chosen = accepted(last + 1).select("leaf_id", F.floor(uniform01(spec.seed, LEAF_SLOT, "iter") * F.col("f")).cast("int").alias("slot"), F.col("iter").alias("draw_no"), chance.alias("incl_prob"))
    return chosen.withColumn("weight", 1 / F.col("incl_prob")), paths(directory.sparkSession, spec, stats, 0, last + 1, abort)


def gross_size(spec: SampleSpec, stats: IndexStats, form: str = "exact") -> float:
    """Trials that the batched descent starts with for an expected net size of m.

    "exact" uses the whole directory; "average" the averages of fanout and bias; "printed"
    keeps the published sign of the exponent, which is off.
    """
    if form == "exact":
        return spec.m / stats.acceptance if stats.acceptance else 0.0
    shrink = stats.beta ** (stats.height - 1)
    return spec.m / shrink / stats.g_avg if form == "average" else spec.m / shrink * stats.g_avg


def split_evenly(node: np.ndarray, n: np.ndarray, fan: np.ndarray, seed: int, level: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Multinomial split of ``n`` over ``fan`` cells, all equally likely: (row, cell, count) of the cells that get any.

    Ranges of cells are halved until they are single, and a half gets a binomial share; all
    ranges of all nodes go in step.
    """
    row, lo, hi, n = np.arange(len(node)), np.zeros(len(node), np.int64), np.asarray(fan, np.int64), np.asarray(n, np.int64)
    while (hi - lo > 1).any():
        mid = (lo + hi) // 2
        left = np.where(hi - lo > 1, binomial_np(n, (mid - lo) / (hi - lo), seed, SPLIT, np.full(len(row), level), node[row], lo, hi), 0)
        row, lo, hi, n = np.concatenate([row, row]), np.concatenate([lo, mid]), np.concatenate([mid, hi]), np.concatenate([left, n - left])
        some = n > 0
        row, lo, hi, n = row[some], lo[some], hi[some], n[some]
    return row, lo, n


def _one_level(rows: DataFrame, level: int, sizes: list[int], f_max: int, seed: int) -> DataFrame:
    """(node, n) of the level below: what goes on from each node, split over its children.

    Each node is a row that is worked out by itself, in numpy, since halving ranges by
    inversion takes hundreds of steps a node.
    """
    below, top = sizes[level - 1], level == len(sizes) - 1

    def down(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            node, n = pdf["node"].to_numpy(np.int64), pdf["n"].to_numpy(np.int64)
            fan = np.full(len(node), below) if top else np.minimum(f_max, below - node * f_max)
            if not top:
                n = binomial_np(n, fan / f_max, seed, NODE, np.full(len(node), level), node)
                node, n, fan = node[n > 0], n[n > 0], fan[n > 0]
            row, cell, count = split_evenly(node, n, fan, seed, level)
            yield pd.DataFrame({"node": node[row] * f_max + cell, "n": count})

    return rows.mapInPandas(down, "node long, n long")


def descend_batch(directory: DataFrame, spec: SampleSpec, stats: IndexStats, gross: str = "exact") -> tuple[DataFrame, list[DataFrame]]:
    """(accepted draws, nodes with their counts for each level from the root's children to the leaves).

    All trials start at the root together. A node that they reach is one row with their
    number; a binomial share goes on and is split over the children evenly, so that rows are
    as many as nodes met, however many trials there are. At a leaf the share accounts for
    fanout and bias, and as many points are drawn.
    """
    sizes = stats.sizes
    spark, total, seed, seen = directory.sparkSession, round(gross_size(spec, stats, gross)), spec.seed + 1_000_003, []
    rows = spark.range(1).select(F.col("id").alias("node"), F.lit(total).cast("long").alias("n")).where("n > 0")
    for level in range(len(sizes) - 1, 0, -1):
        rows = _one_level(rows, level, sizes, stats.f_max, seed)
        seen.append(rows.select("node", F.col("n").alias("reached"), F.lit(level - 1).alias("level")))
        if 1 < level == len(sizes) - 1:  # one row has become as many as the root has children; they are dealt out once
            rows = rows.repartition(max(1, min(spark.sparkContext.defaultParallelism, sizes[level - 1])), "node")
    leaves = rows.select(F.col("node").alias("leaf_id"), "n").join(directory.select("leaf_id", "f", "bias_g"), "leaf_id")
    keep = F.col("f") / float(stats.f_max) * F.col("bias_g") if len(sizes) > 1 else F.col("bias_g")
    kept = leaves.withColumn("draws", binomial_inv(F.col("n"), keep, seed, ACCEPT, "leaf_id"))
    chance = F.col("bias_g") / (stats.f_root * float(stats.f_max) ** (stats.height - 1))
    draws = expand_draws(kept.select("leaf_id", "f", "draws", chance.alias("incl_prob")), seed, stream=LEAF_SLOT).select("leaf_id", "slot", "draw_no", "incl_prob")
    return draws.withColumn("weight", 1 / (F.col("incl_prob") * max(1, total))), seen


def top_up(directory: DataFrame, spec: SampleSpec, stats: IndexStats, exact: bool = False, max_rounds: int = 8) -> DataFrame:
    """Batched descents with fresh seeds until at least ``m`` draws; ``exact`` trims to m by a hash order."""
    out, have = None, 0
    for r in range(max_rounds):
        left = SampleSpec(max(1, spec.m - have), spec.a, spec.seed + 7919 * r, spec.norm, spec.prior)
        draws = descend_batch(directory, left, stats)[0].withColumn("round", F.lit(r))
        out = draws if out is None else out.unionByName(draws)
        have = out.count()
        if have >= spec.m:
            break
    return out.orderBy(uniform01(spec.seed, ORDER, "round", "leaf_id", "draw_no"), "round", "leaf_id", "draw_no").limit(spec.m) if exact else out


def point_probability(directory: DataFrame, spec: SampleSpec, stats: IndexStats, method: str = "pass") -> DataFrame:
    """(leaf_id, p_trial, p_any): chance of each point of a leaf in one trial, and in at least one of all."""
    p = F.col("bias_g") / (float(max(1, stats.points)) if method == "pass" else stats.f_root * float(stats.f_max) ** (stats.height - 1))
    t = stats.trials(spec.m) if method == "pass" else gross_size(spec, stats)
    return directory.select("leaf_id", p.alias("p_trial")).withColumn("p_any", -F.expm1(F.lit(float(t)) * F.log1p(-F.col("p_trial"))))


def strata(directory: DataFrame, spec: SampleSpec, stats: IndexStats) -> DataFrame:
    """(leaf_id, fraction): leaves as strata, with the expected share of each that is drawn."""
    return directory.select("leaf_id", (F.lit(stats.trials(spec.m) / max(1, stats.points)) * F.col("bias_g")).alias("fraction"))


def within_box(indexed: DataFrame, directory: DataFrame, box: dict[str, tuple[float, float]]) -> tuple[DataFrame, DataFrame]:
    """(points in a box, their directory): the population that a sample is to represent.

    Leaves whose boxes miss it are left out before points are read. A leaf keeps its density;
    its fanout becomes the number of its points inside, and these get new slots.
    """
    meets = F.lit(True)
    inside = F.lit(True)
    for c, (lo, hi) in box.items():
        meets = meets & (F.col(f"lo{c[1:]}") <= hi) & (F.col(f"hi{c[1:]}") >= lo)
        inside = inside & F.col(c).between(lo, hi)
    held, keys = on_blocks(indexed, directory.where(meets).select("leaf_id"), "leaf_id")
    slot = (F.row_number().over(Window.partitionBy("leaf_id").orderBy("slot")) - 1).cast("int")
    names = [c for c in indexed.columns if c != "block_id"]
    points = indexed.where(inside).join(held, keys, "left_semi").select(*names).withColumn("slot", slot)
    sizes = points.groupBy("leaf_id").agg(F.count(F.lit(1)).cast("int").alias("f"))
    return points, directory.drop("f").join(sizes, "leaf_id")


def scripted_descents(directory: DataFrame, script: DataFrame, f_max: int) -> DataFrame:
    """Descents through a root over ``directory`` with given numbers (iter, u_child, u_abort, u_accept, u_slot).

    Adds leaf_id, outcome ("aborted", "rejected" or "taken") and the slot that is taken, else -1.
    """
    leaves = directory.agg(F.count(F.lit(1)).alias("_n"))
    met = script.crossJoin(F.broadcast(leaves)).withColumn("leaf_id", F.floor(F.col("u_child") * F.col("_n")))  # one row
    met = met.join(directory.select("leaf_id", "f", "bias_g"), "leaf_id")
    outcome = F.when(F.col("u_abort") > F.col("f") / f_max, "aborted").when(F.col("u_accept") < F.col("bias_g"), "taken").otherwise("rejected")
    return met.withColumn("outcome", outcome).withColumn("slot", F.when(F.col("outcome") == "taken", F.floor(F.col("u_slot") * F.col("f")).cast("int")).otherwise(-1))


def scripted_slots(counts: DataFrame) -> DataFrame:
    """Draws (leaf_id, draw_no, slot) of leaves with given counts and numbers ``u_slot``, one for each draw."""
    rows = counts.select("leaf_id", "f", "draws", F.posexplode("u_slot").alias("at", "u")).where("at < draws")
    return rows.select("leaf_id", (F.col("at") + 1).alias("draw_no"), F.floor(F.col("u") * F.col("f")).cast("int").alias("slot"))


def sample_from_points(points: DataFrame, spec: SampleSpec, f_max: int, packing=None) -> DataFrame:
    """Packs, builds the directory and samples: the case without an index."""
    from .index import build_directory, index_stats, pack_curve

    indexed = (packing or pack_curve)(points, f_max).persist()  # directory and sample both read it
    directory = build_directory(indexed, spec)
    return leaf_pass(indexed, directory, spec, index_stats(directory, f_max))


