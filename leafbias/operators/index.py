"""Packing points into leaves, leaf densities, the leaf directory, and its upkeep.

An indexed point set has ``leaf_id`` (dense from 0, in scan order) and ``slot`` (place in
its leaf). The directory has one row for each leaf: f, box, log density, bias factor.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import hilbert_key, log_volume, zkey
from ..functions.rng import ORDER, uniform01
from ..plans.spec import IndexStats, SampleSpec, level_sizes, max_fanout
from ..sources.points import dims_of

#: Rows that a piece of a global order is meant for, pieces at most, sampled rows for each, and
#: cuts up to which a row is compared with all of them.
PIECE_ROWS, PIECES, SAMPLED, FLAT = 100_000, 1 << 14, 20, 64
#: Share of a dimension's extent that a side of a box counts for at least.
MIN_SIDE = 1e-6
#: How far from a quantile's rank its bracket reaches, and rows that are bracketed as a whole.
BRACKET, WHOLE = 5e-4, 100_000


def _cuts(df: DataFrame, pieces: int) -> list[tuple]:
    """Ascending tuples that cut the rows of ``df`` into about equal pieces, from a bounded sample of rows."""
    n = df.count()
    pieces = min(PIECES, pieces or math.ceil(n / PIECE_ROWS))
    if pieces < 2 or not n:
        return []
    want = SAMPLED * pieces
    rows = df if n <= want else df.sample(min(1.0, 1.2 * want / n), 17)
    found = sorted(tuple(r) for r in rows.dropna().collect())  # some ``SAMPLED`` rows for each piece
    return sorted({found[len(found) * k // pieces] for k in range(1, pieces)}) if found else []


def global_rank(df: DataFrame, *order: Column | str, name: str = "rank", pieces: int | None = None) -> DataFrame:
    """Exact rank from 0 over all rows without ordering them in one task.

    Sampled tuples of all order columns cut the rows into pieces, whose number grows with
    the rows; rows that tie on one column are cut by the next. Ranks are exact for any
    cuts. Beyond ``FLAT`` cuts a row finds its piece in two steps of their square root each. The pieces'
    counts, at most ``PIECES`` rows, give the offsets. Nulls come first, in the first piece.
    """
    cols = [F.col(c) if isinstance(c, str) else c for c in order]
    keys = [f"_k{j}" for j in range(len(cols))]
    df = df.withColumns(dict(zip(keys, cols)))
    kinds = {f.name: f.dataType for f in df.select(*keys).schema.fields}
    cuts = _cuts(df.select(*keys), pieces or 0)

    def from_on(cut: tuple) -> Column:
        """Whether a row lies at or after a cut, column by column."""
        at = F.lit(True)
        for k, v in reversed(list(zip(keys, cut))):
            at = (F.col(k) > F.lit(v)) | ((F.col(k) == F.lit(v)) & at)
        return F.coalesce(at, F.lit(False)).cast("int")

    wide = len(cuts) if len(cuts) <= FLAT else math.isqrt(len(cuts)) + 1
    piece = F.lit(0)
    for cut in cuts[:: wide if len(cuts) > FLAT else 1]:  # sums of comparisons stay inside generated code
        piece = piece + from_on(cut)
    if len(cuts) > FLAT:
        rows = [F.struct(*[F.lit(v).cast(kinds[k]).alias(k) for k, v in zip(keys, c)]) for c in cuts]
        blocks = F.array(*[F.array(*rows[i : i + wide]) for i in range(0, len(rows), wide)])
        own = F.struct(*keys)
        df = df.withColumn("_block", piece)
        within = F.size(F.filter(F.element_at(blocks, F.greatest(F.lit(1), F.col("_block"))), lambda c: c <= own))
        piece = F.when(F.col("_block") > 0, (F.col("_block") - 1) * wide + within).otherwise(0)
    df = df.withColumn("_piece", piece).drop("_block")
    counts = df.groupBy("_piece").agg(F.count(F.lit(1)).alias("_n"))
    ahead = Window.orderBy("_piece").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_piece", F.coalesce(F.sum("_n").over(ahead), F.lit(0)).alias("_ahead"))
    within = F.row_number().over(Window.partitionBy("_piece").orderBy(*keys))
    return df.withColumn("_at", within).join(F.broadcast(offsets), "_piece").withColumn(name, F.col("_at") - 1 + F.col("_ahead")).drop("_piece", "_at", "_ahead", *keys)


def _runs(ranked: DataFrame, f_max: int) -> DataFrame:
    return ranked.withColumn("leaf_id", F.floor(F.col("rank") / f_max).cast("long")).withColumn("slot", (F.col("rank") % f_max).cast("int")).drop("rank")


def pack_curve(points: DataFrame, f_max: int, curve: str = "z", bits: int | None = None, fill: float = 1.0) -> DataFrame:
    """Runs of the order along a space-filling curve ("z" or "hilbert"); one global order."""
    names = dims_of(points)
    key = zkey(names, bits) if curve == "z" else hilbert_key(names, bits)
    return _runs(global_rank(points.withColumn("_key", key), "_key", "pid"), max(1, int(f_max * fill))).drop("_key")


def pack_random(points: DataFrame, f_max: int, seed: int = 7) -> DataFrame:
    """Runs of a random order: leaves without any spatial grouping, as a control."""
    return _runs(global_rank(points.withColumn("_key", uniform01(seed, ORDER, "pid")), "_key", "pid"), f_max).drop("_key")


def tile_plan(n: int, dims: int, f_max: int) -> list[int]:
    """Leaves in a slab after each dimension but the last."""
    left, out = math.ceil(n / f_max), []
    for j in range(dims - 1):
        slabs = math.ceil(left ** (1 / (dims - j)) - 1e-9)
        left = math.ceil(left / slabs)
        out.append(left)
    return out


def pack_tiles(points: DataFrame, f_max: int, fill: float = 1.0, count: int | None = None) -> DataFrame:
    """Slabs along the first dimension, each cut along the next, and runs along the last."""
    names, f = dims_of(points), max(1, int(f_max * fill))
    sizes = tile_plan(points.count() if count is None else count, len(names), f)
    ranked = global_rank(points, names[0], *names[1:], "pid")
    if not sizes:
        return _runs(ranked, f)
    ranked = ranked.withColumn("_slab", F.floor(F.col("rank") / (sizes[0] * f)).cast("long")).withColumn("leaf_id", F.col("_slab") * sizes[0])
    slabs = ["_slab"]
    for j, c in enumerate(names[1:], 1):
        order = [c, *[x for x in names if x != c], "pid"]
        at = F.row_number().over(Window.partitionBy(*slabs).orderBy(*order)) - 1
        step = sizes[j] if j < len(sizes) else 1
        ranked = ranked.withColumn(f"_s{j}", F.floor(at / (step * f)).cast("long")).withColumn("slot", (at % (step * f)).cast("int"))
        ranked = ranked.withColumn("leaf_id", F.col("leaf_id") + F.col(f"_s{j}") * step)
        slabs.append(f"_s{j}")
    return ranked.drop("rank", *slabs)


def pack_grid(points: DataFrame, cells_per_dim: int) -> DataFrame:
    """Equal-width cells as leaves, numbered along the curve; a cell may hold any number of points."""
    names, bits = dims_of(points), max(1, math.ceil(math.log2(cells_per_dim)))
    coarse = points.withColumns({f"_c{j}": F.floor(F.col(c) * cells_per_dim * (1 - 1e-12)) / (1 << bits) for j, c in enumerate(names)})
    keyed = coarse.withColumn("_key", zkey([f"_c{j}" for j in range(len(names))], bits)).drop(*[f"_c{j}" for j in range(len(names))])
    dense = global_rank(keyed.select("_key").distinct(), "_key", name="leaf_id")
    slot = (F.row_number().over(Window.partitionBy("leaf_id").orderBy("pid")) - 1).cast("int")
    return keyed.join(dense, "_key").drop("_key").withColumn("slot", slot)


def skew_cuts(cells: dict[tuple[int, ...], int], per_dim: int, dims: int, buckets: int) -> dict[tuple[int, ...], int]:
    """Cells of a grid dealt to ``buckets`` boxes: the box and cut that lower the spread of counts most come next."""
    import numpy as np

    grid = np.zeros((per_dim,) * dims)
    for c, n in cells.items():
        grid[c] = n

    def spread(x: np.ndarray) -> float:
        return float(((x - x.mean()) ** 2).sum()) if x.size else 0.0

    def best(box: tuple[slice, ...]) -> tuple[float, int, int]:
        x = grid[box]
        found = [(spread(x) - spread(np.take(x, range(c), j)) - spread(np.take(x, range(c, x.shape[j]), j)), -j, -c) for j in range(dims) for c in range(1, x.shape[j])]
        gain, j, c = max(found, default=(-1.0, 0, 0))
        return gain, -j, -c

    boxes = {(slice(0, per_dim),) * dims: best((slice(0, per_dim),) * dims)}
    while len(boxes) < buckets:
        box, (gain, j, c) = max(boxes.items(), key=lambda item: item[1][0])
        if gain <= 0:
            break
        del boxes[box]
        for part in (slice(box[j].start, box[j].start + c), slice(box[j].start + c, box[j].stop)):
            new = (*box[:j], part, *box[j + 1 :])
            boxes[new] = best(new)
    out = {}
    for k, box in enumerate(sorted(boxes, key=lambda b: [(s.start, s.stop) for s in b])):
        for c in np.ndindex(*[s.stop - s.start for s in box]):
            out[tuple(s.start + i for s, i in zip(box, c))] = k
    return out


def pack_minskew(points: DataFrame, buckets: int, per_dim: int | None = None) -> DataFrame:
    """Boxes of grid cells as leaves, cut where counts differ most; a box may hold any number of points.

    The driver sees the counts of at most 4,096 cells, whatever the number of points.
    """
    names = dims_of(points)
    per_dim = per_dim or max(2, int(4096 ** (1 / len(names)) + 1e-9))
    if per_dim ** len(names) > 4096:
        raise ValueError("at most 4,096 cells")
    cell = [F.least(F.lit(per_dim - 1), F.floor(F.col(c) * per_dim)).cast("int").alias(f"_c{j}") for j, c in enumerate(names)]
    keys = [f"_c{j}" for j in range(len(names))]
    placed = points.select("*", *cell)
    counts = {tuple(r[k] for k in keys): r["n"] for r in placed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).collect()}
    of = skew_cuts(counts, per_dim, len(names), buckets)
    dense = {b: i for i, b in enumerate(sorted({of[c] for c in counts}))}  # boxes that hold points
    rows = [(*c, dense[of[c]]) for c in counts]
    table = points.sparkSession.createDataFrame(rows, ", ".join([*[f"{k} int" for k in keys], "leaf_id long"]))
    slot = (F.row_number().over(Window.partitionBy("leaf_id").orderBy("pid")) - 1).cast("int")
    return placed.join(F.broadcast(table), keys).drop(*keys).withColumn("slot", slot)


def _insert_built(pdf: pd.DataFrame, names: list[str], f_max: int, min_fill: float) -> pd.DataFrame:
    """Leaves grown one point at a time by least enlargement.

    When a leaf overflows for the first time while a point goes in, the three tenths of its
    points that lie farthest from its centre are put in anew; a further overflow splits it at
    the best cut of any axis.
    """
    import numpy as np

    x = pdf[names].to_numpy()
    leaves: list[list[int]] = []
    lo, hi = np.zeros((0, len(names))), np.zeros((0, len(names)))
    waiting = [(i, False) for i in range(len(x))][::-1]
    while waiting:
        i, again = waiting.pop()
        if not leaves:
            leaves, lo, hi = [[i]], x[i : i + 1].copy(), x[i : i + 1].copy()
            continue
        nlo, nhi = np.minimum(lo, x[i]), np.maximum(hi, x[i])
        grow = (np.maximum(nhi - nlo, 1e-9).prod(axis=1) - np.maximum(hi - lo, 1e-9).prod(axis=1))
        k = int(np.lexsort((np.maximum(hi - lo, 1e-9).prod(axis=1), grow))[0])
        leaves[k].append(i)
        lo[k], hi[k] = nlo[k], nhi[k]
        if len(leaves[k]) > f_max and not again and (far := int(0.3 * f_max)):
            mine = np.array(leaves[k])
            away = ((x[mine] - (lo[k] + hi[k]) / 2) ** 2).sum(axis=1)
            order = mine[np.argsort(away, kind="stable")]
            leaves[k] = order[:-far].tolist()
            lo[k], hi[k] = x[leaves[k]].min(axis=0), x[leaves[k]].max(axis=0)
            waiting += [(int(j), True) for j in order[-far:][::-1]]  # the nearest of them first
        elif len(leaves[k]) > f_max:
            mine, best = np.array(leaves[k]), None
            least = max(1, int(min_fill * f_max))
            for axis in range(len(names)):
                order = mine[np.argsort(x[mine, axis], kind="stable")]
                for cut in range(least, len(order) - least + 1):
                    a, b = x[order[:cut]], x[order[cut:]]
                    cost = np.maximum(np.ptp(a, axis=0), 1e-9).prod() + np.maximum(np.ptp(b, axis=0), 1e-9).prod()
                    if best is None or cost < best[0]:
                        best = (cost, order, cut)
            _, order, cut = best
            leaves[k], new = order[:cut].tolist(), order[cut:].tolist()
            lo[k], hi[k] = x[leaves[k]].min(axis=0), x[leaves[k]].max(axis=0)
            leaves.append(new)
            lo, hi = np.vstack([lo, x[new].min(axis=0)]), np.vstack([hi, x[new].max(axis=0)])
    out = pdf.copy()
    for number, leaf in enumerate(leaves):
        out.loc[out.index[leaf], "_leaf"] = number
        out.loc[out.index[leaf], "slot"] = range(len(leaf))
    return out.astype({"_leaf": "int64", "slot": "int32"})


def pack_insert(points: DataFrame, f_max: int, min_fill: float = 0.4, region_points: int = 4000) -> DataFrame:
    """Insert-built leaves inside regions of the curve order, stitched region after region.

    Insertion is sequential, so that regions of bounded size are built beside each other, each
    with reinsertion.
    """
    names = dims_of(points)
    ranked = global_rank(points.withColumn("_key", zkey(names)), "_key", "pid").drop("_key")
    ranked = ranked.withColumn("_region", F.floor(F.col("rank") / region_points).cast("long")).drop("rank")
    schema = ", ".join(f"{c} {t}" for c, t in ranked.dtypes) + ", _leaf long, slot int"
    built = ranked.groupBy("_region").applyInPandas(lambda pdf: _insert_built(pdf.sort_values("pid"), names, f_max, min_fill), schema)
    return _renumbered(built, ["_region", "_leaf"])


def _renumbered(built: DataFrame, keys: list[str]) -> DataFrame:
    dense = global_rank(built.select(*keys).distinct(), *keys, name="leaf_id")
    return built.join(dense, keys).drop(*keys)


def leaf_boxes(indexed: DataFrame, core: float = 1.0) -> DataFrame:
    """(leaf_id, f, lo0, hi0, ...); ``core`` under 1 bounds only that central share of each dimension."""
    names = dims_of(indexed)
    if core >= 1:
        sides = [g(c).alias(f"{tag}{c[1:]}") for c in names for g, tag in ((F.min, "lo"), (F.max, "hi"))]
    else:
        cut = (1 - core) / 2
        sides = [F.percentile(c, q).alias(f"{tag}{c[1:]}") for c in names for q, tag in ((cut, "lo"), (1 - cut, "hi"))]
    return indexed.groupBy("leaf_id").agg(F.count(F.lit(1)).cast("int").alias("f"), *sides)


def leaf_density(boxes: DataFrame, min_side: float | list[float] = MIN_SIDE, core: float = 1.0) -> DataFrame:
    """Adds log_vol and log_dens = ln(f / volume); logs survive many dimensions."""
    dims = sum(c[:2] == "lo" and c[2:].isdigit() for c in boxes.columns)
    floors = min_side if isinstance(min_side, list) else [min_side] * dims
    vol = log_volume([f"lo{j}" for j in range(dims)], [f"hi{j}" for j in range(dims)], floors)
    return boxes.withColumn("log_vol", vol).withColumn("log_dens", F.log(F.col("f") * core**dims) - F.col("log_vol"))


def exact_quantile(df: DataFrame, column: str, q: float, name: str) -> DataFrame:
    """One row: the interpolated quantile, without holding all values in one task.

    A sketch brackets the quantile's ranks, the rows below are counted, and only those inside
    the bracket, a thousandth of many rows, are ordered.
    """
    at = F.percentile_approx(column, [max(0.0, q - BRACKET), min(1.0, q + BRACKET)], 10_000)
    ends = df.agg(F.count(column).alias("_n"), F.min(column).alias("_least"), F.max(column).alias("_most"), at.alias("_q"))
    whole = F.col("_n") <= WHOLE
    ends = ends.select("_n", F.when(whole, F.col("_least")).otherwise(F.col("_q")[0]).alias("_lo"), F.when(whole, F.col("_most")).otherwise(F.col("_q")[1]).alias("_hi"))
    met = df.select(F.col(column).alias("_v")).crossJoin(F.broadcast(ends))  # one row
    inside = F.when(F.col("_v").between(F.col("_lo"), F.col("_hi")), F.col("_v"))
    held = met.agg(F.first("_n").alias("_n"), F.sum(F.when(F.col("_v") < F.col("_lo"), 1).otherwise(0)).alias("_below"), F.sort_array(F.collect_list(inside)).alias("_in"))
    place = F.lit(q) * (F.col("_n") - 1)
    low = F.floor(place)
    nth = lambda k: F.get("_in", (k - F.col("_below")).cast("int"))
    return held.select((nth(low) * (low + 1 - place) + F.coalesce(nth(low + 1), nth(low)) * (place - low)).alias(name))


def log_normaliser(densities: DataFrame, how: str, prior: float | None = None) -> DataFrame:
    """One row, log_norm: the density that counts as one."""
    if how in ("q95", "q05"):
        return exact_quantile(densities, "log_dens", 0.95 if how == "q95" else 0.05, "log_norm")
    agg = {
        "max": F.max("log_dens"),
        "min": F.min("log_dens"),
        "sticky_max": F.greatest(F.max("log_dens"), F.lit(prior if prior is not None else float("-inf"))),
    }[how]
    return densities.agg(agg.alias("log_norm"))


def normalise(densities: DataFrame, a: float, how: str | None = None, prior: float | None = None) -> DataFrame:
    """Adds dens_norm and bias_g = (density / normaliser)^a, at most one."""
    how = how or ("max" if a >= 0 else "min")
    joined = densities.crossJoin(F.broadcast(log_normaliser(densities, how, prior)))  # one row
    relative = F.col("log_dens") - F.col("log_norm")
    return joined.withColumn("dens_norm", F.exp(F.least(relative, F.lit(0.0)) if a >= 0 else relative)).withColumn("bias_g", F.least(F.lit(1.0), F.exp(F.lit(float(a)) * relative))).drop("log_norm")


def build_directory(indexed: DataFrame, spec: SampleSpec | None = None, min_side: float | list[float] = MIN_SIDE, core: float = 1.0) -> DataFrame:
    """Boxes, densities and bias factors of all leaves."""
    spec = spec or SampleSpec(0)
    return normalise(leaf_density(leaf_boxes(indexed, core), min_side, core), spec.a, spec.how, spec.prior)


def index_stats(directory: DataFrame, f_max: int, height: int | None = None) -> IndexStats:
    """Statistics from one aggregate row; upper levels follow from the packing, or from a fixed ``height`` with a root of any width."""
    r = directory.agg(F.count(F.lit(1)).alias("n"), F.sum("f").alias("points"), F.avg("bias_g").alias("g"), F.sum(F.col("f") * F.col("bias_g")).alias("mass")).first()
    sizes = level_sizes(r["n"], f_max, height) if r["n"] else [0]
    nodes = sum(sizes)
    children = (r["points"] or 0) + sum(sizes[:-1])
    return IndexStats(r["points"] or 0, r["n"], f_max, sizes[-2] if len(sizes) > 1 else int(r["points"] or 0), len(sizes), nodes, children / nodes if nodes else 0.0, r["g"] or 0.0, r["mass"] or 0.0)


def build_hierarchy(directory: DataFrame, f_max: int) -> DataFrame:
    """(level, node_id, parent_id, child_ord, fanout) of all nodes; level 0 are leaves, the root's parent is -1.

    Leaves are dense and in order, so that upper levels are runs of ``f_max`` children.
    """
    level = directory.select("leaf_id", "f").select(F.lit(0).alias("level"), F.col("leaf_id").alias("node_id"), F.col("f").alias("fanout"))
    sizes = level_sizes(directory.count(), f_max)
    out = None
    for k, n in enumerate(sizes):
        top = k == len(sizes) - 1
        rows = level.select("level", "node_id", (F.lit(-1) if top else F.floor(F.col("node_id") / f_max)).cast("long").alias("parent_id"), (F.lit(0) if top else F.col("node_id") % f_max).cast("int").alias("child_ord"), F.col("fanout").cast("int").alias("fanout"))
        out = rows if out is None else out.unionByName(rows)
        level = rows.groupBy("parent_id").agg(F.count(F.lit(1)).alias("fanout")).select(F.lit(k + 1).alias("level"), F.col("parent_id").alias("node_id"), "fanout")
    return out


def directory_footprint(leaves: int, dims: int, f_max: int, page_bytes: int = 4096, number_bytes: int = 4) -> dict[str, float]:
    """Pages of the directory (three numbers a leaf) and of the upper levels (a box of doubles and a pointer a child)."""
    sizes = level_sizes(leaves, f_max)
    directory = math.ceil(3 * number_bytes * leaves / page_bytes)
    upper = sum(sizes[:-1]) * 16 * dims / page_bytes
    return {"directory_pages": directory, "upper_pages": upper, "ratio": 3 * number_bytes * leaves / (sum(sizes[:-1]) * 16 * dims) if leaves > 1 else 0.0}


def leaf_representatives(indexed: DataFrame) -> DataFrame:
    """The point nearest the centre of each leaf."""
    names = dims_of(indexed)
    centres = indexed.groupBy("leaf_id").agg(*[F.avg(c).alias(f"_m{c}") for c in names])
    away = sum(((F.col(c) - F.col(f"_m{c}")) ** 2 for c in names), F.lit(0.0))
    return indexed.join(centres, "leaf_id").groupBy("leaf_id").agg(F.min_by("pid", F.struct(F.round(away, 12), F.col("pid"))).alias("pid"))


def leaf_starts(indexed: DataFrame) -> DataFrame:
    """(leaf_id, start_key): where the curve range of each leaf begins."""
    return indexed.withColumn("_key", zkey(dims_of(indexed))).groupBy("leaf_id").agg(F.min("_key").alias("start_key"))


def leaf_on_curve(points: DataFrame, starts: DataFrame) -> DataFrame:
    """``points`` with the last leaf that starts at or before them on the curve, else the first leaf.

    An as-of join: coarse buckets of the key, each with the last leaf that starts before it.
    """
    names = dims_of(points)
    shift = max(0, min(16, 62 // len(names)) * len(names) - 12)
    marks = starts.select(F.shiftright("start_key", shift).alias("_b"), F.col("start_key").alias("_start"), F.col("leaf_id").alias("_in"))
    last = marks.groupBy("_b").agg(F.max(F.struct("_start", "_in")).alias("_l"))
    grid = points.sparkSession.range(1 << 12).select(F.col("id").alias("_b")).join(last, "_b", "left")
    ahead = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)  # 4096 rows
    grid = grid.select("_b", F.last("_l._in", ignorenulls=True).over(ahead).alias("_before"))
    near = points.withColumn("_key", zkey(names)).withColumn("_b", F.shiftright("_key", shift)).join(F.broadcast(grid), "_b")
    exact = near.join(marks, (near["_b"] == marks["_b"]) & (marks["_start"] <= near["_key"]), "left")
    found = exact.groupBy(*points.columns, "_before").agg(F.max(F.struct("_start", "_in")).alias("_m"))
    return found.select(*points.columns, F.coalesce("_m._in", "_before", F.lit(0)).cast("long").alias("leaf_id"))


def touched_leaves(indexed: DataFrame, ops: DataFrame, starts: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(new points of the leaves that updates touch, ids of these leaves); no other leaf's points are moved.

    A leaf that loses all its points has an id and no points. Operations on one ``pid``
    within a batch: deletes come first.
    """
    names = dims_of(indexed)
    gone = ops.where("op = 'delete'").select("pid").distinct()
    placed = leaf_on_curve(ops.where("op = 'insert'").select("pid", *names), leaf_starts(indexed) if starts is None else starts)
    touched = placed.select("leaf_id").union(indexed.join(gone, "pid", "left_semi").select("leaf_id")).distinct()
    kept = indexed.join(touched, "leaf_id", "left_semi").join(gone, "pid", "left_anti").select("pid", *names, "leaf_id")
    slot = (F.row_number().over(Window.partitionBy("leaf_id").orderBy("pid")) - 1).cast("int")
    return kept.unionByName(placed.select(*kept.columns)).withColumn("slot", slot), touched


def apply_updates(indexed: DataFrame, ops: DataFrame) -> DataFrame:
    """Point set after inserts and deletes (op, pid, x0, ...); leaves stay where they are.

    Deletes drop their pid. An insert goes to the leaf whose curve range holds it: the leaf of
    its predecessor on the curve. Only leaves that are touched get new slots; overflowing
    ones are for ``split_leaves``, underfull ones for ``condense_leaves``.
    """
    moved, touched = touched_leaves(indexed, ops)
    calm = indexed.join(touched, "leaf_id", "left_anti").select("pid", *dims_of(indexed), "leaf_id", "slot")
    return calm.unionByName(moved.select(*calm.columns))


def condense_leaves(indexed: DataFrame, f_max: int, min_fill: float = 0.4) -> DataFrame:
    """Leaves under ``min_fill`` are dissolved, their points inserted into the leaves that are left, and overflow split."""
    sizes = indexed.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("_n"))
    thin = sizes.where(F.col("_n") < min_fill * f_max).select("leaf_id")
    rest = indexed.join(thin, "leaf_id", "left_anti")
    if rest.isEmpty():
        return indexed
    loose = indexed.join(thin, "leaf_id", "left_semi").select(F.lit("insert").alias("op"), "pid", *dims_of(indexed))
    return split_leaves(apply_updates(rest, loose), f_max)


def split_leaves(indexed: DataFrame, f_max: int) -> DataFrame:
    """Leaves over ``f_max`` are halved along their longest side until none is; ids are renumbered in scan order."""
    names = dims_of(indexed)
    sizes = indexed.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("_n"))
    big = indexed.join(sizes.where(F.col("_n") > f_max), "leaf_id")
    small = indexed.join(sizes.where(F.col("_n") <= f_max), "leaf_id").drop("_n").withColumn("_part", F.lit(0).cast("long"))

    def halve(pdf: pd.DataFrame) -> pd.DataFrame:
        todo, done = [pdf.drop(columns="_n")], []
        while todo:
            p = todo.pop()
            if len(p) <= f_max:
                done.append(p)
                continue
            axis = (p[names].max() - p[names].min()).idxmax()
            p = p.sort_values([axis, "pid"])
            todo += [p.iloc[len(p) // 2 :], p.iloc[: len(p) // 2]]
        return pd.concat([p.assign(_part=k, slot=range(len(p))) for k, p in enumerate(done)])

    schema, columns = ", ".join(f"{c} {t}" for c, t in small.dtypes), small.columns
    parts = big.groupBy("leaf_id").applyInPandas(lambda pdf: halve(pdf)[columns], schema)
    both = small.unionByName(parts).withColumnRenamed("leaf_id", "_old")
    return _renumbered(both, ["_old", "_part"])


def default_fanout(points: DataFrame, page_bytes: int = 4096) -> int:
    return max_fanout(len(dims_of(points)), page_bytes)
