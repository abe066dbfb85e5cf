"""Embedding near-dedup (operator 1): an exact range join in a metric space.

Unit vectors whose cosine is at least ``c`` lie within the Euclidean distance
r = sqrt(2 - 2c). Pivots cut the vectors into cells, one for each pivot, and every vector
lives in the cell of its nearest pivot. Pivots are the centres of a bounded sample's clusters,
so that clusters become cells and few vectors lie near another one. By the triangle inequality a vector x can only have
a partner y in another cell with pivot p if d(x, p) <= d(x, own pivot) + 2r, and, as the
space is Euclidean, only if x is within r of the plane between the two pivots; it is
replicated to the cells that pass both tests, and, as one copy of a pair is enough, only to
cells that come before its own. Cells join independently. A cell larger than a block is cut
into blocks that meet pairwise, so that no task holds more than two blocks. A task returns
link counts and spanning links for its vectors, never its pairs. Vectors that are equal
component by component are one point with a multiplicity.

Null, empty and zero vectors, and vectors with null or non-finite components or a null
``vec_id``, link with nothing: they come back with no links, their own component, and kept.
Vectors of different lengths don't link. Rows that repeat a ``vec_id`` are one node. An
empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, staged
from .components import connected_components

COSINE = 0.95
#: Vectors a pivot and a block are meant for, and the most pivots (which bounds what is sent out).
CELL, BLOCK, MAX_PIVOTS = 4096, 4096, 2048
#: Sampled vectors for each pivot, and rounds in which pivots move to the means of what they hold.
SAMPLED, MOVES = 16, 4


def unit(vectors: np.ndarray) -> np.ndarray:
    """Rows scaled to length one in double precision, safely for very large and small components."""
    v = vectors.astype(float)
    v /= np.abs(v).max(axis=1, keepdims=True)
    return v / np.sqrt((v * v).sum(axis=1, keepdims=True))


def _packed(data: pd.Series | list) -> np.ndarray:
    return np.frombuffer(b"".join(data), "<f8").reshape(len(data), -1)


def points(vectors: DataFrame) -> DataFrame:
    """(vec_id, data): the components as doubles, null where a vector can't link."""
    v = F.col("embedding").cast("array<double>")
    usable = F.col("vec_id").isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            rows = batch.column("v")
            at, flat = rows.offsets.to_numpy(), rows.values.to_numpy(zero_copy_only=False) + 0.0
            data = [flat[s:e].tobytes() if e > s else None for s, e in zip(at[:-1], at[1:])]
            yield {"vec_id": batch.column("vec_id"), "data": data}

    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.when(F.coalesce(usable, F.lit(False)), v).otherwise(F.array().cast("array<double>")).alias("v"))
    return arrow_map(rows, work, "vec_id long, data binary")


def spread_pivots(v: np.ndarray, count: int, seed: int = 11) -> np.ndarray:
    """``count`` unit vectors amid the unit vectors ``v``: drawn far from each other, then moved to the means of their cells."""
    rng = np.random.default_rng(seed)
    count = min(count, len(v))
    p = [v[0]]
    gap = 2 - 2 * (v @ p[0])
    while len(p) < count:
        mass = np.cumsum(np.maximum(gap, 0.0))
        k = int(np.searchsorted(mass, rng.random() * mass[-1])) if mass[-1] > 0 else len(p)
        p.append(v[min(k, len(v) - 1)])
        gap = np.minimum(gap, 2 - 2 * (v @ p[-1]))
    p = np.array(p)
    for _ in range(MOVES):
        home = (v @ p.T).argmax(axis=1)
        sums = np.zeros_like(p)
        np.add.at(sums, home, v)
        size = np.sqrt((sums * sums).sum(axis=1, keepdims=True))
        p = np.where(size > 1e-9, sums / np.maximum(size, 1e-9), p)
    return p


class Pivots:
    """Pivots of one vector length, and the cells that a vector has to enter."""

    def __init__(self, data: list[bytes], cosine: float):
        self.p = unit(_packed(data))
        self.r = float(np.sqrt(2 - 2 * cosine)) + 1e-9
        self.apart = self._distance(self.p @ self.p.T)

    @staticmethod
    def _distance(dot: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(0.0, 2 - 2 * dot))

    def enter(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Home of each vector, and which cells (columns) before it a copy has to enter."""
        dot = unit(v) @ self.p.T
        d = self._distance(dot)
        home = dot.argmax(axis=1)
        rows = np.arange(len(v))
        own = d[rows, home][:, None]
        ball = d <= own + 2 * self.r
        plane = (d * d - own * own) <= 2 * self.r * np.maximum(self.apart[home], 1e-12) + 1e-9
        return home, ball & plane & (np.arange(len(self.p))[None, :] < home[:, None])


def _task(cell: int, kind: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    return ((np.int64(cell) * 2 + kind) << 40) + (i.astype(np.int64) << 20) + j


def _joined(pdf: pd.DataFrame, cosine: float) -> pd.DataFrame:
    """Link counts and spanning links of one pair of blocks."""
    one, two = pdf[pdf["side"] == 0], pdf[pdf["side"] == 1]
    alone = not len(two) and pdf["task"].iloc[0] >> 40 & 1 == 0 and pdf["task"].iloc[0] >> 20 & 0xFFFFF == pdf["task"].iloc[0] & 0xFFFFF
    if alone:
        two = one
    if not len(one) or not len(two):
        return pd.DataFrame({"id": [], "links": [], "root": []})
    a, b = unit(_packed(list(one["data"]))), unit(_packed(list(two["data"])))
    na, nb = one["n"].to_numpy(), two["n"].to_numpy()
    near = np.empty((len(a), len(b)), bool)
    for i in range(0, len(a), 512):
        near[i : i + 512] = a[i : i + 512] @ b.T >= cosine
    if alone:
        np.fill_diagonal(near, False)
    ra, rb = np.flatnonzero(near.any(axis=1)), np.flatnonzero(near.any(axis=0))
    if not len(ra):
        return pd.DataFrame({"id": [], "links": [], "root": []})
    near = near[np.ix_(ra, rb)]
    ia, ib = one["id"].to_numpy()[ra], two["id"].to_numpy()[rb]
    la, lb = ia.copy(), ib.copy()
    far = np.iinfo(np.int64).max
    while True:
        ma = np.concatenate([np.where(near[i : i + 512], lb[None, :], far).min(axis=1) for i in range(0, len(ra), 512)])
        ma = np.minimum(la, ma)
        mb = np.full(len(rb), far)
        for i in range(0, len(ra), 512):
            mb = np.minimum(mb, np.where(near[i : i + 512], ma[i : i + 512, None], far).min(axis=0))
        mb = np.minimum(lb, mb)
        if np.array_equal(ma, la) and np.array_equal(mb, lb):
            break
        la, lb = ma, mb
    out = [pd.DataFrame({"id": ia, "links": near @ nb[rb], "root": la})]
    if not alone:
        out.append(pd.DataFrame({"id": ib, "links": na[ra] @ near, "root": lb}))
    return pd.concat(out)


def range_join(classes: DataFrame, cosine: float = COSINE, cell: int = CELL, block: int = BLOCK) -> DataFrame:
    """(id, links, root) partial link counts and spanning links of points (id, n, data) of one length."""
    spark = classes.sparkSession
    count = min(MAX_PIVOTS, max(1, -(-classes.count() // cell)))
    # at most SAMPLED * MAX_PIVOTS vectors
    sample = [r["data"] for r in classes.orderBy(F.xxhash64("data"), "id").limit(SAMPLED * count).select("data").collect()]
    if not sample:
        return spark.createDataFrame([], "id long, links long, root long")
    chosen = [x.tobytes() for x in spread_pivots(unit(_packed(sample)), count)]
    pivots = spark.sparkContext.broadcast((chosen, cosine))  # at most MAX_PIVOTS vectors

    def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        own = Pivots(*pivots.value)
        k = len(own.p)
        home, copies = np.zeros(k, np.int64), np.zeros(k, np.int64)
        for batch in batches:
            if batch.num_rows:
                h, enter = own.enter(_packed(batch.column("data").to_pylist()))
                home += np.bincount(h, minlength=k)
                copies += enter.sum(axis=0)
        yield {"cell": np.arange(k), "home": home, "copies": copies}

    # at most MAX_PIVOTS rows
    held = {r["cell"]: (r["h"], r["c"]) for r in arrow_map(classes.select("data"), sizes, "cell long, home long, copies long").groupBy("cell").agg(F.sum("home").alias("h"), F.sum("copies").alias("c")).collect()}
    cuts = {c: (max(1, -(-h // block)), max(1, -(-r // block))) for c, (h, r) in held.items()}
    sent = spark.sparkContext.broadcast(cuts)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        own, cuts = Pivots(*pivots.value), sent.value
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, n, data = batch.column("id").to_numpy(), batch.column("n").to_numpy(), batch.column("data")
            home, enter = own.enter(_packed(data.to_pylist()))
            salt = pd.util.hash_array(ids).astype(np.int64) & 0xFFFFFFFF
            task, side, row = [], [], []
            for c in np.unique(home):
                at = np.flatnonzero(home == c)
                hs, rs = cuts[int(c)]
                mine = salt[at] % hs
                for j in range(hs):
                    task.append(_task(c, 0, np.minimum(mine, j), np.maximum(mine, j)))
                    side.append((mine > j).astype(np.int32))
                    row.append(at)
                if held_copies[int(c)]:
                    for j in range(rs):
                        task.append(_task(c, 1, mine, np.full(len(at), j)))
                        side.append(np.zeros(len(at), np.int32))
                        row.append(at)
            for c in np.flatnonzero(enter.any(axis=0)):
                at = np.flatnonzero(enter[:, c])
                hs, rs = cuts[int(c)]
                mine = salt[at] % rs
                for i in range(hs):
                    task.append(_task(c, 1, np.full(len(at), i), mine))
                    side.append(np.ones(len(at), np.int32))
                    row.append(at)
            task, side, row = np.concatenate(task), np.concatenate(side), np.concatenate(row)
            for i in range(0, len(row), 8192):
                some = row[i : i + 8192]
                yield {"task": task[i : i + 8192], "side": side[i : i + 8192], "id": ids[some], "n": n[some], "data": data.take(pa.array(some))}

    held_copies = {c: r > 0 for c, (_, r) in held.items()}
    dealt = arrow_map(classes.select("id", "n", "data"), deal, "task long, side int, id long, n long, data binary")
    return dealt.groupBy("task").applyInPandas(lambda pdf: _joined(pdf, cosine), "id long, links long, root long")


def near_vectors(vectors: DataFrame, cosine: float = COSINE, cell: int = CELL, block: int = BLOCK) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of ``vectors``."""
    rows = staged(points(vectors.select("vec_id", "embedding")), "points")
    classes = rows.where("data is not null").groupBy("data").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("n"))
    classes = staged(classes, "classes")
    found = None
    for r in classes.select(F.length("data").alias("size")).distinct().orderBy("size").collect():  # one row for each length of vectors
        part = range_join(classes.where(F.length("data") == r["size"]), cosine, cell, block)
        found = part if found is None else found.union(part)
    if found is None:
        found = rows.sparkSession.createDataFrame([], "id long, links long, root long")
    found = staged(found, "found")
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    roots = connected_components(found.select(F.col("id").alias("a"), F.col("root").alias("b"))).withColumnRenamed("node", "id")
    placed = classes.join(links, "id", "left").join(roots, "id", "left")
    placed = placed.select("data", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("root", "id").alias("component_id"))
    out = rows.join(placed, "data", "left")
    own = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), own.alias("component_id"), F.col("vec_id").eqNullSafe(own).alias("kept"))
