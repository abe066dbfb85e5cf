"""Connected components of a link table by alternating star contractions, all in Spark."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, staged

#: Links that one pass of the local contraction holds at once.
BLOCK = 1 << 18


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Stars (node, smallest node of its component) that span the links a-b."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        new = new[new[new]]
        if np.array_equal(new, label):
            break
        label = new
    off = label != np.arange(len(nodes))
    return nodes[off], nodes[label[off]]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    a = b = np.zeros(0, np.int64)
    for batch in batches:
        a = np.concatenate([a, batch.column("a").to_numpy()])
        b = np.concatenate([b, batch.column("b").to_numpy()])
        if len(a) >= BLOCK:
            a, b = forest(a, b)
            if len(a) >= BLOCK // 2:
                yield {"a": a, "b": b}
                a = b = np.zeros(0, np.int64)
    if len(a):
        a, b = forest(a, b)
        yield {"a": a, "b": b}


def connected_components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for every node with a link; root is the smallest node reachable.

    Each round contracts the links inside each partition, then applies the large-star and
    small-star steps as aggregates and joins; neither gathers a node's neighbours, so a
    hub is only a skewed join key, which adaptive execution splits. Links are dealt by
    their greater end, which has few after a round, and not by the root all may share. Empty input: empty
    result. Self links and repeats are ignored.
    """
    spark = links.sparkSession
    edges = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b")
    edges = staged(arrow_map(edges, _contract, "a long, b long"), "links")
    before = None
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b")
        large = large.distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").union(low.select("a", F.col("m").alias("b")))
        small = small.distinct()
        edges = staged(arrow_map(small.repartition("a"), _contract, "a long, b long"), "links")
        state = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError("components did not settle")
    roots = edges.select(F.col("b").alias("node"), F.col("b").alias("root"))
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).union(roots).distinct() if before and before[0] else spark.createDataFrame([], "node long, root long")
