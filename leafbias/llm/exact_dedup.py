"""Exact dedup (operator 4): immutable snapshots screened by static binary-fuse filters.

A snapshot is a table of exact buckets, one row for each distinct normalised text, and one
static filter for each shard of their digests. A batch that comes in is grouped by itself
first; its distinct digests meet the filters shard by shard; only those that a filter lets
through join the exact buckets, where the texts of the two representatives are compared
byte by byte.

Nulls count as empty texts, and all texts of nothing but white space that normalise to the
same string are equal like any others. Rows that repeat a ``doc_id`` are rows of one
document: they count in ``group_size`` and stay or go together. A null ``doc_id`` sorts
after all others. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, doc_table, mix64, staged

#: Digests that one filter shard is meant to hold.
SHARD_KEYS = 1 << 20


class FuseFilter:
    """A three-way binary-fuse filter with 8-bit fingerprints over distinct uint64 keys.

    About 9 bits a key; never a false negative, a false positive for about 1 key in 256.
    The peeling order is found for all removable keys of a round at once.
    """

    def __init__(self, seed: int, segment: int, count: int, table: np.ndarray):
        self.seed, self.segment, self.count, self.table = seed, segment, count, table

    @classmethod
    def build(cls, keys: np.ndarray) -> FuseFilter:
        keys = np.unique(np.asarray(keys, np.uint64))
        n = len(keys)
        if not n:
            return cls(0, 4, 1, np.zeros(12, np.uint8))
        segment = 1 << max(2, min(18, int(np.log(max(n, 2)) / np.log(3.33) + 2.25)))
        factor = max(1.125, 0.875 + 0.25 * np.log(1e6) / np.log(max(n, 2)))
        for seed in range(1, 200):
            count = max(1, -(-int(n * factor) // segment) - 2 + seed // 8)
            made = cls(seed, segment, count, np.zeros((count + 2) * segment, np.uint8))
            order = made._peel(keys)
            if order is not None:
                made._fill(order)
                return made
        raise RuntimeError("no seed gave a filter")

    def _place(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = mix64(keys + np.uint64(self.seed * 0x9E3779B97F4A7C15 % (1 << 64)))
        base = (((h >> np.uint64(32)) * np.uint64(self.count * self.segment)) >> np.uint64(32)).astype(np.int64)
        mask = self.segment - 1
        low = (h & np.uint64(0x3FFFF)).astype(np.int64)
        mid = ((h >> np.uint64(18)) & np.uint64(0x3FFF)).astype(np.int64) | ((h >> np.uint64(36)) & np.uint64(0x3C000)).astype(np.int64)
        slots = np.stack([base, (base + self.segment) ^ (mid & mask), (base + 2 * self.segment) ^ (low & mask)])
        return slots, ((h ^ (h >> np.uint64(29))) & np.uint64(255)).astype(np.uint8)

    def _peel(self, keys: np.ndarray) -> list | None:
        slots, prints = self._place(keys)
        size = len(self.table)
        number = np.arange(len(keys))
        held = np.bincount(slots.ravel(), minlength=size)
        sums = np.bincount(slots.ravel(), weights=np.tile(number, 3), minlength=size).astype(np.int64)
        order, left = [], len(keys)
        single = np.flatnonzero(held == 1)
        while left and len(single):
            who, first = np.unique(sums[single], return_index=True)
            at = single[first]
            order.append((slots[:, who], prints[who], at))
            gone = slots[:, who].ravel()
            np.subtract.at(held, gone, 1)
            np.subtract.at(sums, gone, np.tile(who, 3))
            left -= len(who)
            gone = np.unique(gone)
            single = gone[held[gone] == 1]
        return None if left else order

    def _fill(self, order: list) -> None:
        for slots, prints, at in reversed(order):
            value = prints.copy()
            for s in slots:
                value ^= np.where(s == at, np.uint8(0), self.table[s])
            self.table[at] = value

    def has(self, keys: np.ndarray) -> np.ndarray:
        slots, prints = self._place(np.asarray(keys, np.uint64))
        return (self.table[slots[0]] ^ self.table[slots[1]] ^ self.table[slots[2]]) == prints

    def to_bytes(self) -> bytes:
        return np.array([self.seed, self.segment, self.count], np.int64).tobytes() + self.table.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> FuseFilter:
        seed, segment, count = np.frombuffer(data, np.int64, 3)
        return cls(int(seed), int(segment), int(count), np.frombuffer(data, np.uint8, offset=24))


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, SPACE + "+", " ")


def digests(docs: DataFrame) -> DataFrame:
    """(doc_id, sha): SHA-256 of the normalised text, 32 bytes."""
    return doc_table(docs).select("doc_id", F.unhex(F.sha2(normalised(F.col("text")).cast("binary"), 256)).alias("sha"))


@dataclass
class Snapshot:
    """buckets: (sha, keep_id, n); filters: (shard, filter)."""

    buckets: DataFrame
    filters: DataFrame
    shards: int


def _key(sha: Column) -> Column:
    """The first eight bytes of a digest, as a long."""
    return F.conv(F.substring(F.hex(sha), 1, 16), 16, -10).cast("long")


def _shard(key: Column, shards: int) -> Column:
    return F.pmod(key, F.lit(shards)).cast("int")


def grouped(rows: DataFrame) -> DataFrame:
    """Exact groups (sha, keep_id, n) of digest rows, combined before the shuffle."""
    return rows.groupBy("sha").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("n"))


def build_snapshot(rows: DataFrame, shard_keys: int = SHARD_KEYS) -> Snapshot:
    """Exact buckets and filters of digest rows; nothing in it changes afterwards."""
    buckets = staged(grouped(rows), "buckets")
    shards = max(16, -(-buckets.count() // shard_keys))

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "filter": [FuseFilter.build(pdf["key"].to_numpy().view(np.uint64)).to_bytes()]})

    keyed = buckets.select(_key(F.col("sha")).alias("key")).select("key", _shard(F.col("key"), shards).alias("shard"))
    return Snapshot(buckets, staged(keyed.groupBy("shard").applyInPandas(build, "shard int, filter binary"), "filters"), shards)


def screen(snapshot: Snapshot, groups: DataFrame) -> DataFrame:
    """The distinct digests of a batch with ``maybe``: whether the snapshot may hold them."""

    def ask(new: pd.DataFrame, filters: pd.DataFrame) -> pd.DataFrame:
        if not len(new):
            return pd.DataFrame({"sha": [], "maybe": []})
        hit = FuseFilter.from_bytes(filters["filter"].iloc[0]).has(new["key"].to_numpy().view(np.uint64)) if len(filters) else np.zeros(len(new), bool)
        return pd.DataFrame({"sha": new["sha"], "maybe": hit})

    keyed = groups.select("sha", _key(F.col("sha")).alias("key")).select("sha", "key", _shard(F.col("key"), snapshot.shards).alias("shard"))
    return keyed.groupBy("shard").cogroup(snapshot.filters.groupBy("shard")).applyInPandas(ask, "sha binary, maybe boolean")


def admit(snapshot: Snapshot, batch: DataFrame, docs: DataFrame) -> DataFrame:
    """Groups of a batch against a snapshot: (sha, new_id, new_n, old_id, old_n, same).

    ``same`` is true where an exact bucket holds the same bytes; false or null otherwise.
    ``docs`` has the texts of both sides; only those of the representatives on each side
    of a positive are fetched.
    """
    groups = staged(grouped(batch), "batch")
    asked = screen(snapshot, groups).where("maybe").select("sha")
    pairs = staged(groups.join(asked, "sha").select("sha", F.col("keep_id").alias("new_id")).join(snapshot.buckets.select("sha", F.col("keep_id").alias("old_id"), F.col("n").alias("old_n")), "sha"), "positives")
    wanted = pairs.select(F.explode(F.array("new_id", "old_id")).alias("_end")).distinct()
    texts = doc_table(docs).join(wanted, F.col("doc_id").eqNullSafe(F.col("_end")), "left_semi").select("doc_id", normalised(F.col("text")).alias("norm"))
    texts = texts.withColumn("sha", F.unhex(F.sha2(F.col("norm").cast("binary"), 256)))
    ends = pairs.select(F.col("sha").alias("_sha"), F.col("new_id").alias("_end")).union(pairs.select("sha", "old_id")).distinct()
    checked = texts.join(ends, (F.col("sha") == F.col("_sha")) & F.col("doc_id").eqNullSafe(F.col("_end"))).groupBy("sha").agg((F.min("norm") == F.max("norm")).alias("same"))
    hits = pairs.drop("new_id").join(checked, "sha")
    return groups.select("sha", F.col("keep_id").alias("new_id"), F.col("n").alias("new_n")).join(hits, "sha", "left")


def exact_dedup(docs: DataFrame, in_snapshot: Column | None = None) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for every row of ``docs``.

    ``in_snapshot`` says which rows make the immutable snapshot; the others come in as a
    batch. By default rows are dealt by a hash of ``doc_id``, and the result is the same
    for any deal.
    """
    docs = docs.select("doc_id", "text")
    part = (F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0) if in_snapshot is None else in_snapshot
    rows = staged(digests(docs).withColumn("old", F.coalesce(part, F.lit(False))), "digests")
    snapshot = build_snapshot(rows.where("old"))
    came = staged(admit(snapshot, rows.where(~F.col("old")), docs), "admitted")
    met = came.where("same").select("sha", F.least("new_id", "old_id").alias("keep_id"), (F.col("new_n") + F.col("old_n")).alias("n"))
    fresh = came.where("not coalesce(same, false)").select("sha", F.col("new_id").alias("keep_id"), F.col("new_n").alias("n"), F.lit(False).alias("old"))
    held = snapshot.buckets.join(met.select("sha"), "sha", "left_anti").select("sha", "keep_id", "n", F.lit(True).alias("old"))
    sides = fresh.union(held).unionByName(met.select("sha", "keep_id", "n", F.explode(F.array(F.lit(True), F.lit(False))).alias("old")))
    out = rows.join(sides, ["sha", "old"])
    return out.select("doc_id", "keep_id", F.col("n").alias("group_size"), F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns."""
    kept = exact_dedup(docs).where("kept").select(F.col("doc_id").alias("_kept_id")).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["_kept_id"]), "left_semi")
