"""SimHash near-dedup (operator 5) by a grid range join over segment popcounts.

A fingerprint is mapped to the vector of the bit counts of its 32 two-bit segments. The
Manhattan distance of two such vectors never exceeds the Hamming distance of the
fingerprints, so all pairs within two bits lie within Manhattan distance two on the integer
grid, and two such grid points always have a common neighbour (or are neighbours) at
distance one. Every distinct fingerprint therefore enters its own grid cell and the cells
one step away, at most 65; candidates meet in a cell and are verified bit by bit there. A
cell gives links that span its linked fingerprints, never all its pairs.

Null and empty texts, and texts of white space only, have fingerprint zero, which links
like any other. Rows that repeat a text share a fingerprint; rows that repeat a ``doc_id``
are one document. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, doc_table, staged
from .components import connected_components

#: Fixed values of the contract: words in a shingle, XXH64 seed, bits that may differ.
SHINGLE, SEED, RADIUS = 3, 42, 2
LOW_BITS = 0x5555555555555555
#: Members of a cell that are compared with each other in one block.
BLOCK = 512


def fingerprint(text: bytes, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Unsigned 64-bit SimHash of a UTF-8 text."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(joined, seed)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    first, last = starts[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist()
    digest = xxhash.xxh64_intdigest
    ones = np.zeros(64, np.int64)
    for i in range(0, len(first), 1 << 16):
        h = np.array([digest(joined[s:e], seed) for s, e in zip(first[i : i + (1 << 16)], last[i : i + (1 << 16)])], np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > len(first), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            prints = np.array([fingerprint(t.encode(), shingle, seed) for t in batch.column("text").to_pylist()], np.uint64)
            yield {"doc_id": batch.column("doc_id"), "fp": prints.view(np.int64)}

    return arrow_map(doc_table(docs), work, "doc_id long, fp long")


def cells(prints: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Grid cells of uint64 fingerprints as (cell, fingerprint) rows."""
    low = np.uint64(LOW_BITS)
    code = (prints & low) + ((prints >> np.uint64(1)) & low)
    at, of = [code], [prints]
    for i in range(0, 64, 2):
        digit = (code >> np.uint64(i)) & np.uint64(3)
        for skipped, flip in ((2, 1), (0, 3)):
            ok = digit != skipped
            at.append(code[ok] ^ np.uint64(flip << i))
            of.append(prints[ok])
    return np.concatenate(at), np.concatenate(of)


def _near(f: np.ndarray, radius: int) -> Iterator[tuple[int, np.ndarray]]:
    for i in range(0, len(f), BLOCK):
        yield i, np.bitwise_count(f[i : i + BLOCK, None] ^ f[None, :]) <= radius


def spanning(f: np.ndarray, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Links (fingerprint, smallest index reachable in the cell) that span what is linked in a cell.

    Fingerprints within two bits agree in one of three parts, so that a large cell is taken
    apart by each part in turn and only what agrees is compared.
    """
    if len(f) > 2 * BLOCK:
        a, b = [], []
        for shift, width in ((0, 21), (21, 21), (42, 22)):
            part = (f >> np.uint64(shift)) & np.uint64((1 << width) - 1)
            order = np.argsort(part, kind="stable")
            cuts = np.flatnonzero(np.diff(part[order])) + 1
            for group in np.split(order, cuts):
                if 1 < len(group) < len(f):
                    x, y = spanning(f[group], radius)
                elif len(group) > 1:
                    x, y = _spread(f, radius)
                else:
                    continue
                a.append(x)
                b.append(y)
        return (np.concatenate(a), np.concatenate(b)) if a else (f[:0], f[:0])
    return _spread(f, radius)


def _spread(f: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    label, k = np.arange(len(f), dtype=np.int32), np.int32(len(f))
    while True:
        new = label.copy()
        for i, near in _near(f, radius):
            new[i : i + len(near)] = np.where(near, label[None, :], k).min(axis=1)
        new = np.minimum(new, new[new])
        if np.array_equal(new, label):
            off = label != np.arange(k)
            return f[off], f[label[off]]
        label = new


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    """Links from rows that come sorted by cell; a cell may run over several batches."""
    kept_c, kept_f = np.zeros(0, np.int64), np.zeros(0, np.uint64)

    def close(c: np.ndarray, f: np.ndarray) -> dict | None:
        starts = np.concatenate([[0], np.flatnonzero(np.diff(c)) + 1])
        sizes = np.diff(np.concatenate([starts, [len(c)]]))
        two = starts[sizes == 2]
        ok = np.bitwise_count(f[two] ^ f[two + 1]) <= RADIUS
        a, b = [f[two][ok]], [f[two + 1][ok]]
        for s, n in zip(starts[sizes > 2].tolist(), sizes[sizes > 2].tolist()):
            x, y = spanning(f[s : s + n])
            a.append(x)
            b.append(y)
        a, b = np.concatenate(a), np.concatenate(b)
        if not len(a):
            return None
        pair = np.unique(np.stack([a, b], axis=1), axis=0)
        return {"a": np.ascontiguousarray(pair[:, 0]).view(np.int64), "b": np.ascontiguousarray(pair[:, 1]).view(np.int64)}

    for batch in batches:
        c = np.concatenate([kept_c, batch.column("cell").to_numpy()])
        f = np.concatenate([kept_f, batch.column("fp").to_numpy().view(np.uint64)])
        if not len(c):
            continue
        last = len(c) - int(np.argmax(c[::-1] != c[-1])) if c[0] != c[-1] else 0
        if last and (out := close(c[:last], f[:last])):
            yield out
        kept_c, kept_f = c[last:], f[last:]
    if len(kept_c) and (out := close(kept_c, kept_f)):
        yield out


def near_links(prints: DataFrame) -> DataFrame:
    """Links (a, b) that span all pairs of distinct fingerprints ``fp`` within two bits."""

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            f = batch.column("fp").to_numpy().view(np.uint64)
            for i in range(0, len(f), 1 << 14):
                cell, of = cells(f[i : i + (1 << 14)])
                yield {"cell": cell.view(np.int64), "fp": of.view(np.int64)}

    grid = arrow_map(prints.select("fp"), spread, "cell long, fp long")
    return arrow_map(grid.repartition("cell").sortWithinPartitions("cell"), _links, "a long, b long")


def simhash_groups(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of ``docs``.

    ``component_id`` is the smallest ``doc_id`` reachable over links, itself included.
    """
    rows = staged(fingerprints(docs), "fingerprints")
    prints = staged(rows.groupBy("fp").agg(F.min("doc_id").alias("rep")), "prints")
    found = connected_components(near_links(prints))
    placed = prints.join(found.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "rep", F.coalesce("root", "fp").alias("root"))
    lowest = placed.groupBy("root").agg(F.min("rep").alias("component_id"))
    labels = placed.join(lowest, "root").select("fp", "component_id")
    return rows.join(labels, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose ``doc_id`` is the smallest of its near-copies, with all columns."""
    kept = simhash_groups(docs).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_kept_id")).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["_kept_id"]), "left_semi")
