"""Token-ID / binary output (operator 9): fixed-stride shards in training order.

Documents are tokenised and cut into sequences of at most ``LENGTH`` ids. The sequences
are staged, and numbered densely in the order of a hash of document and piece; a keyed Feistel
permutation with cycle-walking gives every number its global slot, so the training order is a
function of the documents and the key, whatever their files and partitions.

Numbers are found over narrow rows, and come back to the staged ids as one array for each
staging task: the ids are staged in buckets of tasks and meet their slots there. Ids move
once: rows go to the range partition of their slot; ``SHARD`` consecutive slots make one
shard, whose payload holds one record of fixed stride for each slot. Slot s lies in shard s // SHARD at byte
(s % SHARD) * stride, so that a reader goes on sequentially from any slot.

A record is: doc_id (int64), piece (int32), number of ids (int32), then the ids (uint16 for
vocabularies of up to 65,536 ids, else uint32), padded with zeros, little-endian. Null and empty texts give the end token alone. A null
``doc_id`` is written as -1. Rows that repeat are sequences of their own. An empty table
gives no shard. Other columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import arrow_map, delete_at_exit, mix64, shared_dir, staged
from .packing import TOKENIZER, encoder, pieces

LENGTH, SHARD, KEY = 1024, 1024, 20240607
#: Sequences that one bucket of numbers is meant for.
BUCKET_ROWS = 200_000
HEAD = np.dtype([("doc_id", "<i8"), ("piece", "<i4"), ("n", "<i4")])


class Feistel:
    """A keyed bijection of range(n): four Feistel rounds over an even number of bits, walked until inside."""

    def __init__(self, n: int, key: int = KEY, rounds: int = 4):
        self.n = n
        self.half = max(1, -(-max(1, (max(n, 2) - 1).bit_length()) // 2))
        self.keys = mix64(np.arange(1, rounds + 1, dtype=np.uint64) + np.uint64(key % (1 << 64)))

    def _once(self, x: np.ndarray, keys: np.ndarray, back: bool) -> np.ndarray:
        half, mask = np.uint64(self.half), np.uint64((1 << self.half) - 1)
        left, right = x >> half, x & mask
        for k in keys[::-1] if back else keys:
            if back:
                left, right = right ^ (mix64(left ^ k) & mask), left
            else:
                left, right = right, left ^ (mix64(right ^ k) & mask)
        return left << half | right

    def _walk(self, x: np.ndarray, back: bool) -> np.ndarray:
        y = self._once(np.asarray(x).astype(np.uint64), self.keys, back)
        while (out := y >= np.uint64(self.n)).any():
            y[out] = self._once(y[out], self.keys, back)
        return y.astype(np.int64)

    def slot(self, number: np.ndarray) -> np.ndarray:
        return self._walk(number, False)

    def number(self, slot: np.ndarray) -> np.ndarray:
        return self._walk(slot, True)


def numbered(rows: DataFrame) -> tuple[DataFrame, int]:
    """Narrow rows (doc_id, piece, ids_crc32, ...) with a dense ``number`` from 0, and how many there are.

    The order is that of a hash of document and piece, then these and the ids; rows that are
    equal in all are one as good as another. Hash buckets are ranked by themselves, and their
    counts give the offsets.
    """
    total = rows.count()
    buckets = max(1, -(-total // BUCKET_ROWS))
    rows = rows.withColumn("_h", F.xxhash64("doc_id", "piece")).withColumn("_b", F.pmod("_h", F.lit(buckets)))
    counts = staged(rows.groupBy("_b").agg(F.count(F.lit(1)).alias("n")), "counts")
    ahead = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)  # a row for each bucket
    offsets = counts.select("_b", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("_ahead"))
    within = F.row_number().over(Window.partitionBy("_b").orderBy("_h", "doc_id", "piece", "ids_crc32"))
    return rows.withColumn("_at", within).join(offsets, "_b").withColumn("number", F.col("_at") - 1 + F.col("_ahead")).drop("_h", "_b", "_at", "_ahead"), total


def in_order(made: DataFrame, key: int = KEY) -> tuple[DataFrame, int]:
    """Staged sequences (with ``_task`` and ``_seq``, their staging task and place there) with their global ``slot``, and how many there are."""
    narrow, total = numbered(made.select("_task", "_seq", "doc_id", "piece", "ids_crc32"))

    @F.pandas_udf("long")
    def slot(number: pd.Series) -> pd.Series:
        return pd.Series(Feistel(max(1, total), key).slot(number.to_numpy()))

    placed = narrow.select("_task", "_seq", slot("number").alias("slot"))
    of_task = placed.groupBy("_task").agg(F.transform(F.sort_array(F.collect_list(F.struct("_seq", "slot"))), lambda x: x["slot"]).alias("_slots"))
    joined = made.join(of_task, "_task")  # buckets of tasks: only the slots move
    return joined.withColumn("slot", F.element_at("_slots", F.col("_seq") + 1)).drop("_slots", "_task", "_seq"), total


def staged_by_task(made: DataFrame) -> DataFrame:
    """``made`` staged with ``_task`` and ``_seq``, in at least as many buckets of tasks as there are tasks; rows stay where they are written."""
    spark, name = made.sparkSession, f"leafbias_sequences_{uuid.uuid4().hex}"
    path = f"{shared_dir(spark)}/{name}"
    # with fewer buckets than shuffle partitions the planner would move both sides of the join
    tasks = max(1, made.rdd.getNumPartitions(), int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = made.withColumn("_id", F.monotonically_increasing_id())
    rows = rows.withColumns({"_task": F.shiftright("_id", 33), "_seq": F.col("_id").bitwiseAND(F.lit((1 << 33) - 1)).cast("int")}).drop("_id")
    rows.write.bucketBy(min(tasks, 100_000), "_task").option("path", path).saveAsTable(name)
    held = spark.table(name)
    spark.sql(f"DROP TABLE {name}")  # the entry of the catalog; the files stay until the session ends
    delete_at_exit(spark, path)
    return held


def shards(docs: DataFrame, length: int = LENGTH, shard: int = SHARD, key: int = KEY, tokenizer: str = TOKENIZER, folder: str | None = None) -> DataFrame:
    """(shard, first_slot, n, stride, id_bytes, payload): the training set as fixed-stride shards."""
    wide = 2 if encoder(tokenizer, folder).tokenizer.get_vocab_size() <= 1 << 16 else 4
    made = pieces(docs, length, tokenizer, folder, id_bytes=wide).select("doc_id", "piece", "ids_crc32", "ids")
    rows, total = in_order(staged_by_task(made), key)
    rows = rows.drop("ids_crc32")
    rows = rows.withColumn("shard", F.floor(F.col("slot") / shard).cast("long"))
    stride = HEAD.itemsize + wide * length

    def write(pdf: pd.DataFrame) -> pd.DataFrame:
        """One shard: a bounded number of records of fixed size."""
        pdf = pdf.sort_values("slot")
        first = int(pdf["shard"].iloc[0]) * shard
        out = bytearray(stride * len(pdf))
        for k, (d, p, ids) in enumerate(zip(pdf["doc_id"], pdf["piece"], pdf["ids"])):
            at = k * stride
            struct.pack_into("<qii", out, at, -1 if pd.isna(d) else int(d), p, len(ids) // wide)
            out[at + HEAD.itemsize : at + HEAD.itemsize + len(ids)] = ids
        assert pdf["slot"].tolist() == list(range(first, first + len(pdf)))
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "first_slot": [first], "n": [len(pdf)], "stride": [stride], "id_bytes": [wide], "payload": [bytes(out)]})

    parts = max(1, -(-total // shard))
    dealt = rows.repartitionByRange(min(parts, 20000), "shard")
    return dealt.groupBy("shard").applyInPandas(write, "shard long, first_slot long, n long, stride long, id_bytes int, payload binary")


def save(made: DataFrame, path: str) -> None:
    """Writes the shards, one row each, in the order of their slots."""
    # payloads are megabytes: small row groups bound what writers and readers hold
    small = {"parquet.block.size": 16 << 20, "parquet.block.size.row.check.min": 1, "parquet.page.size.row.check.min": 1, "parquet.enable.dictionary": "false", "compression": "zstd"}
    made.write.mode("errorifexists").options(**small).parquet(path)


def saved(made: DataFrame) -> DataFrame:
    """The shards as they are read again after saving them in the shared folder, until the session ends."""
    spark = made.sparkSession
    path = f"{shared_dir(spark)}/leafbias-shards-{uuid.uuid4().hex}"
    save(made, path)
    delete_at_exit(spark, path)
    return spark.read.schema(made.schema).parquet(path)


def read_from(made: DataFrame, slot: int = 0, shard: int = SHARD) -> Iterator[tuple[int, int, int, list[int]]]:
    """(slot, doc_id, piece, ids) from ``slot`` on, shard after shard."""
    for r in made.where(F.col("shard") >= slot // shard).orderBy("shard").toLocalIterator():
        for s in range(max(slot, r["first_slot"]), r["first_slot"] + r["n"]):
            yield (s, *record(bytes(r["payload"]), (s - r["first_slot"]) * r["stride"], r["id_bytes"]))


def record(payload: bytes, at: int, id_bytes: int) -> tuple[int, int, list[int]]:
    d, p, n = np.frombuffer(payload, HEAD, 1, at)[0]
    return int(d), int(p), np.frombuffer(payload, f"<u{id_bytes}", n, at + HEAD.itemsize).tolist()


def save_files(made: DataFrame, uri: str) -> DataFrame:
    """One binary file for each shard under ``uri``, and the index table (shard, first_slot, n, stride, id_bytes, name).

    ``uri`` is a folder that every executor reaches by a file system of Arrow (file, s3, gs,
    hdfs). A file is written under another name and moved, so that a task that runs again
    leaves whole files only. Slot s is ``stride`` bytes at (s - first_slot) * stride of its file.
    """

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        system, root = _system(uri)
        system.create_dir(root, recursive=True)
        names = ("shard", "first_slot", "n", "stride", "id_bytes", "payload")
        for batch in batches:
            for shard, first, n, stride, wide, payload in zip(*(batch.column(c).to_pylist() for c in names)):
                name = f"shard-{shard:012d}.bin"
                own = f"{root}/.{name}.{uuid.uuid4().hex}"
                with system.open_output_stream(own, compression=None) as out:
                    out.write(payload)
                system.move(own, f"{root}/{name}")
                yield {"shard": [shard], "first_slot": [first], "n": [n], "stride": [stride], "id_bytes": [wide], "name": [name]}

    index = arrow_map(made.select("shard", "first_slot", "n", "stride", "id_bytes", "payload"), write, "shard long, first_slot long, n long, stride long, id_bytes int, name string")
    index.write.mode("overwrite").parquet(f"{uri.rstrip('/')}/_index")
    return made.sparkSession.read.parquet(f"{uri.rstrip('/')}/_index")


def _system(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def read_files(uri: str, slot: int = 0) -> Iterator[tuple[int, int, int, list[int]]]:
    """(slot, doc_id, piece, ids) from ``slot`` on: one seek, then file after file; no Spark is needed."""
    import pyarrow.parquet as pq

    system, root = _system(uri)
    index = pq.read_table(f"{root}/_index", filesystem=system).sort_by("first_slot").to_pylist()
    for row in index:
        if row["first_slot"] + row["n"] <= slot:
            continue
        with system.open_input_file(f"{root}/{row['name']}") as f:
            f.seek(max(0, slot - row["first_slot"]) * row["stride"])
            for s in range(max(slot, row["first_slot"]), row["first_slot"] + row["n"]):
                yield (s, *record(f.read(row["stride"]), 0, row["id_bytes"]))


def listing(made: DataFrame) -> DataFrame:
    """(slot, shard, byte_offset, doc_id, piece, length, ids_crc32), read back from the payloads."""
    import zlib

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            for shard, first, n, stride, wide, payload in zip(*(batch.column(c).to_pylist() for c in ("shard", "first_slot", "n", "stride", "id_bytes", "payload"))):
                heads = np.ndarray((n,), HEAD, payload, 0, (stride,))  # the records' heads, one stride apart
                at = np.arange(n, dtype=np.int64) * stride
                crc = [zlib.crc32(np.frombuffer(payload, f"<u{wide}", int(m), a + HEAD.itemsize).astype("<u4").tobytes()) for a, m in zip(at.tolist(), heads["n"])]
                yield {"slot": first + np.arange(n), "shard": np.full(n, shard), "byte_offset": at, "doc_id": heads["doc_id"].astype(np.int64), "piece": heads["piece"].astype(np.int32), "length": heads["n"].astype(np.int64), "ids_crc32": np.array(crc, np.int64)}

    return arrow_map(made.select("shard", "first_slot", "n", "stride", "id_bytes", "payload"), work, "slot long, shard long, byte_offset long, doc_id long, piece int, length long, ids_crc32 long")
