"""Helpers that the training-data operators share."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as the operators' contracts define it.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor can reach: ``spark.checkpoint.dir``, else what the session set; in local mode one of our own."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    own = tempfile.mkdtemp(prefix="leafbias-")
    atexit.register(shutil.rmtree, own, True)
    spark.sparkContext.setCheckpointDir(own)
    return own.rstrip("/")


def delete_at_exit(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)


def staged(df: DataFrame, tag: str) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it back, which cuts its lineage.

    The files survive lost executors, and their real size lets adaptive execution choose
    joins. They are deleted when the session ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/leafbias-{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    delete_at_exit(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def doc_table(docs: DataFrame, *more: str) -> DataFrame:
    """``doc_id`` and ``text`` (null text: empty), and the further columns asked for; others are left out."""
    return docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), *more)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def remainder(doc_id: Column, base: int) -> Column:
    """crc32 of ``doc_id`` as text, modulo ``base``; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(base)).cast("int")


def arrow_map(df: DataFrame, work: Callable[[Iterator[pa.RecordBatch]], Iterable[dict]], schema: str) -> DataFrame:
    """``mapInArrow`` for functions that yield dicts of columns."""
    from pyspark.sql.types import StructType
    from pyspark.sql.pandas.types import to_arrow_schema

    made = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns in work(batches):
            yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type, from_pandas=False) for f in made], schema=made)
        columns = None
        give_back()

    return df.mapInArrow(run, schema)


def give_back() -> None:
    """Hands free memory back to the system, since a worker waits for other tasks after its own."""
    import ctypes

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def slices(texts: pa.Array, limit: int) -> Iterator[tuple[int, int]]:
    """Ranges of rows with about ``limit`` bytes of text each."""
    size = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
    at = 0
    while at < len(texts):
        end = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + limit)))
        yield at, min(end, len(texts))
        at = end


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """XXH64 of the words of some texts, one text after the other, and the number of each text.

    Each distinct word is hashed once.
    """
    split = pc.ascii_split_whitespace(texts.cast(pa.large_string()))
    coded = split.flatten().dictionary_encode()
    words = coded.dictionary
    _, offsets, data = words.buffers()
    ends = np.frombuffer(offsets, np.int64)[words.offset : words.offset + len(words) + 1] if len(words) else np.zeros(1, np.int64)
    raw, bound = data.to_pybytes() if data is not None else b"", ends.tolist()
    table = np.fromiter((xxhash.xxh64_intdigest(raw[a:z]) for a, z in zip(bound, bound[1:])), np.uint64, len(words))
    real = np.diff(ends) > 0  # white space at an end leaves an empty one
    at = coded.indices.to_numpy()
    keep = real[at]
    upto = np.concatenate([[0], np.cumsum(keep)])
    return table[at[keep]], np.diff(upto[split.offsets.to_numpy().astype(np.int64)])


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser over uint64 (the well-known 64-bit avalanche mix)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x
