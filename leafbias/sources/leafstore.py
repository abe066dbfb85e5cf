"""The leaf store: indexed points in blocks of whole leaves, read without the blocks that aren't hit."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition

#: Leaves in a block unless said otherwise, and rows up to which hits are sent to every executor.
LEAVES_PER_BLOCK = 1024
BROADCAST_HITS = 1_000_000
#: Column metadata that says how many leaves a block holds.
PER_BLOCK = "leaves_per_block"


def block_of(leaf_id: Column | str, leaves_per_block: int) -> Column:
    return F.floor((F.col(leaf_id) if isinstance(leaf_id, str) else leaf_id) / leaves_per_block).cast("long")


def save(indexed: DataFrame, path: str, leaves_per_block: int = LEAVES_PER_BLOCK) -> None:
    """Writes blocks as partitions, each sorted by leaf and slot, so that row groups prune by leaf.

    The number of leaves in a block lies beside the data.
    """
    rows = indexed.withColumn("block_id", block_of("leaf_id", leaves_per_block))
    rows.repartition("block_id").sortWithinPartitions("block_id", "leaf_id", "slot").write.partitionBy("block_id").mode("overwrite").parquet(path)
    layout = indexed.sparkSession.createDataFrame([(leaves_per_block,)], f"{PER_BLOCK} long")
    layout.coalesce(1).write.mode("overwrite").parquet(f"{path.rstrip('/')}/_layout")


def save_bucketed(rows: DataFrame, table: str, path: str, buckets: int, key: str = "leaf_id") -> DataFrame:
    """Writes ``rows`` as a table in buckets of ``key``; tables with as many buckets join on it without a shuffle."""
    rows.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).mode("overwrite").option("path", path).saveAsTable(table)
    return rows.sparkSession.table(table)


def load(spark: SparkSession, path: str) -> DataFrame:
    """The points of a store; ``block_id`` knows the store's own block size."""
    held = spark.read.parquet(f"{path.rstrip('/')}/_layout").first()[0]
    rows = spark.read.parquet(path)
    return rows.withColumn("block_id", F.col("block_id").cast("long")).withMetadata("block_id", {PER_BLOCK: held})


def leaves_per_block(indexed: DataFrame) -> int | None:
    """Leaves in a block of a loaded store; None where there are no blocks to prune by."""
    found = [f for f in indexed.schema.fields if f.name == "block_id"]
    return found[0].metadata.get(PER_BLOCK) if found else None


def on_blocks(indexed: DataFrame, hits: DataFrame, *keys: str, expected: float | None = None) -> tuple[DataFrame, list[str]]:
    """``hits`` made ready for one join with ``indexed``, and the columns of that join.

    Over a store the join has ``block_id`` too, so that partitions without a hit are pruned at
    run time. Hits that are known to be few are sent to every executor; without an expected
    number the planner decides by their size.
    """
    per = leaves_per_block(indexed)
    if per:
        hits, keys = hits.withColumn("block_id", block_of("leaf_id", per)), ("block_id", *keys)
    return F.broadcast(hits) if expected is not None and expected <= BROADCAST_HITS else hits, list(keys)


def fetch_leaves(indexed: DataFrame, hits: DataFrame, expected: float | None = None) -> DataFrame:
    """Rows of the leaves in ``hits`` (leaf_id), by one semi join."""
    small, keys = on_blocks(indexed, hits, "leaf_id", expected=expected)
    return indexed.join(small, keys, "left_semi").select(*indexed.columns)


def save_directory(directory: DataFrame, path: str) -> None:
    """The small sequential files of the directory, sorted by leaf; as many as tasks may read at once."""
    directory.repartitionByRange(directory.sparkSession.sparkContext.defaultParallelism, "leaf_id").sortWithinPartitions("leaf_id").write.mode("overwrite").parquet(path)


class _Blocks(DataSourceReader):
    """One partition for each block file that the filters leave."""

    def __init__(self, path: str, schema):
        import pyarrow.parquet as pq

        self.path, self.schema, self.leaves = path, schema, None
        self.per = pq.read_table(f"{path.rstrip('/')}/_layout").column(PER_BLOCK)[0].as_py()

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("leaf_id",):
                self.leaves = {f.value} if self.leaves is None else self.leaves & {f.value}
            elif isinstance(f, In) and f.attribute == ("leaf_id",):
                self.leaves = set(f.value) if self.leaves is None else self.leaves & set(f.value)
            else:
                yield f

    def partitions(self) -> list[InputPartition]:
        import pyarrow.dataset as ds

        files = ds.dataset(self.path, partitioning="hive").files
        if self.leaves is not None:
            blocks = {leaf // self.per for leaf in self.leaves}
            files = [f for f in files if int(f.split("block_id=")[1].split("/")[0]) in blocks]
        return [InputPartition(f) for f in files] or [InputPartition(None)]

    def read(self, partition: InputPartition):
        if partition.value is None:
            return
        import pyarrow.parquet as pq

        names = [f.name for f in self.schema.fields]
        rule = [("leaf_id", "in", sorted(self.leaves))] if self.leaves is not None else None
        yield from pq.read_table(partition.value, columns=names, filters=rule, partitioning=None).to_batches()


class LeafStore(DataSource):
    """``spark.read.format("leafstore").load(path)``: leaf filters reach the files. Paths that every executor can open."""

    @classmethod
    def name(cls) -> str:
        return "leafstore"

    def schema(self) -> str:
        import pyarrow.dataset as ds

        kinds = {"int64": "bigint", "int32": "int", "double": "double", "string": "string"}
        found = ds.dataset(ds.dataset(self.options["path"], partitioning="hive").files[0]).schema
        return ", ".join(f"{f.name} {kinds[str(f.type)]}" for f in found if f.name != "block_id")

    def reader(self, schema) -> DataSourceReader:
        return _Blocks(self.options["path"], schema)


def register(spark: SparkSession) -> None:
    """Makes the format known; rows that its filters take are checked by the reader alone."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(LeafStore)
