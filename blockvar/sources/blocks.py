"""Blocks as a data source and as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

from blockvar.operators.sampling import block_starts


class BlockPartition(InputPartition):
    def __init__(self, block: int, start: int):
        self.block, self.start = block, start


class BlockReader(DataSourceReader):
    """One input partition per block. Reads positions and keys of a layout; its folder must be mounted by the executors."""

    def __init__(self, options: dict):
        self.n, self.b, self.r = (int(options[k]) for k in ("n", "b", "r"))
        self.seed, self.path = int(options.get("seed", "0")), options["path"].removeprefix("file://").removeprefix("file:")

    def partitions(self) -> list[BlockPartition]:
        return [BlockPartition(k, s) for k, s in enumerate(block_starts(self.n, self.r, self.seed, 0))]

    def read(self, partition: BlockPartition) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        size = min(self.b, self.n)
        first = min(size, self.n - partition.start)
        for low, count, base in ((partition.start, first, 0), (0, size - first, first)):
            if count:
                rows = pq.read_table(self.path, columns=["pos", "rec_key"], filters=[("pos", ">=", low), ("pos", "<", low + count)])
                i = pc.add(pc.subtract(rows["pos"], low), base)
                table = pa.table({"block": pa.array([partition.block] * len(rows), pa.int32()), "i": i.cast(pa.int64()), "rec_key": rows["rec_key"]})
                yield from table.to_batches()


class HashedBlocks(DataSource):
    """``spark.read.format('hashed_blocks')`` with options path, n, b, r, seed."""

    @classmethod
    def name(cls) -> str:
        return "hashed_blocks"

    def schema(self) -> str:
        return "block int, i long, rec_key long"

    def reader(self, schema: object) -> BlockReader:
        return BlockReader(self.options)


@udtf(returnType="block_id int, i long, pos long")
class BlockPositions:
    """block_positions(n, b, r, seed): the positions that the blocks of round 0 load, wrapping at the end."""

    def eval(self, n: int, b: int, r: int, seed: int) -> Iterator[tuple[int, int, int]]:
        for k, start in enumerate(block_starts(n, r, seed, 0)):
            for i in range(min(b, n)):
                yield k, i, (start + i) % n


def register(spark: SparkSession) -> None:
    spark.dataSource.register(HashedBlocks)
    spark.udtf.register("block_positions", BlockPositions)
