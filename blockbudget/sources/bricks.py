"""Raw float bricks: files of one block's values each, little-endian 32-bit, x fastest.

``write_bricks`` lays them out as <root>/frame=<f>/<block>.f32; ``read_bricks`` reads them through
Spark's own file systems; ``BrickSource`` is the same as a Python data source for paths that
every node mounts.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "frame int, block_id bigint, dims array<int>, values array<float>"


def write_bricks(blocks: DataFrame, root: str) -> None:
    """One file a block, written where the partition runs; ``root`` must be a mount that all nodes share."""

    def run(rows) -> None:
        for r in rows:
            folder = Path(root) / f"frame={r['frame']}"
            folder.mkdir(parents=True, exist_ok=True)
            (folder / f"{r['block_id']}.f32").write_bytes(np.asarray(r["values"], "<f4").tobytes())

    blocks.select("frame", "block_id", "values").foreachPartition(run)


def read_bricks(spark: SparkSession, root: str, dims: tuple[int, ...]) -> DataFrame:
    """Blocks of a brick folder by the binary reader, which prunes frames and reads any file system."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.f32").option("recursiveFileLookup", "true").load(root)
    keyed = files.select(F.regexp_extract("path", r"frame=(\d+)", 1).cast("int").alias("frame"), F.regexp_extract("path", r"(\d+)\.f32$", 1).cast("long").alias("block_id"), "content")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values = [np.frombuffer(c, "<f4").tolist() for c in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([list(dims)] * len(values), pa.list_(pa.int32())), pa.array(values, pa.list_(pa.float32()))], ["frame", "block_id", "dims", "values"])

    return keyed.mapInArrow(run, SCHEMA)


class _Brick(InputPartition):
    def __init__(self, path: str, frame: int, block_id: int):
        self.path, self.frame, self.block_id = path, frame, block_id


class _BrickReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.root = options["path"]
        self.dims = [int(x) for x in options.get("dims", "4,4,4").split(",")]

    def partitions(self) -> list[_Brick]:
        found = sorted(Path(self.root).glob("frame=*/*.f32"))
        return [_Brick(os.fspath(p), int(p.parent.name.split("=")[1]), int(p.stem)) for p in found]

    def read(self, partition: _Brick):
        values = np.frombuffer(Path(partition.path).read_bytes(), "<f4").tolist()
        yield partition.frame, partition.block_id, self.dims, values


class BrickSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "bricks"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _BrickReader(self.options)


def write_blocks(blocks: DataFrame, path: str) -> None:
    """A block table by frame, in block order, with the statistics that make scans skip blocks."""
    stats = blocks.withColumns({"low": F.array_min("values"), "high": F.array_max("values")})
    stats.repartition("frame").sortWithinPartitions("frame", "block_id").write.partitionBy("frame").mode("overwrite").parquet(path)


def read_blocks(spark: SparkSession, path: str, frames: list[int] | None = None) -> DataFrame:
    blocks = spark.read.parquet(path)
    return blocks if frames is None else blocks.filter(F.col("frame").isin(*frames))
