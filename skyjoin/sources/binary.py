"""Fixed-width binary catalogs: 16 bytes an object, two little-endian doubles, as a Python data source."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

WIDTH = 16
#: Records of a split and of an Arrow batch.
SPLIT, BATCH = 8 << 20, 1 << 16


class _Split(InputPartition):
    def __init__(self, path: str, first: int, count: int, number: int):
        self.path, self.first, self.count, self.number = path, first, count, number


def _open(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path if "://" in path else f"file://{path}")


class PositionsReader(DataSourceReader):
    """Splits files at record borders; obs_id is a record's number, files counted in the order of their names."""

    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[_Split]:
        fs, path = _open(self.path)
        info = fs.get_file_info(path)
        files = [info] if info.is_file else sorted((f for f in fs.get_file_info(pafs.FileSelector(path)) if f.is_file and not f.base_name.startswith(("_", "."))), key=lambda f: f.path)
        out, number = [], 0
        for f in files:
            if f.size % WIDTH:
                raise ValueError(f"{f.path} is no multiple of {WIDTH} bytes")
            total = f.size // WIDTH
            for first in range(0, total, SPLIT):
                out.append(_Split(f.path, first, min(SPLIT, total - first), number + first))
            number += total
        return out

    def read(self, partition: _Split) -> Iterator[pa.RecordBatch]:
        if partition is None:
            return
        fs, _ = _open(self.path)
        with fs.open_input_file(partition.path) as f:
            for at in range(0, partition.count, BATCH):
                n = min(BATCH, partition.count - at)
                data = np.frombuffer(f.read_at(n * WIDTH, (partition.first + at) * WIDTH), "<f8").reshape(-1, 2)
                ids = np.arange(partition.number + at, partition.number + at + n, dtype=np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(data[:, 0].copy()), pa.array(data[:, 1].copy())], names=["obs_id", "ra", "dec"])


class PositionsSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "sky_positions"

    def schema(self) -> str:
        return "obs_id bigint, ra double, dec double"

    def reader(self, schema) -> PositionsReader:
        return PositionsReader(self.options["path"])


def read_positions_binary(spark: SparkSession, path: str) -> DataFrame:
    spark.dataSource.register(PositionsSource)
    return spark.read.format("sky_positions").option("path", path).load()


def write_positions_binary(df: DataFrame, path: str) -> int:
    """Writes a catalog's positions, a file for each partition, in the shared folder; returns the number of objects."""
    src = df.select("ra", "dec")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        fs, folder = _open(path)
        fs.create_dir(folder, recursive=True)
        name, n = f"{folder}/{uuid.uuid4().hex}.bin", 0
        with fs.open_output_stream(name) as f:
            for b in batches:
                pairs = np.stack([b.column(i).to_numpy(zero_copy_only=False) for i in range(2)], 1).astype("<f8")
                f.write(pairs.tobytes())
                n += len(pairs)
        yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([n], pa.int64())], names=["file", "n"])

    written = {r["file"]: r["n"] for r in src.mapInArrow(run, "file string, n bigint").collect()}  # a row a task
    fs, folder = _open(path)
    for f in fs.get_file_info(pafs.FileSelector(folder)):  # what tasks left that were run again
        if f.path not in written:
            fs.delete_file(f.path)
    return sum(written.values())
