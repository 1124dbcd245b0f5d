"""Where intermediate tables go: the folder in spark.checkpoint.dir, which driver and executors share."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; one of our own only where it is unset, in local mode."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return "/tmp/skyjoin-scratch"


_given: list[str] = []
#: Where the tables given inside temporary() in this thread are listed.
_own: ContextVar[list[str]] = ContextVar("_own", default=_given)


def scratch(spark: SparkSession, name: str) -> str:
    """A path for an intermediate table, not used before."""
    path = f"{shared_dir(spark)}/skyjoin-{name}-{uuid.uuid4().hex}"
    _own.get().append(path)
    return path


@contextmanager
def temporary() -> Iterator[None]:
    """Deletes, at its end, the tables that this thread was given inside; for results that are computed inside as well."""
    own: list[str] = []
    before = _own.set(own)
    try:
        yield
    finally:
        _own.reset(before)
        _delete(own)


def clear() -> int:
    """Deletes the intermediate tables that this process has written, and says how many. DataFrames that read them
    cannot be computed afterwards, so write results first."""
    return _delete(_given)


def _delete(folders: list[str]) -> int:
    n = 0
    while folders:
        folder = folders.pop()
        fs, path = pafs.FileSystem.from_uri(folder if "://" in folder or folder.startswith("file:") else f"file://{folder}")
        if fs.get_file_info(path).type == pafs.FileType.Directory:
            fs.delete_dir(path)
            n += 1
    return n


def cut(df: DataFrame, name: str) -> DataFrame:
    """Writes df in the shared folder and reads it again, so that lineage ends there."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
