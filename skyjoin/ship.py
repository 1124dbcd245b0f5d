"""Gets this package to Python workers that cannot import it."""

from __future__ import annotations

import io
import zipfile
from collections.abc import Callable
from functools import wraps
from pathlib import Path

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession

from .scratch import scratch


def ship(spark: SparkSession) -> None:
    """Adds the package's source to the context's Python files, once; executors fetch it from the driver."""
    sc = spark.sparkContext
    if getattr(sc, "_skyjoin_shipped", False):
        return
    root = Path(__file__).resolve().parent
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, str(p.relative_to(root.parent)))
    folder = scratch(spark, "code")
    fs, path = pafs.FileSystem.from_uri(folder if "://" in folder or folder.startswith("file:") else f"file://{folder}")
    fs.create_dir(path, recursive=True)
    with fs.open_output_stream(f"{path}/skyjoin.zip") as f:
        f.write(data.getvalue())
    sc.addPyFile(f"{folder}/skyjoin.zip")
    sc._skyjoin_shipped = True


def shipped(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    """A query that ships the package first."""

    @wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run
