"""What the text operators share: scratch tables in the shared folder, Arrow mapping, size-checked broadcasts."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..scratch import cut, scratch, shared_dir

__all__ = ["BROADCAST_ROWS", "cut", "join_ids", "joined_digest", "map_texts", "scratch", "sha256_hex", "shared_dir", "sliced", "small_enough", "text_of", "unused", "use"]

#: Rows of an id table that may be broadcast (at most 64 bytes a row); larger ones are joined by sort-merge.
BROADCAST_ROWS = 300_000
#: Rows, and about how many bytes of Arrow data, whose texts and results are Python objects at one time.
ROWS, BYTES = 1_000, 16 << 20


def text_of(text: str) -> Column:
    """A text column with null as empty."""
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def map_texts(
    docs: DataFrame,
    inputs: list[Column],
    fields: list[T.StructField],
    make: Callable[[], Callable[..., list[list]]],
    *,
    carry: int = 1,
) -> DataFrame:
    """Applies a function to Arrow batches of the input columns.

    The first `carry` inputs are passed on as they are; make() runs once a task and returns a function from the
    other inputs, as lists, to one list for each of fields."""
    src = docs.select(*inputs)
    kept = [T.StructField(f.name, f.dataType) for f in src.schema.fields[:carry]]
    schema = T.StructType([*kept, *fields])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = None
        for batch in sliced(batches):
            work = work or make()
            made = work(*(batch.column(i).to_pylist() for i in range(carry, batch.num_columns)))
            columns = [batch.column(i).cast(arrow.field(i).type) for i in range(carry)]
            columns += [x if isinstance(x, pa.Array) else pa.array(x, arrow.field(carry + i).type) for i, x in enumerate(made)]
            yield pa.RecordBatch.from_arrays(columns, schema=arrow)

    return src.mapInArrow(run, schema)


def sliced(batches: Iterator[pa.RecordBatch], rows: int = ROWS, most: int = BYTES) -> Iterator[pa.RecordBatch]:
    """Arrow batches in pieces of so many rows, halved while they have more than `most` bytes, so that few texts are
    Python objects at one time; a text longer than that is a piece of its own."""
    for b in batches:
        lo = 0
        while lo < b.num_rows:
            n = min(rows, b.num_rows - lo)
            while n > 1 and b.slice(lo, n).nbytes > most:
                n //= 2
            yield b.slice(lo, n)
            lo += n


#: What worker processes keep from one task to the next, by operator.
_kept: dict[str, dict] = {}


def use(owner: str) -> dict:
    """A dict that lives as long as the worker, for the tables and caches of one operator; those of others are given up,
    so that the stages of a pipeline do not add up. To be called by name from module-level code: functions that tasks
    define are sent by value, with globals of their own."""
    if owner not in _kept:
        _kept.clear()
        _kept[owner] = {}
    return _kept[owner]


def unused(df: DataFrame, *names: str) -> dict[str, str]:
    """Names for helper columns that no column of df has, whatever their case."""
    taken = {c.lower() for c in df.columns}
    out = {}
    for name in names:
        free = f"__{name}"
        while free.lower() in taken:
            free += "_"
        out[name] = free
    return out


def small_enough(ids: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether a table has at most so many rows, by counting them."""
    return ids.count() <= rows


def join_ids(big: DataFrame, ids: DataFrame, on: str | list[str], how: str) -> DataFrame:
    """Joins a wide table with a table of ids (one row an id): broadcast where its counted rows allow it, else sort-merge."""
    return big.join(F.broadcast(ids) if small_enough(ids) else ids.hint("merge"), on, how)


def sha256_hex(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()


def joined_digest(values: Iterable[str], by: str = ",") -> str:
    return sha256_hex(by.join(values))
