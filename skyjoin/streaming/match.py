"""Streams matched with catalogs and with one another, and sources that no one has seen before."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..cells import Cells, ZoneCells
from ..fixtures import THETA
from ..operators.match import close, join_cells, points
from ..operators.replicate import assign_cell, replicate


def match_stream(stream: DataFrame, static_ref: DataFrame, theta: float = THETA, scheme: Cells = ZoneCells()) -> DataFrame:
    """Arriving observations against a catalog at rest. The catalog is copied, the stream only gets its cells, so the join
    is stateless and gives each pair once."""
    copies = replicate(points(static_ref, "ref"), theta, scheme, "ref_ra", "ref_dec")
    return join_cells(copies, assign_cell(points(stream, "sam"), scheme, "sam_ra", "sam_dec"), theta)


def match_streams(a: DataFrame, b: DataFrame, theta: float = THETA, within_s: int = 600, late: str = "1 hour", scheme: Cells = ZoneCells()) -> DataFrame:
    """Two streams by position and time: both with watermarks, and a bound on their times, so state is dropped after it."""
    r = replicate(points(a, "ref", "ts").withWatermark("ref_ts", late), theta, scheme, "ref_ra", "ref_dec")
    s = assign_cell(points(b, "sam", "ts").withWatermark("sam_ts", late), scheme, "sam_ra", "sam_dec").withColumnRenamed("sid", "sam_sid")
    gap = F.expr(f"INTERVAL {within_s} SECONDS")
    near = (F.col("sid") == F.col("sam_sid")) & (F.col("sam_ts") >= F.col("ref_ts") - gap) & (F.col("sam_ts") <= F.col("ref_ts") + gap)
    return r.join(s, near & close(theta)).select("ref_id", "sam_id", "ref_ts", "sam_ts")


def distinct_observations(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Drops repeats of an observation that arrive within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["obs_id"])


def new_sources(stream: DataFrame, ttl_ms: int = 7 * 86_400_000, scheme: Cells = ZoneCells(1.0)) -> DataFrame:
    """(obj_id, obs_id, ts): the first observation of each object, and the first after it has been silent for ttl_ms.

    State is kept by coarse cell and object, and forgotten ttl_ms after the last observation of the cell."""
    keyed = scheme.assign(stream, "ra", "dec").select("sid", "obj_id", "obs_id", "ts")

    def seen(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(frames)).sort_values(["ts", "obs_id"])
        at = rows["ts"].astype("int64").to_numpy() // (1_000_000 if rows["ts"].dtype == "datetime64[ns]" else 1_000)
        known = state.exists
        before = np.maximum.accumulate(np.concatenate(([state.get[0] if known else at[0]], at[:-1])))
        fresh = at - before > ttl_ms
        fresh[0] |= not known
        last = int(max(before[-1], at[-1]))
        if fresh.any():
            yield rows.loc[fresh, ["obj_id", "obs_id", "ts"]]
        state.update((last,))
        state.setTimeoutTimestamp(last + ttl_ms)

    stream = keyed.withWatermark("ts", "1 hour")
    return stream.groupBy("sid", "obj_id").applyInPandasWithState(seen, "obj_id bigint, obs_id bigint, ts timestamp", "last bigint", "append", GroupStateTimeout.EventTimeTimeout)


def run_stream(df: DataFrame, checkpoint: str, write: Callable[[DataFrame, int], None], mode: str = "append") -> StreamingQuery:
    """Runs a stream over what is there and ends. write gets each batch with its number, which does not change when
    a batch is repeated after a failure; writing to a place named by it makes the sink idempotent."""
    return df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(write).start()


def numbered_parquet(path: str) -> Callable[[DataFrame, int], None]:
    """An idempotent sink: a folder for each batch number, overwritten if the batch comes again."""
    return lambda df, n: df.write.mode("overwrite").parquet(f"{path}/batch={n}")
