"""Streaming forms: operation series over event time, phases, snapshots by step, and the coalescing buffer as keyed state."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def iops_stream(events: DataFrame, interval: str, late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, op, n, bytes) by tumbling (or sliding) windows of event time; rows later than the watermark are dropped."""
    w = F.window("ts", interval, slide) if slide else F.window("ts", interval)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "op").agg(F.count("*").alias("n"), F.sum("length").alias("bytes")).select(F.col("w.start").alias("start"), "op", "n", "bytes")


def phases(events: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    """(proc, start, end, n, bytes): I/O phases, separated by quiet gaps."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "proc").agg(F.count("*").alias("n"), F.sum("length").alias("bytes")).select("proc", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "bytes")


def snapshot_sink(path: str, step_col: str = "step"):
    """A foreachBatch function that appends each step as a partition of its own and replaces it when the batch is run again."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy(step_col).parquet(path)

    return write


def _write_behind(buffer_bytes: int, idle_ms: int | None):
    """State of a process: file, op, start and fill of its buffer.  A buffer that is full, left by a request elsewhere or of another kind, closed, or idle is an operation."""

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        file_id, op, start, fill = state.get if state.exists else (-1, "", 0, 0)
        out, last = [], None
        if state.hasTimedOut:
            if fill:
                out.append((file_id, op, start, fill))
            state.remove()
        else:
            rows = pd.concat([*frames])
            for r in rows.sort_values("seq").itertuples():
                if fill and (r.op != op or r.file_id != file_id or (r.length and r.offset != start + fill)):
                    out.append((file_id, op, start, fill))
                    fill = 0
                if r.op == CLOSE or not r.length:
                    continue
                if not fill:
                    file_id, op, start = r.file_id, r.op, r.offset
                fill += r.length
                while fill >= buffer_bytes:
                    out.append((file_id, op, start, buffer_bytes))
                    start, fill = start + buffer_bytes, fill - buffer_bytes
            if fill:
                state.update((int(file_id), str(op), int(start), int(fill)))
                if idle_ms is not None:
                    last = int(rows["ts"].max().timestamp() * 1000)
                    state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + idle_ms)
            elif state.exists:
                state.remove()
        yield pd.DataFrame([(key[0], *o) for o in out], columns=["proc", "file_id", "op", "offset", "length"]).astype({"proc": "int32", "file_id": "int32", "offset": "int64", "length": "int64"})

    return step


#: A request of this kind, of length 0, ends what a process has in its buffer.
CLOSE = "close"


def coalesce_stream(requests: DataFrame, buffer_bytes: int, idle: str | None = None) -> DataFrame:
    """(proc, file_id, op, offset, length): operations of a write-behind buffer for each process, as they fall due.

    requests: (proc, seq, ts, op, file_id, offset, length).  What is left in a buffer becomes an operation when the process sends a request CLOSE, or, with ``idle`` (as "10 minutes"),
    when the watermark (which the stream must have on ts then) has passed its last request by so much.
    """
    idle_ms = int(pd.Timedelta(idle).total_seconds() * 1000) if idle else None
    timeout = GroupStateTimeout.EventTimeTimeout if idle else GroupStateTimeout.NoTimeout
    schema = "proc int, file_id int, op string, offset long, length long"
    return requests.groupBy("proc").applyInPandasWithState(_write_behind(buffer_bytes, idle_ms), schema, "file_id int, op string, start long, fill long", "append", timeout)
