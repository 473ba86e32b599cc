"""The coalescing buffer: write-behind and read-ahead on access traces, its applicability test, and a drop-in file object.

Requests are (proc, seq, op, file_id, offset, length).  A run is a stretch of one process, file and kind of access in which each request starts where the one before it ended.
"""

from __future__ import annotations

import io

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .layout import request_counts

DEFAULT_BUFFER = 1 << 20
#: Bytes of a file that one task looks at where requests are compared with their neighbours.
BLOCK = 1 << 26
OWN = ["proc", "file_id", "op"]


def runs(requests: DataFrame, flush: str | None = None) -> DataFrame:
    """``requests`` without empty ones, with run (from 1), sent (bytes of the run before the request) and run_offset.  flush: a boolean column that ends a run after its row."""
    by = W.partitionBy("proc", "file_id").orderBy("seq")
    r = requests.where("length > 0").withColumn("end", F.col("offset") + F.col("length"))
    new = (F.lag("end").over(by) != F.col("offset")) | (F.lag("op").over(by) != F.col("op"))
    if flush:
        new = new | F.lag(flush).over(by)
    r = r.withColumn("new", F.coalesce(new, F.lit(True)).cast("int")).withColumn("run", F.sum("new").over(by.rowsBetween(W.unboundedPreceding, 0)))
    inside = W.partitionBy("proc", "file_id", "run").orderBy("seq")
    r = r.withColumn("sent", F.coalesce(F.sum("length").over(inside.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).cast("long"))
    return r.withColumn("run_offset", F.first("offset").over(inside)).drop("new", "end")


def _operations(r: DataFrame, buffer_bytes: int) -> DataFrame:
    whole = r.groupBy(*OWN, "run").agg(F.min("offset").alias("start"), F.sum("length").alias("total"), F.count("*").alias("requests"))
    each = whole.withColumn("op_no", F.explode(F.expr(f"sequence(0L, (total - 1) div {buffer_bytes})")))
    at = F.col("op_no") * buffer_bytes
    return each.select(*OWN, "run", "op_no", (F.col("start") + at).alias("offset"), F.least(F.lit(buffer_bytes), F.col("total") - at).alias("length"))


def write_behind(requests: DataFrame, buffer_bytes: int = DEFAULT_BUFFER, split: bool = True, flush: str | None = None) -> DataFrame:
    """(proc, file_id, op, run, op_no, offset, length): the physical operations of a write-behind buffer.

    split: a run of R bytes becomes ceil(R / buffer) operations, all full but the last: one aggregate and an explode over runs, no state.  Otherwise only whole requests are held: the
    buffer is flushed before one that does not fit, and a request as large as the buffer goes straight through; that is a walk along each run.
    """
    r = runs(requests, flush)
    if split:
        return _operations(r, buffer_bytes)

    def walk(key, batches):
        """One (proc, file, run); batches come in order of seq and are walked one at a time, with three numbers of state."""
        proc, file_id, op, run = (k.as_py() for k in key)
        fill, start, n = 0, None, 0
        for batch in batches:
            out = []
            for offset, length in zip(batch.column("offset").to_pylist(), batch.column("length").to_pylist(), strict=True):
                if fill and fill + length > buffer_bytes:
                    out.append((start, fill))
                    fill = 0
                if length >= buffer_bytes:
                    out.append((offset, length))
                    continue
                start = start if fill else offset
                fill += length
                if fill == buffer_bytes:
                    out.append((start, fill))
                    fill = 0
            yield _batch(proc, file_id, op, run, n, out)
            n += len(out)
        yield _batch(proc, file_id, op, run, n, [(start, fill)] if fill else [])

    def whole(key, table):
        table = table.sort_by("seq")
        return pa.Table.from_batches([*walk(key, table.to_batches())])

    schema = "proc int, file_id int, op string, run long, op_no long, offset long, length long"
    return r.select(*OWN, "run", "seq", "offset", "length").groupBy(*OWN, "run").applyInArrow(whole, schema)


def _batch(proc, file_id, op, run, n, out) -> pa.RecordBatch:
    k = len(out)
    return pa.RecordBatch.from_arrays(
        [pa.array([proc] * k, pa.int32()), pa.array([file_id] * k, pa.int32()), pa.array([op] * k, pa.string()), pa.array([run] * k, pa.int64()), pa.array(range(n, n + k), pa.int64()), pa.array([a for a, _ in out], pa.int64()), pa.array([b for _, b in out], pa.int64())],
        ["proc", "file_id", "op", "run", "op_no", "offset", "length"],
    )


def predicted(trees: DataFrame, second: DataFrame, buffers: list[int]) -> DataFrame:
    """(buffer, requests, operations, bytes): what write_behind() makes of a dump, from tree headers and the second level alone: a process writes its part of a file as one run."""
    per = second.groupBy("proc", "file_id").agg(F.sum("bytes").alias("total"))
    sizes = F.explode(F.array(*[F.lit(b).cast("long") for b in buffers]))
    made = per.withColumn("buffer", sizes).groupBy("buffer").agg(F.sum(F.expr("(total + buffer - 1) div buffer")).alias("operations"), F.sum("total").alias("bytes"))
    return made.crossJoin(request_counts(trees).agg(F.sum("requests").alias("requests")))  # one row


def read_ahead(requests: DataFrame, buffer_bytes: int = DEFAULT_BUFFER, anchor: str = "request", file_ends: DataFrame | None = None) -> DataFrame:
    """(proc, file_id, op, run, op_no, offset, length): the loads of a read-ahead buffer on sequential runs.

    "request": a load starts at the first byte that is missing, so a run of R bytes takes ceil(R / buffer) loads.  "aligned": loads are whole blocks of the file.  file_ends (file_id, end)
    clips the last load; without it the end is the largest byte asked for in the file.
    """
    r = runs(requests)
    ends = file_ends if file_ends is not None else requests.groupBy("file_id").agg(F.max(F.col("offset") + F.col("length")).alias("end"))
    ends = ends.withColumnRenamed("file_id", "f")
    clip = F.least(F.lit(buffer_bytes), F.col("end") - F.col("offset"))
    if anchor == "request":
        loads = _operations(r, buffer_bytes)
    elif anchor == "aligned":
        whole = r.groupBy(*OWN, "run").agg(F.min("offset").alias("start"), F.max(F.col("offset") + F.col("length")).alias("stop"))
        each = whole.withColumn("block", F.explode(F.expr(f"sequence(start div {buffer_bytes}, (stop - 1) div {buffer_bytes})")))
        loads = each.select(*OWN, "run", (F.col("block") - F.expr(f"start div {buffer_bytes}")).alias("op_no"), (F.col("block") * buffer_bytes).alias("offset"))
    else:
        raise ValueError(f"no anchor {anchor!r}")
    return loads.join(ends, F.col("file_id") == F.col("f")).select(*OWN, "run", "op_no", "offset", clip.cast("long").alias("length"))


def request_loads(requests: DataFrame, buffer_bytes: int = DEFAULT_BUFFER) -> DataFrame:
    """``requests`` without empty ones, with loads: how many blocks each request makes the buffer load on sequential runs (0: a hit).  Block k of a run begins k * buffer behind its start."""
    upto = lambda c: F.call_function("div", c + (buffer_bytes - 1), F.lit(buffer_bytes).cast("long"))
    return runs(requests).withColumn("loads", upto(F.col("sent") + F.col("length")) - upto(F.col("sent"))).drop("run", "sent", "run_offset")


def read_ahead_any(requests: DataFrame, buffer_bytes: int = DEFAULT_BUFFER, anchor: str = "request") -> DataFrame:
    """(proc, file_id, op, seq, loads, loaded, hit): any order of reads through one buffer without history; a walk along each process and file."""
    ends = requests.groupBy("file_id").agg(F.max(F.col("offset") + F.col("length")).alias("end"))

    def walk(key, t):
        t = t.sort_by("seq")
        x = y = 0
        out = []
        for offset, length, end in zip(*(t.column(c).to_pylist() for c in ("offset", "length", "end")), strict=True):
            at, stop, loads, loaded = offset, offset + length, 0, 0
            while at < stop:
                if not x <= at < y:
                    x = at if anchor == "request" else at // buffer_bytes * buffer_bytes
                    y = max(at + 1, min(x + buffer_bytes, end))
                    loads, loaded = loads + 1, loaded + y - x
                at = min(stop, y)
            out.append((loads, loaded, not loads))
        a, b, c = zip(*out, strict=True)
        return pa.table({"proc": t.column("proc"), "file_id": t.column("file_id"), "op": t.column("op"), "seq": t.column("seq"), "loads": pa.array(a, pa.int64()), "loaded": pa.array(b, pa.int64()), "hit": pa.array(c)})

    r = requests.where("length > 0").join(ends, "file_id").select(*OWN, "seq", "offset", "length", "end")
    return r.groupBy("proc", "file_id").applyInArrow(walk, "proc int, file_id int, op string, seq long, loads long, loaded long, hit boolean")


def diagnose(requests: DataFrame, small: int = 100, block: int = BLOCK) -> DataFrame:
    """(metric, value): whether a buffer fits a trace: requests, per mille contiguous and small, overlaps between processes, interleaved neighbours, and the advice (1: coalesce)."""
    from .measures import contiguity, interleave, overlaps

    t = requests.agg(F.count("*").alias("requests"), F.expr(f"coalesce(sum(case when length <= {small} then 1 else 0 end), 0) * 1000 div greatest(1, count(*))").alias("small_per_mille"))
    t = t.crossJoin(contiguity(requests).agg(F.expr("coalesce(sum(contiguous), 0) * 1000 div greatest(1, coalesce(sum(pairs), 0))").alias("contiguous_per_mille")))
    t = t.crossJoin(overlaps(requests, block).agg(F.expr("coalesce(sum(overlaps), 0)").alias("overlaps"))).crossJoin(interleave(requests, block).agg(F.expr("coalesce(sum(foreign), 0)").alias("interleaved")))  # one row each
    t = t.withColumn("advice", ((F.col("contiguous_per_mille") >= 900) & (F.col("overlaps") == 0) & (F.col("small_per_mille") >= 500)).cast("long"))
    names = ["requests", "contiguous_per_mille", "small_per_mille", "overlaps", "interleaved", "advice"]
    return t.select(F.explode(F.array(*[F.struct(F.lit(n).alias("metric"), F.col(n).cast("long").alias("value")) for n in names])).alias("x")).select("x.*")


class DirectFile:
    """Every call is one operation on the file beneath; counts them."""

    def __init__(self, raw: io.RawIOBase):
        self.raw, self.operations, self.position = raw, 0, 0

    def seek(self, offset: int) -> None:
        self.position = offset

    def write(self, data: bytes) -> int:
        self.raw.seek(self.position)
        self.raw.write(data)
        self.operations += 1
        self.position += len(data)
        return len(data)

    def read(self, n: int) -> bytes:
        self.raw.seek(self.position)
        data = self.raw.read(n) or b""
        self.operations += 1
        self.position += len(data)
        return data

    def flush(self) -> None:
        pass

    def close(self) -> None:
        self.flush()

    def __enter__(self):
        return self

    def __exit__(self, *_):
        self.close()


class CoalescingFile(DirectFile):
    """The same calls through one buffer: contiguous writes are held until it is full, reads load it from the first byte that is missing."""

    def __init__(self, raw: io.RawIOBase, buffer_bytes: int = DEFAULT_BUFFER):
        super().__init__(raw)
        self.size, self.held, self.held_at, self.loaded, self.loaded_at = buffer_bytes, bytearray(), 0, b"", 0

    def write(self, data: bytes) -> int:
        self.loaded = b""
        if self.held and self.position != self.held_at + len(self.held):
            self.flush()
        if not self.held:
            self.held_at = self.position
        self.held += data
        self.position += len(data)
        while len(self.held) >= self.size:
            self._put(self.size)
        return len(data)

    def _put(self, n: int) -> None:
        self.raw.seek(self.held_at)
        self.raw.write(bytes(self.held[:n]))
        self.operations += 1
        del self.held[:n]
        self.held_at += n

    def flush(self) -> None:
        if self.held:
            self._put(len(self.held))

    def read(self, n: int) -> bytes:
        self.flush()
        out = bytearray()
        while len(out) < n:
            at = self.position - self.loaded_at
            if not 0 <= at < len(self.loaded):
                self.raw.seek(self.position)
                self.loaded, self.loaded_at = self.raw.read(self.size) or b"", self.position
                self.operations += 1
                if not self.loaded:
                    break
                at = 0
            piece = self.loaded[at : at + n - len(out)]
            out += piece
            self.position += len(piece)
        return bytes(out)
