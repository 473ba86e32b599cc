"""Vectorised word and shingle hashing over Arrow string columns.

All functions work on the UTF-8 bytes of many texts at once.  A word is a maximal run of bytes outside
space and tab..carriage return, which equals the pattern ``[^\\x20\\x09-\\x0D]+`` on characters.  Memory is
bounded by the slice size (or by one text, where a single text is longer than a slice).
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession

SLICE_BYTES = 1 << 21
BLOCK_BYTES = 1 << 20
SHINGLE = 5

_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_rng = np.random.default_rng(20240607)
_TABLE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def shared_dir(spark: SparkSession, name: str) -> str:
    """A fresh path below the cluster's shared checkpoint folder; without one a folder of this machine will do only where all tasks run on it."""
    import tempfile
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = f"file://{tempfile.gettempdir()}/checkpoints"
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Arrow batches of at most ``rows`` rows from now on: rows hold whole texts, and 10,000 of them (the default) fill a worker's memory."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > rows:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def written(df, name: str, compression: str = "snappy", level: int = 3, page_bytes: int = 1 << 20):
    """df, written as Parquet to the shared folder and read back: cuts the lineage, survives lost executors."""
    path = shared_dir(df.sparkSession, name)
    df.write.option("compression", compression).option("parquet.compression.codec.zstd.level", level).option("parquet.block.size", 1 << 25).option("parquet.page.size", page_bytes).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def removed(spark: SparkSession, df) -> None:
    """Deletes the files behind a frame from written()."""
    jvm = spark.sparkContext._jvm
    for f in {os.path.dirname(x) for x in df.inputFiles()}:
        p = jvm.org.apache.hadoop.fs.Path(f)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = max(BLOCK_BYTES, n)
    if size not in _powers:
        up, down = np.full(size + 1, _BASE), np.full(size + 1, _INVERSE)
        up[0] = down[0] = 1
        tables = np.cumprod(up), np.cumprod(down)
        if size > BLOCK_BYTES:
            return tables
        _powers[size] = tables
    return _powers[size]


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(batch: pa.RecordBatch, column: str, limit: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Cuts a batch into runs of rows whose texts fill about ``limit`` bytes: (rows, bytes, offsets)."""
    data, offsets = buffers(batch.column(batch.schema.get_field_index(column)))
    at, rows = 0, len(offsets) - 1
    while at < rows:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1)
        yield batch.slice(at, to - at), data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def spans(inside: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs where ``inside`` holds; no run crosses a text's border."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    before, after = np.zeros(n, bool), np.zeros(n, bool)
    before[1:], after[:-1] = inside[:-1], inside[1:]
    cuts = offsets[1:-1]
    before[cuts[cuts < n]] = False
    after[cuts[cuts > 0] - 1] = False
    return np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of byte spans in ascending order, in blocks of bounded memory."""
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        lo = starts[i]
        j = max(i + 1, int(np.searchsorted(ends, lo + BLOCK_BYTES, side="right")))
        hi = ends[j - 1]
        up, down = _power_tables(int(hi - lo))
        total = np.zeros(hi - lo + 1, np.uint64)
        np.cumsum(_TABLE[data[lo:hi]] * up[: hi - lo], out=total[1:])
        s, e = starts[i:j] - lo, ends[i:j] - lo
        out[i:j] = mix((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64))
        i = j
    return out


class Words:
    """Words of a slice of texts: spans, hashes, and for each text the range of its words."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, lower: bool = False, hashes: bool = True):
        if lower:
            data = LOWER[data]
        self.data, self.offsets = data, offsets
        self.starts, self.ends = spans(~_SPACE[data], offsets)
        self.first = np.searchsorted(self.starts, offsets)  # of each text; one more at the end
        self.counts = np.diff(self.first)
        self.hashes = span_hashes(data, self.starts, self.ends) if hashes else None

    def grouped(self, first: np.ndarray, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of ``width``-word shingles of each group [first[g], first[g+1]) of words, repeats included, and each
        group's range of them.  A group of fewer words has one for the whole sequence; an empty group has none."""
        h, counts = self.hashes, np.diff(first)
        full = np.maximum(counts - width + 1, 0)
        per = np.where(full > 0, full, (counts > 0).astype(np.int64))
        to = np.zeros(len(per) + 1, np.int64)
        np.cumsum(per, out=to[1:])
        out = np.empty(to[-1], np.uint64)
        if len(h) >= width:
            n = len(h) - width + 1
            rolled = h[:n] * _PLACE[0]
            for k in range(1, width):
                rolled = rolled + h[k : k + n] * _PLACE[k]
            long = np.flatnonzero(full)
            if len(long):
                runs = full[long]
                place = np.repeat(first[:-1][long] - (np.cumsum(runs) - runs), runs) + np.arange(runs.sum())
                dest = np.repeat(to[:-1][long] - (np.cumsum(runs) - runs), runs) + np.arange(runs.sum())
                out[dest] = mix(rolled[place])
        for g in np.flatnonzero((full == 0) & (counts > 0)):
            a, b = first[g], first[g + 1]
            out[to[g]] = mix((h[a:b] * _PLACE[: b - a]).sum(keepdims=True) + np.uint64(b - a))[0]
        return out, to

    def shingles(self, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
        return self.grouped(self.first, width)


def chosen(counts: np.ndarray, starts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, borders): the places starts[g] to starts[g] + counts[g] - width of every stretch g one after another, and where each stretch's begin among them."""
    per = np.maximum(counts - width + 1, 0)
    to = np.zeros(len(per) + 1, np.int64)
    np.cumsum(per, out=to[1:])
    return np.arange(to[-1]) + np.repeat(starts - to[:-1], per), to


def rolled(h: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all runs of ``width`` successive words."""
    n = max(0, len(h) - width + 1)
    out = h[:n] * _PLACE[0]
    for k in range(1, width):
        out = out + h[k : k + n] * _PLACE[k]
    return mix(out)


def set_hashes(values: np.ndarray, to: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(size, and two 64-bit hashes) of the set of values of each stretch [to[g], to[g + 1]); zeros for an empty one."""
    group = np.repeat(np.arange(len(to) - 1), np.diff(to))
    order = np.lexsort((values, group))
    v, g = values[order], group[order]
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (g[1:] != g[:-1])
    v, g = v[new], g[new]
    ends = np.searchsorted(g, np.arange(len(to)))
    out = []
    for x in (v, mix(v ^ np.uint64(0x5DEECE66D))):
        total = np.zeros(len(x) + 1, np.uint64)
        np.cumsum(x, out=total[1:])
        out.append(total[ends[1:]] - total[ends[:-1]])
    return np.diff(ends), *out


def rows_of_bytes(matrix: np.ndarray) -> pa.Array:
    """A binary column of the rows of a matrix."""
    size = matrix.shape[1] * matrix.itemsize
    offsets = np.arange(0, (len(matrix) + 1) * size, size, dtype=np.int32)
    return pa.Array.from_buffers(pa.binary(), len(matrix), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(matrix))])


def least_of(values: np.ndarray, to: np.ndarray, width: int) -> np.ndarray:
    """Places of the least value of every ``width`` (at most 64) neighbours within a stretch [to[g], to[g + 1]), and of a shorter stretch; ascending."""
    n = len(values)
    if not n:
        return np.zeros(0, np.int64)
    # The last six bits tell neighbours apart, so a least value tells its place.
    keys = (values & ~np.uint64(63)) | (np.uint64(63) - (np.arange(n, dtype=np.uint64) & np.uint64(63)))
    least, span = keys, 1
    while span < width:
        step = min(span, width - span)
        more = np.full(n, np.uint64(2**64 - 1))
        more[: max(0, n - step)] = least[step:]
        least, span = np.minimum(least, more), span + step
    whole, _ = chosen(np.diff(to), to[:-1], width)
    short = np.flatnonzero((np.diff(to) < width) & (np.diff(to) > 0))
    at, low = whole, least[whole]
    if len(short):
        edges = np.stack([to[:-1][short], to[1:][short]], axis=1).ravel()
        edges = edges[:-1] if edges[-1] == n else edges
        at, low = np.append(at, to[:-1][short]), np.append(low, np.minimum.reduceat(keys, edges)[::2])
    found = np.zeros(n, bool)
    found[at + ((63 - (low & np.uint64(63)).astype(np.int64) - at) & 63)] = True
    return np.flatnonzero(found)


def minhash(values: np.ndarray, to: np.ndarray, count: int, seed: int = 7) -> np.ndarray:
    """(groups x count) 16-bit MinHash symbols; groups must not be empty."""
    rng = np.random.default_rng(seed)
    flips, factors = rng.integers(0, 1 << 63, count, dtype=np.uint64), rng.integers(0, 1 << 63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    out = np.empty((len(to) - 1, count), np.uint16)
    if len(to) == 1:
        return out
    starts = to[:-1]
    for k in range(count):
        out[:, k] = (mix(np.minimum.reduceat((values ^ flips[k]) * factors[k], starts)) >> np.uint64(48)).astype(np.uint16)
    return out
