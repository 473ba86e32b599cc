"""Training-order materialisation: a keyed permutation of all sequences, written as fixed-stride shards.

Sequence i of n goes to slot ``permuted(i)``: a Feistel network over the next even power of two, walked in cycles until it lands below n.  The permutation needs no
sort, no state and no table; it is known from (key, n) alone, and so is its inverse.  Slots are dealt to shards by range, each slot has
the same number of bytes, so a reader finds any slot by arithmetic and resumes from a slot number.
"""

from __future__ import annotations

import json
import zlib
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .text import mix, slices, small_batches, written
from .tokens import tokenizer, with_end

ROUNDS = 6
SHARD_SLOTS = 1 << 15


def _round(x: np.ndarray, key: int, r: int, mask: np.uint64) -> np.ndarray:
    k = np.uint64((key * 0x9E3779B97F4A7C15 + (r + 1) * 0xC2B2AE3D27D4EB4F) & (2**64 - 1))
    return mix(x ^ k) & mask


def _half_bits(n: int) -> int:
    return max(1, -(-max(1, (n - 1).bit_length()) // 2))


def permuted(i: np.ndarray, n: int, key: int, back: bool = False, rounds: int = ROUNDS) -> np.ndarray:
    """The slot of each sequence number below n; with ``back`` the sequence number of each slot."""
    half = np.uint64(_half_bits(n))
    mask = (np.uint64(1) << half) - np.uint64(1)
    x = np.asarray(i, np.uint64).copy()
    todo = np.arange(len(x))
    while len(todo):
        left, right = x[todo] >> half, x[todo] & mask
        for r in range(rounds - 1, -1, -1) if back else range(rounds):
            if back:
                left, right = right ^ _round(left, key, r, mask), left
            else:
                left, right = right, left ^ _round(right, key, r, mask)
        x[todo] = (left << half) | right
        todo = todo[x[todo] >= n]
    return x.astype(np.int64)


def in_file_order(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(a, b, id, text) of a table read from files: a row is known by its file and its number there, however the files are split."""
    return docs.select(F.col("_metadata.file_path").alias("a"), F.col("_metadata.row_index").alias("b"), F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))


def in_id_order(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The same for any table: rows are put in the order of id and text (one shuffle), null ids first."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    rows = rows.withColumn("h", F.xxhash64("text")).repartitionByRange("id", "h").sortWithinPartitions("id", "h", "text")
    return rows.select(F.lpad(F.spark_partition_id().cast("string"), 9, "0").alias("a"), (F.monotonically_increasing_id() % (1 << 33)).alias("b"), "id", "text")


def token_stream(rows: DataFrame, vocabulary: str, length: int, end_id: int = 0, id_bytes: int = 2) -> DataFrame:
    """(a, b, number, tokens, owners, starts, ids): the ids of all documents (each with the end id after it) run together and cut every ``length`` ids.

    rows: (a, b, id, text), in which a task holds stretches of successive rows (b counts them within a).  A stretch is named by its first row, and its chunks are numbered
    from 0; owners are the documents in a chunk and starts the places in it where they begin (0 for one that began before it).  ids are unsigned little-endian numbers of
    id_bytes; an id that does not fit is an error.  A null text is an empty one, a null id an owner like any other.
    """
    small_batches(rows.sparkSession)
    width = np.dtype(f"<u{id_bytes}")
    names = ["a", "b", "number", "tokens", "owners", "starts", "ids"]

    def batches(it):
        file, after, first, number = None, -1, 0, 0
        rest, begins, owners = np.zeros(0, width), np.zeros(0, np.int64), pa.array([], pa.int64())

        def cut(last: bool):
            nonlocal rest, begins, owners, number
            n = -(-len(rest) // length) if last else len(rest) // length
            if not n:
                return None
            lo = np.arange(n) * length
            i, j = np.searchsorted(begins, lo, side="right") - 1, np.searchsorted(begins, lo + length)
            count = j - i
            to = np.append(0, np.cumsum(count))
            take = np.arange(to[-1]) + np.repeat(i - to[:-1], count)
            raw = memoryview(rest.tobytes())
            size = length * id_bytes
            tokens = np.minimum(length, len(rest) - lo)
            out = pa.RecordBatch.from_arrays(
                [
                    pa.array([file] * n, pa.string()), pa.array([first] * n, pa.int64()), pa.array(np.arange(number, number + n)), pa.array(tokens, pa.int32()),
                    pa.ListArray.from_arrays(pa.array(to, pa.int32()), owners.take(pa.array(take))), pa.ListArray.from_arrays(pa.array(to, pa.int32()), pa.array(np.maximum(begins[take] - np.repeat(lo, count), 0), pa.int32())),
                    pa.array([raw[k * size : (k + 1) * size] for k in range(n)], pa.binary()),
                ], names,
            )
            number += n
            keep = max(0, int(np.searchsorted(begins, n * length, side="right")) - 1)
            rest, begins, owners = rest[n * length :], begins[keep:] - n * length, owners.slice(keep)
            return out

        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                ids, to = with_end(*tokenizer(vocabulary, added=True).encode(data, offsets), end_id)
                if len(ids) and int(ids.max()) > np.iinfo(width).max:
                    raise ValueError(f"id {int(ids.max())} does not fit {id_bytes} bytes")
                ids = ids.astype(width)
                a, b = part.column(0).to_pylist(), part.column(1).to_numpy(zero_copy_only=False)
                # Stretches end where the file changes or rows do not follow one another.
                turns = np.flatnonzero([x != y for x, y in zip(a, [file, *a[:-1]], strict=True)] | (b != np.append(after, b[:-1]) + 1))
                for s, e in zip([0, *turns], [*turns, len(a)], strict=True):
                    if s in turns:
                        if (out := cut(True)) is not None:
                            yield out
                        rest, begins, owners = rest[:0], begins[:0], owners.slice(0, 0)
                        file, first, number = a[s], int(b[s]), 0
                    if s < e:
                        begins = np.concatenate([begins, to[s:e] - to[s] + len(rest)])
                        rest = np.concatenate([rest, ids[to[s] : to[e]]])
                        owners = pa.concat_arrays([owners, part.column(2).slice(s, e - s)])
                after = int(b[-1])
                if (out := cut(False)) is not None:
                    yield out
        if (out := cut(True)) is not None:
            yield out

    return rows.select("a", "b", "id", "text").mapInArrow(batches, "a string, b long, number long, tokens int, owners array<long>, starts array<int>, ids binary")


ORDERED = "slot long, shard long, byte_offset long, sequence long, first_doc long, tokens int, ids binary"
INDEX = "slot long, shard long, byte_offset long, sequence long, first_doc long, tokens int, bytes int, crc32 long"


def _joined(n: int, key: int, stride_bytes: int, shard_slots: int, id_bytes: int):
    """A step over batches: sequences (ORDERED) from their pieces, which come in the order of slot and place."""
    names = ["slot", "shard", "byte_offset", "sequence", "first_doc", "tokens", "ids"]

    def batches(it):
        held: tuple | None = None

        def done(items):
            slot = np.array([x[0] for x in items], np.int64)
            columns = [slot, slot // shard_slots, slot % shard_slots * stride_bytes, permuted(slot, n, key, back=True)]
            ids = [b"".join(x[2]) for x in items]
            return pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array([x[1] for x in items], pa.int64()), pa.array([len(x) // id_bytes for x in ids], pa.int32()), pa.array(ids, pa.binary())], names)

        for batch in it:
            out = []
            for slot, owner, tokens, ids in zip(*(batch.column(k).to_pylist() for k in (0, 2, 3, 4)), strict=True):
                data = pa.decompress(ids, tokens * id_bytes, codec="zstd", asbytes=True)
                if held and held[0] == slot:
                    held[2].append(data)
                else:
                    if held:
                        out.append(held)
                    held = slot, owner, [data]
            if out:
                yield done(out)
        if held:
            yield done([held])

    return batches


def _dealt(stream: DataFrame, length: int, key: int, stride_bytes: int, shard_slots: int, id_bytes: int):
    """(pieces of sequences, dealt to shards and sorted by slot and place; the step over batches that joins them)."""
    if length * id_bytes > stride_bytes:
        raise ValueError(f"{length} ids of {id_bytes} bytes do not fit a stride of {stride_bytes}")
    small_batches(stream.sparkSession, 500)
    stream = written(stream, "stream", "zstd", 9, 1 << 23)
    # One row a stretch, which is a split of a file: a hundred terabytes have about a million.
    runs = stream.groupBy("a", "b").agg(F.sum("tokens").alias("n")).orderBy("a", "b").toArrow()
    total = runs.column("n").to_numpy().astype(np.int64)
    before = dict(zip(zip(runs.column("a").to_pylist(), runs.column("b").to_pylist(), strict=True), (np.cumsum(total) - total).tolist(), strict=True))
    n = -(-int(total.sum()) // length)
    names = ["slot", "at", "owner", "tokens", "ids"]

    def batches(it):
        for batch in it:
            out = []
            for a, b, number, tokens, owners, starts, ids in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                at = before[a, b] + number * length
                border = -at % length
                for lo, hi in ((0, min(border, tokens)), (border, tokens)):
                    if lo < hi:
                        owner = owners[bisect_right(starts, lo) - 1] if (at + lo) % length == 0 else None
                        out.append(((at + lo) // length, owner, (at + lo) % length, hi - lo, pa.compress(ids[lo * id_bytes : hi * id_bytes], codec="zstd", asbytes=True)))
            if out:
                sequence, owner, at, tokens, ids = zip(*out, strict=True)
                slot = permuted(np.array(sequence, np.int64), n, key)
                yield pa.RecordBatch.from_arrays([pa.array(slot), pa.array(at, pa.int32()), pa.array(owner, pa.int64()), pa.array(tokens, pa.int32()), pa.array(ids, pa.binary())], names)

    # Only the slot, the place in it and the packed ids are shuffled; the rest follows from the slot.
    pieces = stream.mapInArrow(batches, "slot long, at int, owner long, tokens int, ids binary")
    shards = max(1, -(-n // shard_slots))
    shard = F.call_function("div", F.col("slot"), F.lit(shard_slots).cast("long")).cast("int")
    return pieces.repartitionById(shards, shard).sortWithinPartitions("slot", "at"), _joined(n, key, stride_bytes, shard_slots, id_bytes)


def training_order(stream: DataFrame, length: int, key: int, stride_bytes: int | None = None, shard_slots: int = SHARD_SLOTS, id_bytes: int = 2) -> DataFrame:
    """(slot, shard, byte_offset, sequence, first_doc, tokens, ids), sorted by slot; a partition holds one shard, a range of slots.

    stream: chunks of token_stream().  All stretches are one stream in the order of their names, cut every ``length`` ids whatever the tasks were: the sequence that a
    stretch ends in is joined with the start of the next.  Only the very last sequence is shorter.  Sequence numbers go to slots by the permutation of ``key``.  A length
    that does not fit the stride is an error.  An empty table gives an empty result.
    """
    pieces, joined = _dealt(stream, length, key, stride_bytes or length * id_bytes, shard_slots, id_bytes)
    return pieces.mapInArrow(joined, ORDERED)


def _into_files(path: str, stride_bytes: int):
    """A step over batches: writes sequences (ORDERED) to their shards and leaves their rows of the index (INDEX)."""

    def batches(it):
        from pyarrow import fs

        from pyspark import TaskContext

        store, base = fs.FileSystem.from_uri(path)
        store.create_dir(base, recursive=True)
        attempt, out, shard = TaskContext.get().taskAttemptId(), None, None

        def close():
            if out is not None:
                out.close()
                store.move(f"{base}/shard-{shard:08d}.{attempt}.part", f"{base}/shard-{shard:08d}.bin")

        for batch in it:
            sizes, sums = [], []
            for s, ids in zip(batch.column(1).to_pylist(), batch.column(6).to_pylist(), strict=True):
                if s != shard:
                    close()
                    shard = s
                    out = store.open_output_stream(f"{base}/shard-{s:08d}.{attempt}.part", compression=None)
                if len(ids) > stride_bytes:
                    raise ValueError(f"a sequence of {len(ids)} bytes does not fit a stride of {stride_bytes}")
                out.write(ids.ljust(stride_bytes, b"\0"))
                sizes.append(len(ids))
                sums.append(zlib.crc32(ids))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], pa.array(sizes, pa.int32()), pa.array(sums, pa.int64())], [*batch.schema.names[:6], "bytes", "crc32"])
        close()

    return batches


def _indexed(rows: DataFrame, path: str, stride_bytes: int, key: int, shard_slots: int) -> DataFrame:
    """Runs ``rows`` (INDEX, whose making writes the shards) into index/, adds the manifest and returns the index."""
    from pyarrow import fs

    rows.write.mode("overwrite").parquet(f"{path}/index")
    index = rows.sparkSession.read.schema(INDEX).parquet(f"{path}/index")
    slots = index.count()
    manifest = {"stride_bytes": stride_bytes, "shard_slots": shard_slots, "key": key, "slots": slots, "shards": -(-slots // shard_slots)}
    store, base = fs.FileSystem.from_uri(path)
    store.create_dir(base, recursive=True)
    with store.open_output_stream(f"{base}/manifest.json", compression=None) as out:
        out.write(json.dumps(manifest).encode())
    return index


def write_shards(ordered: DataFrame, path: str, stride_bytes: int, key: int, shard_slots: int = SHARD_SLOTS) -> DataFrame:
    """Writes one file a shard below ``path`` (a URI of any store that Arrow's filesystems reach), index/ (Parquet) and manifest.json, and returns the index:
    (slot, shard, byte_offset, sequence, first_doc, tokens, bytes, crc32).

    A shard is written under a name of its task attempt and renamed when it is whole; retries and speculative copies write the same bytes.
    """
    rows = ordered.select("slot", "shard", "byte_offset", "sequence", "first_doc", "tokens", "ids")
    return _indexed(rows.mapInArrow(_into_files(path, stride_bytes), INDEX), path, stride_bytes, key, shard_slots)


def write_training_order(stream: DataFrame, path: str, length: int, key: int, stride_bytes: int | None = None, shard_slots: int = SHARD_SLOTS, id_bytes: int = 2) -> DataFrame:
    """write_shards() of training_order(), joined and written by one Python worker a task.

    With a worker for each of the two steps an executor has twice as many workers as cores.  They are used in turn from then on, so every one of them comes to hold a
    tokenizer and the pieces that it remembers.
    """
    stride_bytes = stride_bytes or length * id_bytes
    pieces, joined = _dealt(stream, length, key, stride_bytes, shard_slots, id_bytes)
    into_files = _into_files(path, stride_bytes)
    return _indexed(pieces.mapInArrow(lambda it: into_files(joined(it)), INDEX), path, stride_bytes, key, shard_slots)


def read_shards(index: DataFrame, path: str) -> DataFrame:
    """``index`` with ids, read from the shards (each task reads its slots in order) and held against their checksums: a damaged or missing slot is an error."""

    def batches(it):
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(path)
        shard, file = None, None
        for batch in it:
            ids = []
            for slot, s, at, size, crc in zip(*(batch.column(k).to_pylist() for k in (0, 1, 2, 6, 7)), strict=True):
                if s != shard:
                    if file is not None:
                        file.close()
                    shard, file = s, store.open_input_file(f"{base}/shard-{s:08d}.bin")
                file.seek(at)
                ids.append(file.read(size))
                if zlib.crc32(ids[-1]) != crc:
                    raise ValueError(f"slot {slot} is damaged")
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids, pa.binary())], [*batch.schema.names, "ids"])

    rows = index.select("slot", "shard", "byte_offset", "sequence", "first_doc", "tokens", "bytes", "crc32")
    return rows.mapInArrow(batches, T.StructType(list(rows.schema)).add("ids", "binary"))


def read_slots(path: str, start: int = 0, stop: int | None = None, block: int = 256):
    """Yields (slot, bytes) from ``start`` on, sequentially, shard after shard: to resume, start at the next slot."""
    from pyarrow import fs

    store, base = fs.FileSystem.from_uri(path)
    with store.open_input_stream(f"{base}/manifest.json", compression=None) as f:
        m = json.loads(f.read())
    stride, per, stop = m["stride_bytes"], m["shard_slots"], m["slots"] if stop is None else min(stop, m["slots"])
    while start < stop:
        shard, at = divmod(start, per)
        n = min(per - at, stop - start)
        with store.open_input_file(f"{base}/shard-{shard:08d}.bin") as f:
            f.seek(at * stride)
            for k in range(0, n, block):
                data = f.read(stride * min(block, n - k))
                for j in range(len(data) // stride):
                    yield start + k + j, data[j * stride : (j + 1) * stride]
        start += n
