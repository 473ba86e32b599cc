"""Stores of refined trees: columnar (Parquet, a partition a file of the mapping) and packed (a binary a file, with index and manifest).

Both keep the first-level index and a manifest with the number, type, width and meaning of the variables, so that a store is read without knowing who wrote it.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import layout, mapping
from ..operators.coalesce import DEFAULT_BUFFER, CoalescingFile


@dataclass
class Manifest:
    files: int
    trees: int
    bits: tuple[int, int, int]
    max_level: int
    strategy: str = "object"
    curve: str = "hilbert"
    child_order: str = "octant"
    widths: dict = field(default_factory=lambda: asdict(layout.WIDTHS))
    variables: list = field(default_factory=list)
    step: int = 0
    version: int = 1


def _fs(path: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(path if "://" in path else f"file://{path}")


def parameters(spark: SparkSession, m: Manifest) -> DataFrame:
    """The parameter table: one row, a map of strings."""
    pairs = [x for k, v in asdict(m).items() for x in (F.lit(k), F.lit(v if isinstance(v, str) else json.dumps(v)))]
    return spark.range(1).select(F.create_map(*pairs).alias("parameters"))


def _commit(path: str, m: Manifest) -> None:
    _save(path, "manifest.json", asdict(m))


def manifest(path: str) -> Manifest:
    m = _load(path, "manifest.json")
    m["bits"] = tuple(m["bits"])
    return Manifest(**m)


def _save(path: str, name: str, value) -> None:
    store, base = _fs(path)
    store.create_dir(base, recursive=True)
    with store.open_output_stream(f"{base}/{name}", compression=None) as out:
        out.write(json.dumps(value).encode())


def _load(path: str, name: str):
    store, base = _fs(path)
    with store.open_input_stream(f"{base}/{name}", compression=None) as f:
        return json.loads(f.read())


def write_columnar(cells: DataFrame, first: DataFrame, path: str, m: Manifest) -> None:
    """Cells by file: each file is one task, sorted by (sfc, level, path), so that min/max statistics of row groups follow the curve.  The first level (M rows) and the
    schema are kept beside them as JSON, so that a reader needs no job to open the store.  The manifest is written last."""
    f = F.broadcast(first.select("file_id", "sfc_lo", "sfc_hi"))  # M rows
    placed = cells.join(f, (F.col("sfc") >= F.col("sfc_lo")) & (F.col("sfc") < F.col("sfc_hi"))).drop("sfc_lo", "sfc_hi")
    placed.repartitionById(m.files, F.col("file_id")).sortWithinPartitions("file_id", "sfc", "level", "path").write.partitionBy("file_id").mode("overwrite").parquet(f"{path}/cells")
    first.coalesce(1).write.mode("overwrite").parquet(f"{path}/first_level")
    _save(path, "schema.json", T.StructType([x for x in placed.schema if x.name != "file_id"] + [T.StructField("file_id", T.IntegerType())]).jsonValue())
    _save(path, "first_level.json", [[r.file_id, r.sfc_lo, r.sfc_hi, r.first_proc] for r in first.select("file_id", "sfc_lo", "sfc_hi", "first_proc").collect()])
    _commit(path, m)


def open_columnar(spark: SparkSession, path: str, schema: T.StructType | None = None) -> tuple[DataFrame, DataFrame, Manifest]:
    """(cells, first level, manifest).  With the schema of a newer snapshot, variables that this one lacks are null."""
    schema = schema or T.StructType.fromJson(_load(path, "schema.json"))
    rows = _load(path, "first_level.json")
    kinds = {"file_id": pa.int32(), "sfc_lo": pa.int64(), "sfc_hi": pa.int64(), "first_proc": pa.int32()}
    first = spark.createDataFrame(pa.table({name: pa.array([r[k] for r in rows], kind) for k, (name, kind) in enumerate(kinds.items())}))
    return spark.read.schema(schema).parquet(f"{path}/cells"), first, manifest(path)


def buffer_of(spark: SparkSession, buffer_bytes: int | None) -> int:
    """The buffer's size: as asked for, else that of the session (meshlake.buffer.bytes), else the default."""
    return buffer_bytes or int(spark.conf.get("meshlake.buffer.bytes", str(DEFAULT_BUFFER)))


def write_packed(cells: DataFrame, groups: DataFrame, first: DataFrame, path: str, m: Manifest, variables: list[str], buffer_bytes: int | None = None) -> DataFrame:
    """Trees as bytes in m.files binaries, each written by one task through a coalescing buffer; returns and stores (file_id, trees, bytes, operations).

    Offsets come from the second level, and the writer checks them.  A file is written under a name of its task attempt and renamed when it is whole.  Files of an older snapshot at
    ``path`` go first; files without trees are made empty.
    """
    buffer_bytes = buffer_of(cells.sparkSession, buffer_bytes)
    store, base = _fs(path)
    store.create_dir(f"{base}/packed", recursive=True)
    store.delete_dir_contents(f"{base}/packed")
    for r in first.where("sfc_lo >= sfc_hi").select("file_id").collect():  # M rows at most
        store.open_output_stream(f"{base}/packed/{r.file_id}.bin", compression=None).close()
    trees = layout.sized_trees(cells, len(variables))
    second = mapping.second_level(trees, groups)
    data = layout.pack(layout.nest(cells, variables)).join(second.select("sfc", "file_id", "offset"), "sfc")

    def batches(it):
        from pyspark import TaskContext

        store, base = _fs(path)
        store.create_dir(f"{base}/packed", recursive=True)
        attempt, at, out, done = TaskContext.get().taskAttemptId(), None, None, []

        class Sequential:
            def __init__(self, stream):
                self.stream, self.place = stream, 0

            def seek(self, offset):
                if offset != self.place:
                    raise ValueError(f"a write at {offset} after {self.place} bytes")

            def write(self, b):
                self.stream.write(b)
                self.place += len(b)

        def close():
            if out is not None:
                out.close()
                raw.stream.close()
                store.move(f"{base}/packed/{at}.{attempt}.part", f"{base}/packed/{at}.bin")
                done.append((at, n, raw.place, out.operations))

        n = 0
        for batch in it:
            for f, offset, tree in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if f != at:
                    close()
                    at, n = f, 0
                    raw = Sequential(store.open_output_stream(f"{base}/packed/{f}.{attempt}.part", compression=None, buffer_size=0))
                    out = CoalescingFile(raw, buffer_bytes)
                out.seek(offset)
                out.write(tree)
                n += 1
        close()
        cols = zip(*done, strict=True) if done else [[]] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], ["file_id", "trees", "bytes", "operations"])

    ordered = data.select("file_id", "offset", "data").repartitionById(m.files, F.col("file_id")).sortWithinPartitions("file_id", "offset")
    ordered.mapInArrow(batches, "file_id long, trees long, bytes long, operations long").write.mode("overwrite").parquet(f"{path}/files")
    second.select("file_id", "sfc", "offset", "bytes").repartitionById(m.files, F.col("file_id")).sortWithinPartitions("file_id", "sfc").write.partitionBy("file_id").mode("overwrite").parquet(f"{path}/second_level")
    first.coalesce(1).write.mode("overwrite").parquet(f"{path}/first_level")
    _commit(path, m)
    return cells.sparkSession.read.parquet(f"{path}/files")


def _reader(path: str, buffer_bytes: int, names: list[str]):
    """A mapInArrow function over (file_id, offset, bytes, ...names): trees read in order of their offsets, each file through one read-ahead buffer."""

    def batches(it):
        store, base = _fs(path)
        at, file = None, None
        for batch in it:
            out = []
            for f, offset, size in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if f != at:
                    at, file = f, CoalescingFile(store.open_input_file(f"{base}/packed/{f}.bin"), buffer_bytes)
                file.seek(offset)
                out.append(file.read(size))
            yield pa.RecordBatch.from_arrays([*batch.columns[3:], pa.array(out, pa.binary())], [*names, "data"])

    return batches


def restart(spark: SparkSession, path: str, procs: int, buffer_bytes: int | None = None) -> DataFrame:
    """(proc, sfc, data): a packed store read by ``procs`` new processes with equal numbers of trees, whatever the number that wrote it.  A process is a task: it finds its files and
    segments of the second level by its range and reads each segment front to back."""
    m = manifest(path)
    second = spark.read.parquet(f"{path}/second_level").select("file_id", "sfc", "offset", "bytes")
    rows = mapping.in_ranges(second, mapping.partition_equal(spark, m.trees, procs), procs)
    dealt = rows.repartitionById(procs, F.col("proc")).sortWithinPartitions("proc", "file_id", "offset")
    return dealt.select("file_id", "offset", "bytes", "proc", "sfc").mapInArrow(_reader(path, buffer_of(spark, buffer_bytes), ["proc", "sfc"]), "proc int, sfc long, data binary")


def read_packed(spark: SparkSession, path: str, wanted: DataFrame | None = None, max_gap: int = 0, buffer_bytes: int | None = None) -> DataFrame:
    """(sfc, data): trees of a packed store, all or those of ``wanted`` (sfc); each file's trees are read in order of their offsets, near ones in one read."""
    second = spark.read.parquet(f"{path}/second_level")
    if wanted is not None:
        second = second.join(wanted.select("sfc").distinct(), "sfc", "left_semi")

    files = manifest(path).files
    dealt = second.select("file_id", "offset", "bytes", "sfc").repartitionById(files, F.col("file_id").cast("int")).sortWithinPartitions("file_id", "offset")
    return dealt.mapInArrow(_reader(path, buffer_of(spark, buffer_bytes), ["sfc"]), "sfc long, data binary")
