"""Python data source "octree_store": packed trees with partition pruning by file and filters on sfc pushed to the index."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

from .store import _fs


class FilePartition(InputPartition):
    def __init__(self, file_id: int, lo: int, hi: int):
        super().__init__(file_id)
        self.file_id, self.lo, self.hi = file_id, lo, hi


class OctreeReader(DataSourceReader):
    def __init__(self, path: str, buffer_bytes: int):
        self.path, self.buffer_bytes, self.lo, self.hi, self.only = path, buffer_bytes, 0, 1 << 62, None

    def pushFilters(self, filters):
        for f in filters:
            name = getattr(f, "attribute", ())
            if name != ("sfc",):
                yield f
            elif isinstance(f, EqualTo):
                self.lo, self.hi = max(self.lo, f.value), min(self.hi, f.value + 1)
            elif isinstance(f, GreaterThanOrEqual):
                self.lo = max(self.lo, f.value)
            elif isinstance(f, GreaterThan):
                self.lo = max(self.lo, f.value + 1)
            elif isinstance(f, LessThan):
                self.hi = min(self.hi, f.value)
            elif isinstance(f, LessThanOrEqual):
                self.hi = min(self.hi, f.value + 1)
            elif isinstance(f, In):
                self.only = set(f.value) if self.only is None else self.only & set(f.value)
            else:
                yield f

    def partitions(self):
        import pyarrow.dataset as ds

        store, base = _fs(self.path)
        first = ds.dataset(f"{base}/first_level", filesystem=store, format="parquet").to_table().to_pylist()
        if self.only is not None:
            self.lo, self.hi = max(self.lo, min(self.only, default=1)), min(self.hi, max(self.only, default=0) + 1)
        return [FilePartition(r["file_id"], max(self.lo, r["sfc_lo"]), min(self.hi, r["sfc_hi"])) for r in first if max(self.lo, r["sfc_lo"]) < min(self.hi, r["sfc_hi"])] or [FilePartition(-1, 0, 0)]

    def read(self, partition: FilePartition):
        import pyarrow.dataset as ds

        from ..operators.coalesce import CoalescingFile

        if partition.file_id < 0:
            return
        store, base = _fs(self.path)
        index = ds.dataset(f"{base}/second_level/file_id={partition.file_id}", filesystem=store, format="parquet")
        rows = index.to_table(filter=(ds.field("sfc") >= partition.lo) & (ds.field("sfc") < partition.hi)).sort_by("offset").to_pylist()
        file = CoalescingFile(store.open_input_file(f"{base}/packed/{partition.file_id}.bin"), self.buffer_bytes)
        for r in rows:
            if self.only is None or r["sfc"] in self.only:
                file.seek(r["offset"])
                yield partition.file_id, r["sfc"], r["bytes"], file.read(r["bytes"])


class OctreeStore(DataSource):
    """spark.dataSource.register(OctreeStore); spark.read.format("octree_store").option("path", ...).load().  Option bufferBytes: the read-ahead buffer."""

    @classmethod
    def name(cls):
        return "octree_store"

    def schema(self):
        return "file_id int, sfc bigint, bytes bigint, data binary"

    def reader(self, schema):
        return OctreeReader(self.options["path"], int(self.options.get("bufferbytes", self.options.get("bufferBytes", 1 << 20))))


def register(spark) -> None:
    """Makes the format "octree_store" known and lets filters reach it."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(OctreeStore)
