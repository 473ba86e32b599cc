"""Experiment workloads on the given tables: trees, mappings and traces at the sizes used throughout, and sweeps over N, M and the buffer."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.domain import points
from ..operators import amr, layout, mapping
from ..sources import shared, store

BITS, LEVELS, LIMIT, PROCS, FILES = 3, 4, 4, 16, 8
TREES = 1 << (3 * BITS)


class Setting:
    """Frames of one test run, made on first use."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")

    def points(self, table: str):
        return points(self.spark, self.sf_dir, table, BITS, LEVELS)

    def cells(self, table: str) -> DataFrame:
        return amr.refine(*self.points(table), amr.count_over(LIMIT))

    def domain(self, table: str):
        return self.points(table)[1]

    def trees(self, table: str) -> DataFrame:
        return layout.sized_trees(self.cells(table))

    def mapping(self, strategy: str = "object", procs: int = PROCS, files: int = FILES):
        return mapping.snapshot_groups(self.spark, TREES, procs, files, strategy)

    def second(self, table: str, strategy: str = "object", procs: int = PROCS, files: int = FILES, mode: str = "scan") -> DataFrame:
        return mapping.second_level(self.trees(table), self.mapping(strategy, procs, files)[2], mode, procs + files)

    def trace(self, table: str = "lineitem", granularity: str = "cell", files: int = FILES) -> DataFrame:
        return layout.request_trace(self.trees(table), self.second(table, files=files), granularity=granularity)

    def manifest(self, table: str) -> store.Manifest:
        variables = [{"name": f"v{i + 1}", "type": "double", "width": 8, "position": i, "unit": ""} for i in range(4)]
        return store.Manifest(FILES, TREES, (BITS,) * 3, LEVELS, variables=variables)

    def dump_columnar(self, table: str, path: str) -> None:
        store.write_columnar(self.cells(table), self.mapping()[1], path, self.manifest(table))

    def dump_packed(self, table: str, path: str) -> None:
        _, first, groups = self.mapping()
        store.write_packed(self.cells(table), groups, first, path, self.manifest(table), ["v1", "v2", "v3", "v4"])

    def columnar(self, table: str) -> str:
        """The path of the table's snapshot as Parquet, dumped when it is first asked for in a session."""
        return shared.once(self.spark, "columnar", (self.sf_dir, table), lambda path: self.dump_columnar(table, path))

    def packed(self, table: str) -> str:
        return shared.once(self.spark, "packed", (self.sf_dir, table), lambda path: self.dump_packed(table, path))

    @cached_property
    def access_log(self) -> DataFrame:
        """events as a log of accesses: a user modulo 16 is a process, views and clicks are reads, cents of the value and one are bytes."""
        e = self.table("events")
        op = F.when(F.col("event_type").isin("view", "click"), "read").otherwise("write")
        return e.select((F.col("user_id") % 16).cast("int").alias("proc"), F.col("event_id").alias("seq"), "ts", op.alias("op"), F.lit(0).alias("file_id"), (F.round(F.col("value") * 100).cast("long") + 1).alias("length"))

    def placed_log(self) -> DataFrame:
        """The same with offsets: each process appends to its own stretch of one file."""
        from pyspark.sql import Window as W

        before = F.coalesce(F.sum("length").over(W.partitionBy("proc").orderBy("seq").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
        return self.access_log.withColumn("offset", (F.col("proc").cast("long") * 1_000_000_000_000 + before).cast("long"))

    def turns(self) -> DataFrame:
        """conversations as small reads: 16 processes read turns in order, a turn's bytes follow the one before."""
        from pyspark.sql import Window as W

        t = self.table("conversations").select((F.col("conv_id") % 16).cast("int").alias("proc"), "conv_id", "turn", F.octet_length("text").cast("long").alias("length"))
        by = W.partitionBy("proc").orderBy("conv_id", "turn")
        seq = (F.row_number().over(by) - 1).cast("long")
        before = F.coalesce(F.sum("length").over(by.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).cast("long")
        return t.select("proc", seq.alias("seq"), F.lit("read").alias("op"), F.col("proc").alias("file_id"), before.alias("offset"), "length")


def packed_objects(df: DataFrame, key: str, size, files: int) -> DataFrame:
    """(file_id, id, offset, bytes): variable-length objects in order of an integer key, dealt to files by ranges of the key."""
    from pyspark.sql import Window as W

    top = df.agg((F.max(key) + 1).alias("__top"))
    rows = df.crossJoin(F.broadcast(top)).select(F.expr(f"cast({key} * {files} div __top as int)").alias("file_id"), F.col(key).alias("id"), size.cast("long").alias("bytes"))
    before = F.coalesce(F.sum("bytes").over(W.partitionBy("file_id").orderBy("id").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return rows.withColumn("offset", before.cast("long"))


def sweep(spark: SparkSession, trees: int, procs: list[int], files: list[int]) -> DataFrame:
    """(strategy, procs, files, total, chain, fan): creation counts of every (N, M) of a grid and both strategies, in one plan."""
    grid = spark.createDataFrame([(n, m) for n in procs for m in files], "n long, m long")
    p = grid.select("n", "m", F.explode(F.expr("sequence(0L, n - 1)")).alias("proc")).selectExpr("n", "m", "proc", f"proc * {trees} div n as plo", f"(proc + 1) * {trees} div n as phi")
    f = grid.select("n", "m", F.explode(F.expr("sequence(0L, m - 1)")).alias("file_id"))
    whole = f.selectExpr("'object' as strategy", "n", "m", "file_id", f"file_id * {trees} div m as flo", f"(file_id + 1) * {trees} div m as fhi")
    first = lambda x: f"(({x}) * n + m - 1) div m * {trees} div n"
    many = f.where("n >= m").selectExpr("'process' as strategy", "n", "m", "file_id", f"{first('file_id')} as flo", f"{first('file_id + 1')} as fhi")
    few = f.where("n < m").selectExpr("n", "m", "file_id", "file_id * n div m as own").selectExpr("n", "m", "file_id", "own", "file_id - (own * m + n - 1) div n as j", "((own + 1) * m + n - 1) div n - (own * m + n - 1) div n as of", f"own * {trees} div n as lo", f"(own + 1) * {trees} div n as hi")
    few = few.selectExpr("'process' as strategy", "n", "m", "file_id", "lo + j * (hi - lo) div of as flo", "lo + (j + 1) * (hi - lo) div of as fhi")
    files_ = whole.unionByName(many).unionByName(few)
    groups = files_.join(p, ["n", "m"]).where("flo < phi and plo < fhi and flo < fhi and plo < phi")
    by_file = groups.groupBy("strategy", "n", "m", "file_id").count().groupBy("strategy", "n", "m").agg(F.sum(F.col("count") - 1).alias("total"), F.max("count").alias("chain"))
    by_proc = groups.groupBy("strategy", "n", "m", "proc").count().groupBy("strategy", "n", "m").agg(F.max("count").alias("fan"))
    return by_file.join(by_proc, ["strategy", "n", "m"]).select("strategy", F.col("n").alias("procs"), F.col("m").alias("files"), "total", "chain", "fan")


def equal_trees(spark: SparkSession, trees: int, k: int = 10) -> DataFrame:
    """(sfc, depth, nodes, bytes): trees of equal size, refined completely to two node levels."""
    return spark.range(trees).select(F.col("id").alias("sfc"), F.lit(2).alias("depth"), F.lit(9).cast("long").alias("nodes"), layout.tree_bytes(F.lit(2), F.lit(9), k, layout.Widths(tag=4)).alias("bytes"))
