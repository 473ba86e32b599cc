"""What the store and the buffer are compared with: other mappings, other access strategies, full-tree containers, full scans, block refinement."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import mapping
from .lookup import in_box


def map_single(spark, trees: int, procs: int):
    """All processes share one file."""
    return mapping.snapshot_groups(spark, trees, procs, 1, "object")


def map_per_process(spark, trees: int, procs: int):
    """A file for each process."""
    return mapping.snapshot_groups(spark, trees, procs, procs, "process")


def direct(requests: DataFrame) -> DataFrame:
    """Unbuffered: every request that is not empty is an operation."""
    return requests.where("length > 0").select("proc", "file_id", "op", F.lit(0).cast("long").alias("run"), F.col("seq").alias("op_no"), "offset", "length")


def data_sieving(requests: DataFrame, buffer_bytes: int) -> DataFrame:
    """(proc, file_id, op, chunks, operations, transferred, extra): one covering extent a process and file, moved in chunks that hold a requested byte.

    A read moves each chunk once; a write reads a chunk with holes first.  Requests of one process must not overlap.
    """
    r = requests.where("length > 0")
    own = r.groupBy("proc", "file_id", "op").agg(F.min("offset").alias("lo"), F.max(F.col("offset") + F.col("length")).alias("hi"))
    each = r.join(own, ["proc", "file_id", "op"])
    each = each.withColumn("chunk", F.explode(F.expr(f"sequence((offset - lo) div {buffer_bytes}, (offset + length - 1 - lo) div {buffer_bytes})")))
    start = F.col("lo") + F.col("chunk") * buffer_bytes
    stop = F.least(start + buffer_bytes, F.col("hi"))
    part = F.least(F.col("offset") + F.col("length"), stop) - F.greatest("offset", start)
    chunks = each.groupBy("proc", "file_id", "op", "chunk").agg(F.sum(part).alias("wanted"), F.max(stop - start).alias("size"))
    twice = (F.col("op") == "write") & (F.col("wanted") < F.col("size"))
    moved = F.when(twice, F.col("size") * 2).otherwise(F.col("size"))
    out = chunks.groupBy("proc", "file_id", "op").agg(F.count("*").alias("chunks"), F.sum(F.when(twice, 2).otherwise(1)).alias("operations"), F.sum(moved).alias("transferred"), F.sum("wanted").alias("wanted"))
    return out.withColumn("extra", F.col("transferred") - F.col("wanted")).drop("wanted")


def two_phase(requests: DataFrame, aggregators: int, buffer_bytes: int, procs: int) -> DataFrame:
    """(file_id, op, domain, operations, covered, exchanged): aggregators own equal domains of a file; bytes asked for by a process that does not own the domain are exchanged."""
    r = requests.where("length > 0")
    whole = r.groupBy("file_id", "op").agg(F.min("offset").alias("lo"), F.max(F.col("offset") + F.col("length")).alias("hi"))
    each = r.join(whole, ["file_id", "op"]).withColumn("size", F.expr(f"(hi - lo + {aggregators - 1}) div {aggregators}"))
    each = each.withColumn("domain", F.explode(F.expr("sequence((offset - lo) div size, (offset + length - 1 - lo) div size)")))
    start = F.col("lo") + F.col("domain") * F.col("size")
    each = each.withColumn("a", F.greatest("offset", start)).withColumn("b", F.least(F.col("offset") + F.col("length"), start + F.col("size")))
    owner = F.expr(f"domain * {procs} div {aggregators}")
    by = W.partitionBy("file_id", "op", "domain").orderBy("a", "b")
    top = F.max("b").over(by.rowsBetween(W.unboundedPreceding, -1))
    new = F.greatest(F.lit(0), F.col("b") - F.greatest(F.col("a"), F.coalesce(top, F.col("a"))))
    out = each.withColumn("new", new).groupBy("file_id", "op", "domain").agg(F.sum("new").alias("covered"), F.sum(F.when(F.col("proc") != owner, F.col("b") - F.col("a")).otherwise(0)).alias("exchanged"))
    return out.select("file_id", "op", F.col("domain").cast("int").alias("domain"), F.expr(f"(covered + {buffer_bytes - 1}) div {buffer_bytes}").alias("operations"), "covered", "exchanged")


def dense_container(trees: DataFrame, max_level: int, k: int = 4, depth: str = "max", var: int = 8, counter: int = 4, tag: int = 1) -> DataFrame:
    """(sfc, bytes, full_bytes): a complete octree for every root cell, of the configured depth ("max") or of the tree's own ("own")."""
    d = F.lit(max_level) if depth == "max" else F.col("depth")
    full_nodes = F.expr("(shiftleft(1L, 3 * __d) - 1) div 7")
    size = F.lit(k * var + counter) + F.col("__d") * counter + full_nodes * (8 * k * var + 8 * tag)
    return trees.withColumn("__d", d.cast("int")).select("sfc", "bytes", size.cast("long").alias("full_bytes"))


def scan_extract(cells: DataFrame, box) -> DataFrame:
    """A local region by reading everything: no index, no pruning."""
    return cells.where(in_box(box))


def block_cells(cells: DataFrame, block_bits: int = 1) -> DataFrame:
    """(level, flagged, blocks, covered): block-based refinement covers flagged cells with blocks of 2^block_bits cells an axis; covered counts the cells that are refined then."""
    keys = [F.shiftright(f"i{a}", block_bits).alias(f"b{a}") for a in "xyz"]
    flagged = cells.where("refined = 1").select("level", *keys).groupBy("level", "bx", "by", "bz").agg(F.count("*").alias("n"))
    return flagged.groupBy("level").agg(F.sum("n").alias("flagged"), F.count("*").alias("blocks"), (F.count("*") * (1 << (3 * block_bits))).alias("covered"))
