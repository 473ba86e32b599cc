"""Cost measures over requests or operations: size classes, counts, series, overlaps, holes, balance, storage targets, locality, restart."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .coalesce import BLOCK, read_ahead, request_loads


def size_class(length: Column) -> Column:
    """c with 10^c <= length < 10^(c + 1), by comparisons."""
    out = F.lit(0)
    for c in range(1, 13):
        out = out + (length >= 10**c).cast("int")
    return out


def size_histogram(ops: DataFrame) -> DataFrame:
    return ops.where("length > 0").groupBy("op", size_class(F.col("length")).alias("class")).agg(F.count("*").alias("n"), F.sum("length").alias("bytes"))


def small_share(ops: DataFrame, limit: int = 100) -> DataFrame:
    """(n, small, per_million, largest): requests of at most ``limit`` bytes."""
    small = F.sum((F.col("length") <= limit).cast("long"))
    return ops.agg(F.count("*").alias("n"), small.alias("small"), F.expr(f"sum(case when length <= {limit} then 1 else 0 end) * 1000000 div count(*)").alias("per_million"), F.max("length").alias("largest"))


def op_reduction(before: DataFrame, after: DataFrame) -> DataFrame:
    """(before, after, factor): operations without and with the buffer; factor is rounded down."""
    a, b = before.where("length > 0").agg(F.count("*").alias("before")), after.agg(F.count("*").alias("after"))
    return a.crossJoin(b).withColumn("factor", F.expr("before div greatest(1, after)"))


def _bucketed(ops: DataFrame, seconds: int, align: str) -> DataFrame:
    if align == "epoch":
        return ops.withColumn("bucket", F.expr(f"timestampdiff(SECOND, timestamp_ntz'1970-01-01 00:00:00', ts) div {seconds}"))
    first = ops.agg(F.min("ts").alias("t0"))  # one row
    return ops.crossJoin(F.broadcast(first)).withColumn("bucket", F.expr(f"timestampdiff(MICROSECOND, t0, ts) div {seconds * 1_000_000}")).drop("t0")


def series(ops: DataFrame, seconds: int, scope: str = "all", align: str = "run", zero_fill: bool = False) -> DataFrame:
    """([proc,] bucket, op, n, bytes, mean_size, bytes_per_second): operations, sizes and throughput by interval of the run, or of the epoch.  Rates are rounded down."""
    keys = (["proc"] if scope == "process" else []) + ["bucket", "op"]
    out = _bucketed(ops, seconds, align).groupBy(*keys).agg(F.count("*").alias("n"), F.sum("length").alias("bytes"))
    if zero_fill:
        span = out.agg(F.min("bucket").alias("a"), F.max("bucket").alias("b"))
        kinds = out.select(*[k for k in keys if k != "bucket"]).distinct()
        grid = span.select(F.explode(F.sequence("a", "b")).alias("bucket")).crossJoin(F.broadcast(kinds))
        out = grid.join(out, keys, "left").na.fill(0)
    return out.withColumn("mean_size", F.expr("bytes div greatest(1, n)")).withColumn("bytes_per_second", F.expr(f"bytes div {seconds}"))


def iops(ops: DataFrame, seconds: int, scope: str = "all", align: str = "run") -> DataFrame:
    return series(ops, seconds, scope, align).select(*(["proc"] if scope == "process" else []), "bucket", "op", "n")


def mean_iops(ops: DataFrame, seconds: int) -> DataFrame:
    """(op, n, buckets, mean_milli): mean operations an interval over the whole run, in thousandths."""
    b = _bucketed(ops, seconds, "run")
    whole = b.agg((F.max("bucket") - F.min("bucket") + 1).alias("buckets"))
    return b.groupBy("op").agg(F.count("*").alias("n")).crossJoin(F.broadcast(whole)).withColumn("mean_milli", F.expr("n * 1000 div buckets"))


def offset_series(ops: DataFrame) -> DataFrame:
    """(proc, file_id, seq, offset, rises): offsets in time order; rises is 0 where the offset falls."""
    by = W.partitionBy("proc", "file_id").orderBy("seq")
    return ops.select("proc", "file_id", "seq", "offset", F.coalesce((F.col("offset") >= F.lag("offset").over(by)).cast("int"), F.lit(1)).alias("rises"))


def trace_bytes(ops: DataFrame) -> DataFrame:
    """(lines, bytes): a log with a line "proc op file offset length" for each operation."""
    width = sum((F.length(F.col(c).cast("string")) for c in ("proc", "op", "file_id", "offset", "length")), F.lit(5))
    return ops.agg(F.count("*").alias("lines"), F.sum(width.cast("long")).alias("bytes"))


def overlaps(reqs: DataFrame, block: int = BLOCK) -> DataFrame:
    """(file_id, overlaps): requests that start before the end of an earlier one (by offset, process, seq) of another process (0: disjoint).

    Files are looked at in blocks of ``block`` bytes; a request counts in the block that it starts in and is seen in all that it reaches.  The largest end so far may be the
    process's own, so the largest end of the others is carried too: it is what the leader had when another process took the lead, or what a process that does not lead ends at.
    """
    r = reqs.where("length > 0").select("file_id", "proc", "seq", "offset", (F.col("offset") + F.col("length")).alias("end"))
    div = lambda c: F.call_function("div", c, F.lit(block).cast("long"))
    r = r.withColumn("block", F.explode(F.sequence(div(F.col("offset")), div(F.col("end") - 1))))
    by = W.partitionBy("file_id", "block").orderBy("offset", "proc", "seq")
    before = by.rowsBetween(W.unboundedPreceding, -1)
    r = r.withColumn("top", F.max(F.struct("end", "proc")).over(before))
    own = F.col("top.proc") == F.col("proc")
    r = r.withColumn("left", F.when(~own, F.least("end", "top.end")))
    other = F.when(own, F.max("left").over(before)).otherwise(F.col("top.end"))
    hit = (div(F.col("offset")) == F.col("block")) & (F.col("offset") < other)
    counted = r.withColumn("hit", F.coalesce(hit.cast("long"), F.lit(0))).groupBy("file_id").agg(F.sum("hit").alias("overlaps"))
    return reqs.select("file_id").distinct().join(counted, "file_id", "left").na.fill(0, ["overlaps"])


def contiguity(reqs: DataFrame) -> DataFrame:
    """(op, pairs, contiguous): successive requests of a process and file, and how many start where the last one ended."""
    by = W.partitionBy("proc", "file_id", "op").orderBy("seq")
    return reqs.withColumn("c", (F.lag(F.col("offset") + F.col("length")).over(by) == F.col("offset")).cast("long")).groupBy("op").agg(F.count("c").alias("pairs"), F.coalesce(F.sum("c"), F.lit(0)).alias("contiguous"))


def interleave(reqs: DataFrame, block: int = BLOCK) -> DataFrame:
    """(file_id, pairs, foreign): neighbours by offset, and how many belong to different processes.  Blocks of a file are put in order by themselves; each learns the last request before it."""
    r = reqs.withColumn("block", F.call_function("div", F.col("offset"), F.lit(block).cast("long")))
    at = W.partitionBy("file_id", "block").orderBy("offset", "proc", "seq")
    ends = r.groupBy("file_id", "block").agg(F.max(F.struct("offset", "proc", "seq")).alias("last"))
    ends = ends.select("file_id", "block", F.lag("last.proc").over(W.partitionBy("file_id").orderBy("block")).alias("carry"))  # one row a block
    r = r.withColumn("inside", F.lag("proc").over(at)).join(ends, ["file_id", "block"])
    foreign = (F.coalesce("inside", "carry") != F.col("proc")).cast("long")
    return r.withColumn("f", foreign).groupBy("file_id").agg(F.count("f").alias("pairs"), F.coalesce(F.sum("f"), F.lit(0)).alias("foreign"))


def monotone(reqs: DataFrame) -> DataFrame:
    """(proc, falls): how often a process's offset falls in time."""
    return offset_series(reqs).groupBy("proc").agg(F.sum(1 - F.col("rises")).cast("long").alias("falls"))


def summarise_runs(times: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Mean and spread of repeated timings."""
    return times.groupBy(*keys).agg(F.count("*").alias("runs"), F.avg(value).alias("mean"), F.stddev(value).alias("deviation"), F.min(value).alias("least"), F.max(value).alias("most"))


def hole_ratio(dense: DataFrame) -> DataFrame:
    """(packed, full, ratio_milli)."""
    return dense.agg(F.sum("bytes").alias("packed"), F.sum("full_bytes").alias("full")).withColumn("ratio_milli", F.expr("full * 1000 div packed"))


def index_overhead(second: DataFrame, files: int, entry: int = 16, start: int = 24) -> DataFrame:
    """(entries, index_bytes, data_bytes, per_million)."""
    out = second.agg(F.count("*").alias("entries"), F.sum("bytes").alias("data_bytes")).withColumn("index_bytes", F.col("entries") * entry + files * (start + entry))
    return out.select("entries", "index_bytes", "data_bytes", F.expr("index_bytes * 1000000 div data_bytes").alias("per_million"))


def balance(second: DataFrame, groups: DataFrame) -> DataFrame:
    """(file_id, trees, bytes, procs) of each file; per file, so that minimum, maximum and spread are one aggregate more."""
    own = second.groupBy("file_id").agg(F.count("*").alias("trees"), F.sum("bytes").alias("bytes"))
    return groups.groupBy("file_id").agg(F.countDistinct("proc").alias("procs")).join(own, "file_id", "left").na.fill(0).select("file_id", "trees", "bytes", "procs")


def spread(balanced: DataFrame) -> DataFrame:
    """(least_bytes, most_bytes, excess_milli): most * files * 1000 div total."""
    return balanced.agg(F.min("bytes").alias("least_bytes"), F.max("bytes").alias("most_bytes"), F.expr("max(bytes) * count(*) * 1000 div sum(bytes)").alias("excess_milli"))


def peak(table: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """For each ``by`` the ``at`` with the largest value (ties: the smaller)."""
    best = F.max(F.struct(F.col(value), (-F.col(at)).alias("m")))
    return table.groupBy(by).agg(best.alias("x")).select(by, (-F.col("x.m")).alias(f"best_{at}"), F.col(f"x.{value}").alias(value))


def target_load(ops: DataFrame, kind: str, targets: int = 30, stripes: int = 4, unit: int = 1 << 16) -> DataFrame:
    """(target, ops, bytes): "vertical" puts a file on one target, "horizontal" stripes it over ``stripes`` of them; an operation counts once on each target it touches."""
    o = ops.where("length > 0")
    if kind == "vertical":
        return o.groupBy(F.expr(f"file_id % {targets}").alias("target")).agg(F.count("*").alias("ops"), F.sum("length").alias("bytes"))
    each = o.withColumn("op_id", F.monotonically_increasing_id()).withColumn("u", F.explode(F.expr(f"sequence(offset div {unit}, (offset + length - 1) div {unit})")))
    part = F.least(F.col("offset") + F.col("length"), (F.col("u") + 1) * unit) - F.greatest(F.col("offset"), F.col("u") * unit)
    target = F.expr(f"cast((file_id + u % {stripes}) % {targets} as int)")
    touched = each.groupBy("op_id", target.alias("target")).agg(F.sum(part).alias("b"))
    return touched.groupBy("target").agg(F.count("*").alias("ops"), F.sum("b").alias("bytes"))


def readahead_stats(requests: DataFrame, buffer_bytes: int) -> DataFrame:
    """(wanted, loaded, loads, requests, amplification_milli, hit_milli) of sequential reads through a buffer: a request that needed no load is a hit."""
    loads = read_ahead(requests, buffer_bytes).agg(F.count("*").alias("loads"), F.sum("length").alias("loaded"))
    a = request_loads(requests, buffer_bytes).agg(F.count("*").alias("requests"), F.sum("length").alias("wanted"), F.sum((F.col("loads") == 0).cast("long")).alias("hits"))
    return a.crossJoin(loads).select("wanted", "loaded", "loads", "requests", F.expr("loaded * 1000 div wanted").alias("amplification_milli"), F.expr("hits * 1000 div requests").alias("hit_milli"))


def curve_locality(grid: DataFrame, curve: str, at: Column) -> DataFrame:
    """(curve, total_jump, max_jump): Manhattan distance of successive cells along a curve over a grid (x, y, z)."""
    by = W.orderBy("at")  # one row a root cell of a measured grid, not of data
    g = grid.withColumn("at", at)
    jump = sum((F.abs(F.col(a) - F.lag(a).over(by)) for a in "xyz"), F.lit(0))
    return g.withColumn("jump", jump).agg(F.sum("jump").cast("long").alias("total_jump"), F.max("jump").cast("long").alias("max_jump")).select(F.lit(curve).alias("curve"), "total_jump", "max_jump")


def restart_cost(plan: DataFrame) -> DataFrame:
    """(procs, opens, most_files, most_procs): processes that read, file opens, most files of a process, most processes of a file."""
    a = plan.groupBy("proc").count().agg(F.count("*").alias("procs"), F.sum("count").alias("opens"), F.max("count").alias("most_files"))
    b = plan.groupBy("file_id").count().agg(F.max("count").alias("most_procs"))
    return a.crossJoin(b)


def extract_cost(extents: DataFrame, total_bytes: DataFrame) -> DataFrame:
    """(files, reads, entries, bytes, per_million): files opened, merged reads, index entries used, bytes read, share of the store."""
    a = extents.agg(F.countDistinct("file_id").alias("files"), F.count("*").alias("reads"), F.sum("trees").alias("entries"), F.sum("bytes").alias("bytes"))
    return a.crossJoin(total_bytes).select("files", "reads", "entries", "bytes", F.expr("bytes * 1000000 div total").alias("per_million"))
