"""Mapping of N processes to M files: ranges, first-level and second-level index, groups, restart.

Ranges and the first level have N and M rows; they are made as small frames and joined to trees by interval: broadcast up to BROADCAST_RANGES rows, by blocks of the sfc axis beyond.
Two range tables of more than NESTED_PAIRS pairs are matched by blocks too.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

NESTED_PAIRS = 10_000_000
BROADCAST_RANGES = 200_000


def partition_equal(spark: SparkSession, trees: int, procs: int) -> DataFrame:
    """(proc, sfc_lo, sfc_hi): equal numbers of trees, by the floor rule."""
    p = F.col("id")
    lo = lambda c: F.call_function("div", c * trees, F.lit(procs).cast("long"))
    return spark.range(procs).select(p.cast("int").alias("proc"), lo(p).alias("sfc_lo"), lo(p + 1).alias("sfc_hi"))


def partition_given(spark: SparkSession, starts: list[int], trees: int) -> DataFrame:
    """Ranges by their starts; they must ascend from 0 to the number of trees."""
    ends = [*starts[1:], trees]
    if starts[0] != 0 or any(a > b for a, b in zip(starts, ends, strict=True)):
        raise ValueError("ranges must be contiguous from 0 to the number of trees")
    return spark.createDataFrame([(p, a, b) for p, (a, b) in enumerate(zip(starts, ends, strict=True))], "proc int, sfc_lo long, sfc_hi long")


def prefix_sums(df: DataFrame, key: str, value: str, parts: int, total: int, name: str = "before") -> DataFrame:
    """df with the sum of ``value`` over smaller keys in [0, total): sums of ``parts`` key ranges first, then within each."""
    block = F.call_function("div", F.col(key) * parts, F.lit(total).cast("long"))
    blocks = df.withColumn("__block", block)
    sums = blocks.groupBy("__block").agg(F.sum(value).alias("__sum"))
    sums = sums.select("__block", F.coalesce(F.sum("__sum").over(W.orderBy("__block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__base"))
    local = F.coalesce(F.sum(value).over(W.partitionBy("__block").orderBy(key).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return blocks.withColumn("__local", local).join(F.broadcast(sums), "__block").withColumn(name, (F.col("__local") + F.col("__base")).cast("long")).drop("__block", "__local", "__base")


def partition_weighted(trees: DataFrame, procs: int, weight: str, total_trees: int) -> DataFrame:
    """Tree t goes to process floor(W * procs / total), where W is the weight of all trees before it."""
    total = trees.agg(F.sum(weight).alias("total"))
    placed = prefix_sums(trees.select("sfc", F.col(weight).cast("long").alias("w")), "sfc", "w", max(64, total_trees >> 16), total_trees).crossJoin(F.broadcast(total))  # one row
    proc = F.call_function("div", F.col("before") * procs, F.col("total")).cast("int")
    starts = placed.groupBy(proc.alias("proc")).agg(F.min("sfc").alias("sfc_lo"))
    every = trees.sparkSession.range(procs).select(F.col("id").cast("int").alias("proc")).join(starts, "proc", "left")
    nxt = F.min("sfc_lo").over(W.orderBy("proc").rowsBetween(0, W.unboundedFollowing))
    lo = every.withColumn("sfc_lo", F.coalesce(nxt, F.lit(total_trees))).withColumn("sfc_lo", F.when(F.col("proc") == 0, 0).otherwise(F.col("sfc_lo")).cast("long"))
    return lo.withColumn("sfc_hi", F.coalesce(F.lead("sfc_lo").over(W.orderBy("proc")), F.lit(total_trees).cast("long")))


def _owner(files: DataFrame, procs: DataFrame) -> DataFrame:
    """Adds first_proc: the non-empty process that holds sfc_lo; null for an empty file."""
    p = procs.where("sfc_lo < sfc_hi").select(F.col("proc").alias("first_proc"), F.col("sfc_lo").alias("plo"), F.col("sfc_hi").alias("phi"))
    on = (F.col("sfc_lo") < F.col("sfc_hi")) & (F.col("plo") <= F.col("sfc_lo")) & (F.col("sfc_lo") < F.col("phi"))
    return files.join(F.broadcast(p), on, "left").select("file_id", "sfc_lo", "sfc_hi", "first_proc")


def first_level(procs: DataFrame, trees: int, files: int, n_procs: int, strategy: str = "object") -> DataFrame:
    """(file_id, sfc_lo, sfc_hi, first_proc): "object" gives every file an equal number of trees, "process" an equal number of processes."""
    spark = procs.sparkSession
    f = F.col("id")
    div = lambda a, b: F.call_function("div", a, F.lit(b).cast("long"))
    if strategy == "object":
        starts = spark.range(files).select(f.cast("int").alias("file_id"), div(f * trees, files).alias("sfc_lo"), div((f + 1) * trees, files).alias("sfc_hi"))
    elif strategy != "process":
        raise ValueError(f"no strategy {strategy!r}")
    elif n_procs >= files:
        first = spark.range(files).select(f.cast("int").alias("file_id"), div(f * n_procs + files - 1, files).cast("int").alias("proc"))
        starts = first.join(procs, "proc").select("file_id", "sfc_lo")
        starts = starts.withColumn("sfc_hi", F.coalesce(F.lead("sfc_lo").over(W.orderBy("file_id")), F.lit(trees).cast("long")))
    else:
        own = spark.range(files).select(f.cast("int").alias("file_id"), div(f * n_procs, files).cast("int").alias("proc"))
        own = own.withColumn("j", F.row_number().over(W.partitionBy("proc").orderBy("file_id")) - 1).withColumn("of", F.count("*").over(W.partitionBy("proc")))
        own = own.join(procs, "proc")
        cut = lambda j: F.col("sfc_lo") + F.call_function("div", j * (F.col("sfc_hi") - F.col("sfc_lo")), F.col("of"))
        starts = own.select("file_id", cut(F.col("j").cast("long")).alias("lo"), cut(F.col("j").cast("long") + 1).alias("hi")).select("file_id", F.col("lo").alias("sfc_lo"), F.col("hi").alias("sfc_hi"))
    return _owner(starts, procs)


def overlaps(left: DataFrame, right: DataFrame, pairs: int) -> DataFrame:
    """Rows of two range tables (.., a_lo, a_hi) and (.., b_lo, b_hi) that overlap, with lo and hi of the overlap.

    Up to NESTED_PAIRS pairs by a nested loop over a broadcast side.  Above: each range is dealt to the blocks of the sfc axis that it touches, blocks are matched by an
    equi-join, and an overlap counts in the block of its start.
    """
    meet = (F.col("a_lo") < F.col("b_hi")) & (F.col("b_lo") < F.col("a_hi"))
    ends = [F.greatest("a_lo", "b_lo").alias("lo"), F.least("a_hi", "b_hi").alias("hi")]
    if pairs <= NESTED_PAIRS:
        return left.join(F.broadcast(right), meet).select("*", *ends)
    size = left.agg(F.greatest(F.lit(1), F.call_function("div", F.max("a_hi"), F.greatest(F.count("*"), F.lit(1)))).alias("size")).first()["size"]
    deal = lambda df, lo, hi: df.where(f"{lo} < {hi}").withColumn("__block", F.explode(F.sequence(F.call_function("div", F.col(lo), F.lit(size)), F.call_function("div", F.col(hi) - 1, F.lit(size)))))
    both = deal(left, "a_lo", "a_hi").join(deal(right, "b_lo", "b_hi"), "__block").where(meet)
    return both.where(F.call_function("div", F.greatest("a_lo", "b_lo"), F.lit(size)) == F.col("__block")).drop("__block").select("*", *ends)


def process_groups(first: DataFrame, procs: DataFrame, pairs: int = 0) -> DataFrame:
    """(file_id, proc, sfc_lo, sfc_hi): which process touches which part of which file; pairs: N * M, which chooses the join."""
    a = first.select("file_id", F.col("sfc_lo").alias("a_lo"), F.col("sfc_hi").alias("a_hi"))
    b = procs.select("proc", F.col("sfc_lo").alias("b_lo"), F.col("sfc_hi").alias("b_hi"))
    return overlaps(a, b, pairs).select("file_id", "proc", F.col("lo").alias("sfc_lo"), F.col("hi").alias("sfc_hi"))


def files_of(groups: DataFrame, proc: int) -> DataFrame:
    return groups.where(F.col("proc") == proc).select("file_id", "sfc_lo", "sfc_hi")


def handoffs(groups: DataFrame) -> DataFrame:
    """One row: (total, chain, fan): hand-offs in all groups, the longest group, the most files of one process."""
    by_file = groups.groupBy("file_id").count().agg(F.sum(F.col("count") - 1).alias("total"), F.max("count").alias("chain"))
    by_proc = groups.groupBy("proc").count().agg(F.max("count").alias("fan"))
    return by_file.crossJoin(by_proc)


def in_ranges(rows: DataFrame, ranges: DataFrame, count: int | None = None) -> DataFrame:
    """``rows`` (sfc, ..) with the columns of the one of ``ranges`` (sfc_lo, sfc_hi, ..) that holds sfc, without its ends; rows in none are dropped.

    Up to BROADCAST_RANGES ranges are broadcast.  Beyond that both sides are dealt to blocks of the sfc axis, about one a range, and joined on the block.  count is the number of
    ranges, if known; it is counted otherwise.
    """
    inside = (F.col("sfc") >= F.col("sfc_lo")) & (F.col("sfc") < F.col("sfc_hi"))
    count = ranges.count() if count is None else count
    if count <= BROADCAST_RANGES:
        return rows.join(F.broadcast(ranges), inside).drop("sfc_lo", "sfc_hi")
    size = max(1, (ranges.agg(F.max("sfc_hi")).first()[0] or 0) // count)
    blocks = F.explode(F.sequence(F.call_function("div", F.col("sfc_lo"), F.lit(size).cast("long")), F.call_function("div", F.col("sfc_hi") - 1, F.lit(size).cast("long"))))
    dealt = ranges.where("sfc_lo < sfc_hi").withColumn("__block", blocks)
    return rows.withColumn("__block", F.call_function("div", F.col("sfc"), F.lit(size).cast("long"))).join(dealt, "__block").where(inside).drop("__block", "sfc_lo", "sfc_hi")


def placed_trees(trees: DataFrame, groups: DataFrame, count: int | None = None) -> DataFrame:
    """``trees`` with file_id and proc."""
    return in_ranges(trees, groups, count)


def second_level(trees: DataFrame, groups: DataFrame, mode: str = "scan", count: int | None = None) -> DataFrame:
    """(file_id, proc, sfc, offset, bytes): each tree's place in its file.

    "pipeline": one running sum a file, as when each process passes the next free offset on.  "scan": sums of (file, process), their prefix, and running sums within: the
    same offsets without a chain; the longest running sum is one process's part of a file.  count: rows of groups, N + M - 1 at most for contiguous ranges.
    """
    placed = placed_trees(trees.select("sfc", "bytes"), groups, count)
    if mode == "pipeline":
        before = F.sum("bytes").over(W.partitionBy("file_id").orderBy("sfc").rowsBetween(W.unboundedPreceding, -1))
        return placed.select("file_id", "proc", "sfc", F.coalesce(before, F.lit(0)).cast("long").alias("offset"), "bytes")
    if mode != "scan":
        raise ValueError(f"no mode {mode!r}")
    sums = placed.groupBy("file_id", "proc").agg(F.sum("bytes").alias("own"))
    base = F.coalesce(F.sum("own").over(W.partitionBy("file_id").orderBy("proc").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    sums = sums.select("file_id", "proc", base.alias("base"))
    local = F.coalesce(F.sum("bytes").over(W.partitionBy("file_id", "proc").orderBy("sfc").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    # Both sides are dealt by (file, process) already.
    out = placed.withColumn("local", local).join(sums, ["file_id", "proc"])
    return out.select("file_id", "proc", "sfc", (F.col("base") + F.col("local")).cast("long").alias("offset"), "bytes")


def header_bytes(entries: Column) -> Column:
    """Bytes that a file's second-level table takes in front of its trees: 16 and 16 an entry."""
    return entries * 16 + 16


def restart_plan(second: DataFrame, first: DataFrame, procs: DataFrame, pairs: int = 0) -> DataFrame:
    """(proc, file_id, sfc_lo, sfc_hi, offset, bytes, entries): the segment of each file that each of the new processes reads."""
    g = process_groups(first, procs, pairs).select("proc", "sfc_lo", "sfc_hi", F.col("sfc_lo").alias("lo"), F.col("sfc_hi").alias("hi"))
    # A file's ranges do not overlap those of others, so sfc alone finds the segment.
    both = in_ranges(second.select("file_id", "sfc", "offset", "bytes"), g)
    return both.groupBy("proc", "file_id", F.col("lo").alias("sfc_lo"), F.col("hi").alias("sfc_hi")).agg(F.min("offset").alias("offset"), F.sum("bytes").alias("bytes"), F.count("*").alias("entries"))


def cache_footprint(plan: DataFrame, entry_bytes: int = 16) -> DataFrame:
    """(proc, entries, bytes): the index segments that a process keeps in memory."""
    return plan.groupBy("proc").agg(F.sum("entries").alias("entries"), (F.sum("entries") * entry_bytes).alias("bytes"))


def snapshot_groups(spark: SparkSession, trees: int, procs: int, files: int, strategy: str = "object") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(procs, first level, groups) of an equal partition."""
    p = partition_equal(spark, trees, procs)
    first = first_level(p, trees, files, procs, strategy)
    return p, first, process_groups(first, p, procs * files)
