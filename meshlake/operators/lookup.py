"""Look-up and local extraction over the two-level index: single trees, lists, intervals, boxes, levels, merged extents."""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.sfc import tables


def find_file_local(starts: list[int], counts: list[int], sfc: int) -> int | None:
    """Driver-side binary search: the last non-empty file that starts at or before sfc; None outside [0, T)."""
    if not starts or sfc < 0 or sfc >= starts[-1] + counts[-1]:
        return None
    f = bisect_right(starts, sfc) - 1
    while f >= 0 and not counts[f]:
        f -= 1
    return f if f >= 0 else None


def find_file(keys: DataFrame, first: DataFrame) -> DataFrame:
    """``keys`` (sfc) with file_id: interval join against the broadcast first level (M rows); keys outside the index give no row."""
    f = first.where("sfc_lo < sfc_hi").select("file_id", "sfc_lo", "sfc_hi")
    return keys.join(F.broadcast(f), (F.col("sfc") >= F.col("sfc_lo")) & (F.col("sfc") < F.col("sfc_hi"))).drop("sfc_lo", "sfc_hi")


def find_file_merged(keys: DataFrame, first: DataFrame) -> DataFrame:
    """The same for a first level that is too large to broadcast: keys and starts are dealt to blocks of the sfc axis, about one a file; in a block the last start before a key is
    carried along, and what a block begins with comes from the blocks before it."""
    f = first.where("sfc_lo < sfc_hi").select(F.col("sfc_lo").alias("sfc"), F.struct("file_id", "sfc_hi").alias("f"))
    ends = f.agg(F.max("f.sfc_hi").alias("end"), F.count("*").alias("files")).first()  # one row
    step = max(1, (ends["end"] or 1) // max(1, ends["files"]))
    size = F.lit(step).cast("long")
    block = F.call_function("div", F.col("sfc"), size)
    starts = f.withColumn("block", block)
    last = starts.groupBy("block").agg(F.max_by("f", "sfc").alias("end"))
    every = keys.sparkSession.range((ends["end"] or 1) // step + 1).select(F.col("id").alias("block"))
    carry = every.join(last, "block", "left").select("block", F.last("end", True).over(W.orderBy("block").rowsBetween(W.unboundedPreceding, -1)).alias("carry"))
    both = keys.where("sfc >= 0").select("sfc", F.lit(None).cast("struct<file_id:int,sfc_hi:bigint>").alias("f"), F.lit(1).alias("side")).withColumn("block", block).unionByName(starts.withColumn("side", F.lit(0)))
    own = F.last("f", True).over(W.partitionBy("block").orderBy("sfc", "side").rowsBetween(W.unboundedPreceding, 0))
    met = both.withColumn("own", own).where("side = 1").join(carry, "block").withColumn("hit", F.coalesce("own", "carry"))
    return met.where(F.col("sfc") < F.col("hit.sfc_hi")).select("sfc", F.col("hit.file_id").alias("file_id"))


def get_tree(cells: DataFrame, first: DataFrame, sfc: int) -> DataFrame:
    """All cells of one tree.  ``cells`` has file_id and sfc: the file is a partition filter, the sfc is pushed to the scan."""
    rows = first.select("file_id", "sfc_lo", "sfc_hi").orderBy("file_id").collect()  # M rows: the first level is held by every reader
    f = find_file_local([r.sfc_lo for r in rows], [r.sfc_hi - r.sfc_lo for r in rows], sfc)
    file_id = rows[f].file_id if f is not None else -1
    return cells.where((F.col("file_id") == file_id) & (F.col("sfc") == sfc))


def get_trees(cells: DataFrame, first: DataFrame, keys: DataFrame) -> DataFrame:
    """Cells of a list of trees: keys learn their file, then a semi-join on (file, sfc), which prunes files at run time."""
    wanted = find_file(keys.select("sfc").distinct(), first)
    return cells.join(wanted, ["file_id", "sfc"], "left_semi")


def get_range(cells: DataFrame, first: DataFrame, lo: int, hi: int) -> DataFrame:
    """Cells of trees with lo <= sfc < hi."""
    files = [r.file_id for r in first.where((F.col("sfc_lo") < hi) & (F.col("sfc_hi") > lo) & (F.col("sfc_lo") < F.col("sfc_hi"))).select("file_id").collect()]
    return cells.where(F.col("file_id").isin(files) & (F.col("sfc") >= lo) & (F.col("sfc") < hi))


def box_cover(box: tuple[int, int, int, int, int, int], bits: int, max_ranges: int | None = None) -> list[tuple[int, int]]:
    """Intervals of the Hilbert curve that cover the root cells x0 <= x < x1, ...: exact, or closed over the smallest gaps down to ``max_ranges``."""
    x0, y0, z0, x1, y1, z1 = box
    back = tables()[1]
    out: list[list[int]] = []

    def descend(prefix: int, state: int, x: int, y: int, z: int, level: int) -> None:
        side = 1 << (bits - level)
        low, high = (x * side, y * side, z * side), ((x + 1) * side, (y + 1) * side, (z + 1) * side)
        if any(h <= b or low_ >= e for low_, h, b, e in zip(low, high, (x0, y0, z0), (x1, y1, z1), strict=True)):
            return
        if all(low_ >= b and h <= e for low_, h, b, e in zip(low, high, (x0, y0, z0), (x1, y1, z1), strict=True)):
            width = 1 << (3 * (bits - level))
            if out and out[-1][1] == prefix * width:
                out[-1][1] = (prefix + 1) * width
            else:
                out.append([prefix * width, (prefix + 1) * width])
            return
        for digit in range(8):
            entry = back[8 * state + digit]
            o = entry >> 4
            descend(prefix * 8 + digit, entry & 15, 2 * x + (o & 1), 2 * y + (o >> 1 & 1), 2 * z + (o >> 2), level + 1)

    descend(0, 0, 0, 0, 0, 0)
    if max_ranges and len(out) > max_ranges:
        gaps = sorted(range(1, len(out)), key=lambda i: (out[i][0] - out[i - 1][1], i))[: len(out) - max_ranges]
        closed = set(gaps)
        merged = [out[0]]
        for i in range(1, len(out)):
            if i in closed:
                merged[-1][1] = out[i][1]
            else:
                merged.append(out[i])
        out = merged
    return [(a, b) for a, b in out]


def in_box(box: tuple[int, int, int, int, int, int]) -> Column:
    """Cells (any level) whose root lies in the box."""
    return F.expr(" and ".join(f"shiftright(i{a}, level) >= {box[k]} and shiftright(i{a}, level) < {box[k + 3]}" for k, a in enumerate("xyz")))


def get_box(cells: DataFrame, first: DataFrame, box: tuple[int, int, int, int, int, int], bits: int, max_ranges: int = 4096, max_level: int | None = None, variables: list[str] | None = None) -> DataFrame:
    """Cells of the trees in a box of root cells, down to ``max_level``, with chosen variables.

    ``cells`` is a stored snapshot, in which file_id is a partition and sfc a column that files are sorted by, so both prune the scan.  The box becomes curve intervals; up to 32 of them are
    literal predicates that reach the scan, more are a broadcast interval join (at most max_ranges rows).  What a coarse cover lets through is dropped by the exact test on coordinates.
    """
    spark = cells.sparkSession
    ranges = box_cover(box, bits, max_ranges)
    if not ranges:
        return cells.limit(0)
    los, his = [a for a, _ in ranges], [b for _, b in ranges]
    # M rows: the first level is held by every reader.  The first interval that ends behind a file's start tells whether the file is met.
    held = first.where("sfc_lo < sfc_hi").select("file_id", "sfc_lo", "sfc_hi").collect()
    files = [r.file_id for r in held if (k := bisect_right(his, r.sfc_lo)) < len(los) and los[k] < r.sfc_hi]
    rows = cells.where(F.col("file_id").isin(files) & F.col("sfc").between(ranges[0][0], ranges[-1][1] - 1))
    if max_level is not None:
        rows = rows.where(F.col("level") <= max_level)
    if variables is not None:
        rows = rows.select("file_id", "sfc", "level", "path", "ix", "iy", "iz", "refined", *variables)
    if len(ranges) <= 32:
        rows = rows.where(" or ".join(f"sfc between {a} and {b - 1}" for a, b in ranges))
    else:
        r = F.broadcast(spark.createDataFrame(ranges, "lo long, hi long"))
        rows = rows.join(r, (F.col("sfc") >= F.col("lo")) & (F.col("sfc") < F.col("hi")), "left_semi")
    return rows.where(in_box(box))


def merge_extents(rows: DataFrame, max_gap: int = 0) -> DataFrame:
    """(file_id, offset, bytes, trees, gap_bytes): reads of trees (file_id, offset, bytes) merged where they touch or are at most ``max_gap`` bytes apart."""
    by = W.partitionBy("file_id").orderBy("offset")
    r = rows.withColumn("end", F.col("offset") + F.col("bytes")).withColumn("new", F.coalesce((F.col("offset") - F.lag("end").over(by) > max_gap).cast("int"), F.lit(1)))
    r = r.withColumn("run", F.sum("new").over(by.rowsBetween(W.unboundedPreceding, 0)))
    out = r.groupBy("file_id", "run").agg(F.min("offset").alias("offset"), (F.max("end") - F.min("offset")).alias("bytes"), F.count("*").alias("trees"), F.sum("bytes").alias("own"))
    return out.select("file_id", "offset", "bytes", "trees", (F.col("bytes") - F.col("own")).alias("gap_bytes"))
