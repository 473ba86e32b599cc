"""Cost rules that explain the sweeps.  Coefficients are not published: units are free, and only orderings mean something."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TARGETS = 30


def targets(files: Column, stripe: Column | int = 1, limit: int = TARGETS) -> Column:
    """Storage targets that can work at once."""
    return F.least(files * stripe, F.lit(limit)).cast("int")


def _rate(procs: Column, best: Column, served: Column) -> Column:
    """Rises in proportion up to ``best`` processes, then falls as the excess crowds the targets."""
    long = lambda c: c.cast("long")
    rise = F.call_function("div", long(served) * 1000 * procs, long(best))
    fall = F.call_function("div", long(served) * 1000 * 40 * served, long(served) * 40 + procs - best)
    return F.when(procs <= best, rise).otherwise(fall).cast("long")


def write_rate(procs: Column, files: Column, stripe: int = 1, limit: int = TARGETS) -> Column:
    """Highest about as many processes as files; the usable targets bound it, and more processes compete for them."""
    return _rate(procs, files, targets(files, stripe, limit))


def read_rate(procs: Column, files: Column, stripe: int = 1, limit: int = TARGETS, each: int = 8) -> Column:
    """The same with a later peak: ``each`` readers keep a file busy."""
    return _rate(procs, files * each, targets(files, stripe, limit))


def creation(files: Column, chain: Column, fan: Column, a: int = 1, b: int = 1, c: int = 1) -> Column:
    """Files to make, the longest hand-off chain, the most files of one process."""
    return (files * a + chain * b + fan * c).cast("long")


def placement(kind: str, file_id: Column, offset: Column, stripes: int, unit: int, limit: int = TARGETS) -> Column:
    """The target of a byte of a file."""
    if kind == "vertical":
        return F.pmod(file_id, F.lit(limit)).cast("int")
    return F.pmod(file_id + F.call_function("div", offset, F.lit(unit).cast("long")) % stripes, F.lit(limit)).cast("int")


def buffer_rate(buffer: Column, files: Column, kind: Column, stripes: int = 16, unit: int = 4096, limit: int = 16, best: int = 4 << 20, memory: int = 1 << 30) -> Column:
    """Rises with the buffer up to some megabytes; horizontal placement spreads a file over stripes, which helps only buffers of a unit at least; a buffer of the memory's size hurts.

    A buffer's operation costs a fixed part (as 64 KiB of transfer) and its bytes: buffer / (buffer + 64 KiB) of the rate of the targets at work, in thousandths.
    """
    wide = F.when((kind == "horizontal") & (buffer >= unit), targets(files, stripes, limit)).otherwise(targets(files, 1, limit)).cast("long")
    grown = F.least(buffer, F.lit(best)).cast("long")
    rate = F.call_function("div", wide * 1000 * grown, grown + 65536)
    return F.when(buffer >= memory, F.call_function("div", rate, F.lit(4).cast("long"))).otherwise(rate).cast("long")


def sweep(grid: DataFrame) -> DataFrame:
    """A (procs, files) grid with usable targets, the write rate and the read rate."""
    n, m = F.col("procs"), F.col("files")
    return grid.select("procs", "files", targets(m).alias("targets"), write_rate(n, m).alias("rate"), read_rate(n, m).alias("read_rate"))
