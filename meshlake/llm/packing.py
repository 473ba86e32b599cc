"""Best-fit packing with large-item matching, planned on the histogram of lengths.

Lengths are whole numbers up to the capacity, so the number of pieces of each length says all that packing needs.  The plan is made from
that histogram (at most ``capacity`` counts, however many documents there are):
1. pieces above a third of the capacity are large: at most two fit a bin, and from the longest down each is matched with the longest large piece that
   fits beside it;
2. smaller pieces, from the longest down, go to the bins with the smallest gap that holds them, as many as fit; only then are new bins opened.
Equal bins are planned together as one run of bins, so the plan has some thousand steps; a step says "pieces r0.. of this length go k to a bin
from bin b0 at this offset".  Pieces learn their rank within their length by prefix sums over buckets, and look their step up.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .text import written

BUCKET_PIECES, LEAST_BUCKETS = 65_536, 16


def plan_bins(counts: np.ndarray, capacity: int) -> np.ndarray:
    """Steps (length, first rank, pieces, first bin, pieces a bin, offset), from counts[length] for lengths 0 to capacity."""
    left = [int(c) for c in counts]
    used = [0] * (capacity + 1)
    steps: list[tuple[int, ...]] = []
    runs: dict[int, list[tuple[int, int]]] = {}  # gap -> runs of bins (first, number)
    gaps: list[int] = []
    bins = 0

    def put(length: int, n: int, first: int, each: int, offset: int) -> None:
        if n:
            steps.append((length, used[length], n, first, each, offset))
            used[length] += n
            left[length] -= n

    def leave(gap: int, first: int, n: int) -> None:
        if n and gap:
            if gap not in runs:
                runs[gap] = []
                insort(gaps, gap)
            runs[gap].append((first, n))

    least = capacity // 3 + 1
    large = [x for x in range(least, capacity + 1) if left[x]]
    while large:
        a = large[-1]
        if not left[a]:
            large.pop()
            continue
        i = len(large) - 1
        b = 0
        while i >= 0:
            i = bisect_left(large, min(capacity - a, large[i]) + 1, 0, i + 1) - 1
            if i < 0:
                break
            if left[large[i]] > (large[i] == a):
                b = large[i]
                break
            i -= 1
        n = left[a] if not b else left[a] // 2 if a == b else min(left[a], left[b])
        put(a, n, bins, 1, 0)
        if b:
            put(b, n, bins, 1, a)
        leave(capacity - a - b, bins, n)
        bins += n
    for length in range(least - 1, 0, -1):
        while left[length]:
            i = bisect_left(gaps, length)
            if i == len(gaps):
                gap, first, n = capacity, bins, -(-left[length] // (capacity // length))
                bins += n
            else:
                gap = gaps[i]
                first, n = runs[gap].pop()
                if not runs[gap]:
                    del runs[gap], gaps[i]
            each = gap // length
            filled = min(n, left[length] // each)
            put(length, filled * each, first, each, capacity - gap)
            leave(gap - each * length, first, filled)
            rest = min(left[length], each) if filled < n else 0
            put(length, rest, first + filled, max(1, rest), capacity - gap)
            leave(gap - rest * length, first + filled, 1 if rest else 0)
            leave(gap, first + filled + bool(rest), n - filled - bool(rest))
    return np.array(steps, np.int64).reshape(-1, 6)


def best_fit_pack(pieces: DataFrame, capacity: int, bucket_pieces: int = BUCKET_PIECES, least_buckets: int = LEAST_BUCKETS) -> DataFrame:
    """``pieces`` (doc_id, piece, length, more columns) with sequence_id and offset: their place in bins of ``capacity``, gapless from 0.

    Lengths must be 1 to capacity.  Pieces of equal length are interchangeable; they are ranked by bucket, id, piece and the other columns, so
    reruns agree, up to rows equal in all columns.  Null ids are ranked first.  An empty table gives an empty result.
    """
    names = pieces.columns
    pieces = written(pieces, "pieces")
    histogram = pieces.groupBy("length").count().toArrow().to_pydict()  # at most ``capacity`` rows
    counts = np.zeros(capacity + 1, np.int64)
    counts[histogram["length"]] = histogram["count"]
    steps = plan_bins(counts, capacity)
    steps = steps[np.lexsort((steps[:, 1], steps[:, 0]))]
    keys = (steps[:, 0] << 44) | steps[:, 1]

    buckets = max(least_buckets, -(-int(counts.sum()) // bucket_pieces))
    rows = pieces.withColumn("__bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)).cast("int"))
    sums = rows.groupBy("length", "__bucket").count()
    before = F.sum("count").over(W.partitionBy("length").orderBy("__bucket").rowsBetween(W.unboundedPreceding, -1))
    sums = sums.select("length", "__bucket", F.coalesce(before, F.lit(0)).alias("__before"))
    within = W.partitionBy("length", "__bucket").orderBy(*[c for c in names if c != "length"])
    ranked = rows.withColumn("__rank", F.row_number().over(within).cast("long") - 1).join(sums, ["length", "__bucket"])
    ranked = ranked.select(*names, (F.col("__rank") + F.col("__before")).alias("__rank"))
    at = names.index("length")

    def batches(it):
        for batch in it:
            length, rank = batch.column(at).to_numpy(zero_copy_only=False), batch.column(len(names)).to_numpy(zero_copy_only=False)
            i = np.searchsorted(keys, (length << 44) | rank, side="right") - 1
            _, first, _, first_bin, each, offset = steps[i].T
            own = rank - first
            columns = [*batch.columns[:-1], pa.array(first_bin + own // each), pa.array(offset + own % each * length)]
            yield pa.RecordBatch.from_arrays(columns, [*batch.schema.names[:-1], "sequence_id", "offset"])

    schema = T.StructType(list(pieces.schema)).add("sequence_id", "long").add("offset", "long")
    return ranked.mapInArrow(batches, schema)
