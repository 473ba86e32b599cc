"""Adaptive refinement: root grid, cell-by-cell refinement by a criterion, and the links of the threaded tree as key arithmetic."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.domain import Domain
from ..functions.sfc import hilbert_encode

KEYS = ["level", "ix", "iy", "iz"]


def _grid(spark, d: Domain) -> DataFrame:
    """All root cells, also empty ones."""
    b, m = d.bits, (1 << d.bits) - 1
    k = F.col("id").cast("long")
    return spark.range(d.roots).select(F.shiftright(k, 2 * b).cast("int").alias("ix"), F.shiftright(k, b).bitwiseAND(m).cast("int").alias("iy"), k.bitwiseAND(m).cast("int").alias("iz"))


def _totals(d: Domain) -> list[Column]:
    return [F.expr(f"{how}({v})").alias(v) for v, how in d.variables]


def root_cells(points: DataFrame, d: Domain) -> DataFrame:
    """(x, y, z, sfc, n, v1..): one row a root cell; n = 0 and zero variables where no point lies."""
    at = [F.shiftright(f"f{a}", d.max_level).alias(f"i{a}") for a in "xyz"]
    own = points.select(*at, *[v for v, _ in d.variables]).groupBy("ix", "iy", "iz").agg(F.count("*").alias("n"), *_totals(d))
    roots = _grid(points.sparkSession, d).join(own, ["ix", "iy", "iz"], "left").na.fill(0)
    return roots.select(F.col("ix").alias("x"), F.col("iy").alias("y"), F.col("iz").alias("z"), hilbert_encode(F.col("ix"), F.col("iy"), F.col("iz"), d.bits).alias("sfc"), "n", *[v for v, _ in d.variables])


def count_over(limit: int) -> Column:
    """Refine a cell that holds more than ``limit`` points."""
    return F.col("n") > limit


def sum_over(variable: str, limit: int) -> Column:
    """Refine a cell whose sum of a non-negative variable is over ``limit``."""
    return F.col(variable) > limit


def _octants() -> Column:
    return F.explode(F.sequence(F.lit(0), F.lit(7)))


def children(cells: DataFrame) -> DataFrame:
    """(level, ix, iy, iz, child): the eight children of each cell."""
    o = F.col("child")
    half = [(F.col(f"i{a}") * 2 + F.shiftright(o, k).bitwiseAND(1)).alias(f"i{a}") for k, a in enumerate("xyz")]
    return cells.select("level", "ix", "iy", "iz", _octants().alias("child")).select((F.col("level") + 1).alias("level"), *half, "child")


def parent(level: Column, ix: Column, iy: Column, iz: Column) -> list[Column]:
    """Key of a cell's parent; null for a root."""
    up = lambda c: F.when(level > 0, F.shiftright(c, 1))
    return [F.when(level > 0, level - 1).alias("level"), up(ix).alias("ix"), up(iy).alias("iy"), up(iz).alias("iz")]


def _finished(existing: DataFrame, d: Domain) -> DataFrame:
    """Adds the place in the tree: sfc of the root, path of octants, child number in its node."""
    level = F.col("level")
    root = [F.expr(f"cast(shiftright(i{a}, level) as int)") for a in "xyz"]
    path = F.lit(0).cast("long")
    for k in range(d.max_level):
        octant = sum((F.expr(f"(shiftright(i{a}, {k}) & 1) * {1 << i}") for i, a in enumerate("xyz")), F.lit(0))
        path = path + F.when(level > k, F.shiftleft(octant.cast("long"), 3 * k)).otherwise(0)
    sfc = hilbert_encode(*root, d.bits)
    return existing.withColumns({"sfc": sfc, "path": path, "child": F.when(level > 0, path.bitwiseAND(7)).cast("int")})


def refine(points: DataFrame, d: Domain, criterion: Column | None = None) -> DataFrame:
    """Cells of all levels: (sfc, level, path, ix, iy, iz, child, n, refined, v1..).  criterion: a monotone Column over n and the variables.

    Monotone means that a cell that meets it lies in a parent that meets it, as for counts and sums of non-negative variables.  Then one aggregate over (level, cell)
    decides everything: no loop over levels.  A refined cell has all eight children, also empty ones.
    """
    criterion = count_over(4) if criterion is None else criterion
    names = [v for v, _ in d.variables]
    each = points.select("fx", "fy", "fz", *names, F.explode(F.sequence(F.lit(0), F.lit(d.max_level))).alias("level"))
    keys = [F.expr(f"cast(shiftright(f{a}, {d.max_level} - level) as int)").alias(f"i{a}") for a in "xyz"]
    totals = each.select("level", *keys, *names).groupBy(*KEYS).agg(F.count("*").alias("n"), *_totals(d))
    totals = totals.withColumn("refined", (criterion & (F.col("level") < d.max_level)).cast("int"))
    below = children(totals.where("refined = 1")).select(*KEYS)
    existing = _grid(points.sparkSession, d).select(F.lit(0).alias("level"), "ix", "iy", "iz").unionByName(below)
    cells = existing.join(totals, KEYS, "left").na.fill(0)
    return _finished(cells, d).select("sfc", "level", "path", "ix", "iy", "iz", "child", "n", "refined", *names)


def refine_by(points: DataFrame, d: Domain, criterion: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Refinement by any criterion, level by level: ``criterion(cells)`` returns the keys (ix, iy, iz) of the cells of one level to refine.

    At most max_level rounds; only the points of flagged cells flow on.
    """
    names = [v for v, _ in d.variables]
    live, existing, out = points, _grid(points.sparkSession, d), None
    for level in range(d.max_level + 1):
        keys = [F.shiftright(f"f{a}", d.max_level - level).alias(f"i{a}") for a in "xyz"]
        totals = live.select(*keys, *names).groupBy("ix", "iy", "iz").agg(F.count("*").alias("n"), *_totals(d))
        cells = existing.join(totals, ["ix", "iy", "iz"], "left").na.fill(0).withColumn("level", F.lit(level))
        flagged = criterion(cells).select("ix", "iy", "iz").distinct().withColumn("refined", F.lit(1)) if level < d.max_level else None
        cells = cells.join(flagged, ["ix", "iy", "iz"], "left").na.fill(0, ["refined"]) if flagged is not None else cells.withColumn("refined", F.lit(0))
        out = cells if out is None else out.unionByName(cells)
        if flagged is None:
            break
        existing = children(cells.where("refined = 1")).select("ix", "iy", "iz")
        live = live.select("*", *keys).join(flagged.select("ix", "iy", "iz"), ["ix", "iy", "iz"], "left_semi").drop("ix", "iy", "iz")
    return _finished(out, d).select("sfc", "level", "path", "ix", "iy", "iz", "child", "n", "refined", *names)


def leaves(cells: DataFrame) -> DataFrame:
    return cells.where("refined = 0")


def neighbours(cells: DataFrame, d: Domain, level_policy: str = "same", periodic: bool = False) -> DataFrame:
    """(level, ix, iy, iz, face, nlevel, nx, ny, nz): the cell across each of six faces (0: -x, 1: +x, 2: -y, ...).

    "same": the cell of the same level, where it exists.  "leaf": for leaves, all leaves across the face: the one of the same level, or the coarser one that covers it, or
    the finer ones that touch the face.  Those are found from the finer side, where each face has one neighbour of its own or a lower level, and turned round.
    """
    own = cells.select(*KEYS, "refined")
    source = own if level_policy == "same" else own.where("refined = 0")
    side = F.expr("shiftleft(1, level)") * (1 << d.bits)
    moved = source.select(*KEYS, F.explode(F.sequence(F.lit(0), F.lit(5))).alias("face")).withColumn("step", F.col("face") % 2 * 2 - 1)
    for k, a in enumerate("xyz"):
        c = F.col(f"i{a}") + F.when(F.expr(f"face div 2 = {k}"), F.col("step")).otherwise(0)
        moved = moved.withColumn(f"n{a}", (F.pmod(c, side) if periodic else c).cast("int"))
    if not periodic:
        moved = moved.where((F.least("nx", "ny", "nz") >= 0) & (F.greatest("nx", "ny", "nz") < side))
    target = own.select(F.col("level").alias("nlevel"), F.col("ix").alias("tx"), F.col("iy").alias("ty"), F.col("iz").alias("tz"), F.col("refined").alias("split"))
    if level_policy == "same":
        on = (F.col("level") == F.col("nlevel")) & (F.col("nx") == F.col("tx")) & (F.col("ny") == F.col("ty")) & (F.col("nz") == F.col("tz"))
        return moved.join(target, on).select(*KEYS, "face", "nlevel", "nx", "ny", "nz")
    tried = moved.withColumn("try", F.explode(F.expr("sequence(0, level)")))
    for a in "xyz":
        tried = tried.withColumn(f"c{a}", F.expr(f"cast(shiftright(n{a}, level - try) as int)"))
    on = (F.col("try") == F.col("nlevel")) & (F.col("cx") == F.col("tx")) & (F.col("cy") == F.col("ty")) & (F.col("cz") == F.col("tz"))
    # Leaves cover the volume once, so of all levels exactly one leaf (or none, where the other side is finer) holds the place across.
    met = tried.join(target.where("split = 0"), on).select(*KEYS, "face", "nlevel", F.col("tx").alias("nx"), F.col("ty").alias("ny"), F.col("tz").alias("nz"))
    finer = met.where("nlevel < level").select(
        F.col("nlevel").alias("level"), F.col("nx").alias("ix"), F.col("ny").alias("iy"), F.col("nz").alias("iz"), F.col("face").bitwiseXOR(F.lit(1)).alias("face"), F.col("level").alias("nlevel"), F.col("ix").alias("nx"), F.col("iy").alias("ny"), F.col("iz").alias("nz")
    )
    return met.unionByName(finer)


def locate(points: DataFrame, cells: DataFrame, d: Domain) -> DataFrame:
    """``points`` (fx, fy, fz, ...) with level, ix, iy, iz of the leaf that holds each: leaves cover the volume once, so every point meets exactly one."""
    each = points.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(d.max_level))))
    for a in "xyz":
        each = each.withColumn(f"i{a}", F.expr(f"cast(shiftright(f{a}, {d.max_level} - level) as int)"))
    return each.join(leaves(cells).select(*KEYS), KEYS)


def level_stats(cells: DataFrame) -> DataFrame:
    return cells.groupBy("level").agg(F.count("*").alias("cells"), F.sum("refined").alias("refined"), F.sum(1 - F.col("refined")).alias("leaves"), F.sum("n").alias("points"))


def quadtree(points: DataFrame, bits: int, max_level: int, limit: int) -> DataFrame:
    """Two dimensions, four children: (level, ix, iy, n, refined) over fx, fy."""
    each = points.select("fx", "fy", F.explode(F.sequence(F.lit(0), F.lit(max_level))).alias("level"))
    keys = [F.expr(f"cast(shiftright(f{a}, {max_level} - level) as int)").alias(f"i{a}") for a in "xy"]
    totals = each.select("level", *keys).groupBy("level", "ix", "iy").agg(F.count("*").alias("n")).withColumn("refined", ((F.col("n") > limit) & (F.col("level") < max_level)).cast("int"))
    o = F.col("child")
    below = totals.where("refined = 1").select("level", "ix", "iy", F.explode(F.sequence(F.lit(0), F.lit(3))).alias("child"))
    below = below.select((F.col("level") + 1).alias("level"), (F.col("ix") * 2 + o.bitwiseAND(1)).alias("ix"), (F.col("iy") * 2 + F.shiftright(o, 1)).alias("iy"))
    k = F.col("id").cast("long")
    roots = points.sparkSession.range(1 << (2 * bits)).select(F.lit(0).alias("level"), F.shiftright(k, bits).cast("int").alias("ix"), k.bitwiseAND((1 << bits) - 1).cast("int").alias("iy"))
    return roots.unionByName(below).join(totals, ["level", "ix", "iy"], "left").na.fill(0)
