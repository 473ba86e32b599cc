"""Self-describing contiguous trees: node numbers, headers, sizes, the nested form, bytes and back, and the request trace that writing implies.

A tree is root variables, depth, nodes per level, then level by level its nodes: the variables of eight siblings and their eight refinement tags.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Widths:
    """Bytes of a variable, a counter and a tag."""

    var: int = 8
    counter: int = 4
    tag: int = 1


WIDTHS = Widths()


def nodes(cells: DataFrame) -> DataFrame:
    """(sfc, level, node_no, path): one row a node; the node on level l + 1 holds the children of a refined cell of level l.

    Within (tree, level) nodes follow the paths of their parents, which is the order in which the tags one level up are scanned.
    """
    by = W.partitionBy("sfc", "level").orderBy("path")
    return cells.where("refined = 1").select("sfc", (F.col("level") + 1).alias("level"), "path").withColumn("node_no", (F.row_number().over(by) - 1).cast("int"))


def number_nodes(cells: DataFrame) -> DataFrame:
    """``cells`` with node_no: the node that a cell is part of (null for roots)."""
    n = nodes(cells).withColumnRenamed("path", "up")
    below = cells.withColumn("up", F.when(F.col("level") > 0, F.shiftright("path", 3)))
    return below.join(n, ["sfc", "level", "up"], "left").drop("up")


def tree_headers(cells: DataFrame) -> DataFrame:
    """(sfc, depth, level_nodes, nodes): an unrefined root has depth 0 and no levels."""
    per = cells.where("level = 0").select("sfc", F.lit(0).alias("level"), F.lit(0).cast("long").alias("count")).unionByName(cells.where("refined = 1").groupBy("sfc", (F.col("level") + 1).alias("level")).count())
    listed = F.sort_array(F.collect_list(F.when(F.col("level") > 0, F.struct("level", "count"))))
    return per.groupBy("sfc").agg(F.max("level").alias("depth"), F.transform(listed, lambda x: x["count"].cast("int")).alias("level_nodes"), F.sum("count").alias("nodes"))


def tree_bytes(depth: Column, nodes_: Column, k: int, w: Widths = WIDTHS) -> Column:
    return (F.lit(k * w.var + w.counter) + depth * w.counter + nodes_ * (8 * k * w.var + 8 * w.tag)).cast("long")


def sized_trees(cells: DataFrame, k: int = 4, w: Widths = WIDTHS) -> DataFrame:
    """Headers with bytes: one aggregate over cells, no window."""
    h = cells.groupBy("sfc").agg(F.max(F.when(F.col("refined") == 1, F.col("level") + 1).otherwise(0)).alias("depth"), F.sum("refined").alias("nodes"))
    return h.withColumn("bytes", tree_bytes(F.col("depth"), F.col("nodes"), k, w))


def nest(cells: DataFrame, variables: list[str]) -> DataFrame:
    """(sfc, root_vars, depth, level_nodes, levels): levels[l][node] = struct(vars of 8 children, tags of 8 children)."""
    numbered = number_nodes(cells).withColumn("vars", F.array(*[F.col(v).cast("double") for v in variables]))
    by_node = numbered.where("level > 0").groupBy("sfc", "level", "node_no").agg(F.sort_array(F.collect_list(F.struct("child", "vars", "refined"))).alias("x"))
    node = F.struct(F.flatten("x.vars").alias("vars"), F.transform("x.refined", lambda r: r.cast("tinyint")).alias("tags"))
    levels = by_node.select("sfc", "level", "node_no", node.alias("node")).groupBy("sfc", "level").agg(F.sort_array(F.collect_list(F.struct("node_no", "node"))).alias("x"))
    trees = levels.select("sfc", "level", F.col("x.node").alias("nodes")).groupBy("sfc").agg(F.sort_array(F.collect_list(F.struct("level", "nodes"))).alias("x")).select("sfc", F.col("x.nodes").alias("levels"))
    empty = F.array().cast("array<array<struct<vars:array<double>,tags:array<tinyint>>>>")
    roots = cells.where("level = 0").select("sfc", F.array(*[F.col(v).cast("double") for v in variables]).alias("root_vars"))
    out = roots.join(trees, "sfc", "left").withColumn("levels", F.coalesce("levels", empty))
    return out.select("sfc", "root_vars", F.size("levels").alias("depth"), F.transform("levels", lambda x: F.size(x)).alias("level_nodes"), "levels")


def project(cells: DataFrame, variables: list[str]) -> DataFrame:
    """Chosen variables only: the scan reads no others."""
    return cells.select("sfc", "level", "path", "ix", "iy", "iz", "child", "refined", *variables)


def pack_tree(root_vars, levels) -> bytes:
    """The bytes of one tree, little-endian: float64 variables, int32 counters, int8 tags."""
    parts = [np.asarray(root_vars, "<f8").tobytes(), np.array([len(levels), *map(len, levels)], "<i4").tobytes()]
    for level in levels:
        for node in level:
            parts += [np.asarray(node["vars"], "<f8").tobytes(), np.asarray(node["tags"], "<i1").tobytes()]
    return b"".join(parts)


def unpack_tree(data: bytes, k: int) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray]]]:
    """(root variables, per level (nodes x 8 x k variables, nodes x 8 tags)).  Raises on bytes left over or missing."""
    root, depth = np.frombuffer(data, "<f8", k), int(np.frombuffer(data, "<i4", 1, 8 * k)[0])
    counts = np.frombuffer(data, "<i4", depth, 8 * k + 4)
    record = np.dtype([("vars", "<f8", (8, k)), ("tags", "<i1", 8)])
    at, levels = 8 * k + 4 + 4 * depth, []
    for n in counts.tolist():
        rows = np.frombuffer(data, record, n, at)
        levels.append((rows["vars"], rows["tags"]))
        at += n * record.itemsize
    if at != len(data):
        raise ValueError(f"a tree of {at} bytes in {len(data)} bytes")
    return root, levels


def pack(nested: DataFrame) -> DataFrame:
    """(sfc, data): nested trees as bytes."""

    def batches(it):
        for batch in it:
            data = [pack_tree(r, x) for r, x in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(data, pa.binary())], ["sfc", "data"])

    return nested.select("sfc", "root_vars", "levels").mapInArrow(batches, "sfc long, data binary")


def unfold(data: bytes, k: int) -> list[tuple[int, int, int, int, int, int, np.ndarray]]:
    """Cells of one tree from its bytes alone: (level, path, x, y, z relative to the root, tag, variables).  Parents come from the tags, as no links are stored."""
    root, levels = unpack_tree(data, k)
    out, above = [(0, 0, 0, 0, 0, int(bool(levels)), root)], [(0, 0, 0, 0)] * bool(levels)
    for depth, (values, tags) in enumerate(levels, 1):
        if len(above) != len(values):
            raise ValueError("the number of nodes is not the number of tags set one level up")
        below = []
        for (path, x, y, z), v, t in zip(above, values, tags, strict=True):
            for o in range(8):
                cell = (path * 8 + o, 2 * x + (o & 1), 2 * y + (o >> 1 & 1), 2 * z + (o >> 2))
                out.append((depth, *cell, int(t[o]), v[o]))
                if t[o]:
                    below.append(cell)
        above = below
    if above:
        raise ValueError("a tag is set on the last level")
    return out


def unpack(packed: DataFrame, k: int) -> DataFrame:
    """(sfc, level, path, dx, dy, dz, refined, vars): the cells of packed trees."""

    def batches(it):
        for batch in it:
            for sfc, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                level, path, x, y, z, tag, v = zip(*unfold(data, k), strict=True)
                n = len(level)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([sfc] * n, pa.int64()), pa.array(level, pa.int32()), pa.array(path, pa.int64()), *(pa.array(c, pa.int32()) for c in (x, y, z, tag)), pa.array([list(map(float, r)) for r in v], pa.list_(pa.float64()))],
                    ["sfc", "level", "path", "dx", "dy", "dz", "refined", "vars"],
                )

    return packed.select("sfc", "data").mapInArrow(batches, "sfc long, level int, path long, dx int, dy int, dz int, refined int, vars array<double>")


def validate(cells: DataFrame) -> DataFrame:
    """Violations (kind, sfc, level): children that lack a refined parent or siblings, tags set on the deepest level, more than one node on level 1."""
    n = cells.groupBy("sfc", "level").agg(F.count("*").alias("cells"), F.sum("refined").alias("tags"))
    up = n.select("sfc", (F.col("level") + 1).alias("level"), F.col("tags").alias("above"))
    both = n.join(up, ["sfc", "level"], "full").na.fill(0)
    wrong = both.where("level > 0 and cells <> 8 * above").select(F.lit("node count").alias("kind"), "sfc", "level")
    roots = n.where("level = 0 and cells <> 1").select(F.lit("root count"), "sfc", "level")
    orphans = cells.where("level > 0").select("sfc", "level", F.shiftright("path", 3).alias("up")).join(cells.where("refined = 1").select("sfc", (F.col("level") + 1).alias("level"), F.col("path").alias("up")), ["sfc", "level", "up"], "left_anti").select(F.lit("no refined parent"), "sfc", "level")
    return wrong.union(roots).union(orphans)


def request_counts(trees: DataFrame, granularity: str = "cell") -> DataFrame:
    """(sfc, requests): how many requests each tree of (sfc, depth, nodes) is written in, without the requests themselves."""
    return trees.select("sfc", ((F.col("depth") > 0).cast("long") + 2 + F.col("nodes") * (9 if granularity == "cell" else 2)).alias("requests"))


def request_trace(trees: DataFrame, placed: DataFrame, k: int = 4, granularity: str = "cell", w: Widths = WIDTHS, op: str = "write") -> DataFrame:
    """(proc, seq, op, file_id, offset, length): one request for each array a tree is written from.

    trees: (sfc, depth, nodes); placed: (sfc, proc, file_id, offset).  Root variables, depth, counts (if depth > 0), then per node either eight
    arrays of a cell's variables and one of tags ("cell"), or one array of variables and one of tags ("node").
    """
    per = 9 if granularity == "cell" else 2
    t = trees.select("sfc", "depth", "nodes").join(placed.select("sfc", "proc", "file_id", "offset"), "sfc")
    head = (F.col("depth") > 0).cast("long") + 2
    t = t.withColumn("count", head + F.col("nodes") * per).withColumn("head", head)
    each = t.withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("count") - 1)))
    j = F.col("i") - F.col("head")
    node, part = F.floor(j / per), j % per
    cell, tags = k * w.var, 8 * w.tag
    array = cell if granularity == "cell" else 8 * cell
    length = F.when(F.col("i") == 0, cell).when(F.col("i") == 1, w.counter).when(F.col("i") < F.col("head"), F.col("depth") * w.counter).when(part == per - 1, tags).otherwise(array)
    start = F.col("depth") * w.counter + cell + w.counter
    at = F.when(F.col("i") == 0, 0).when(F.col("i") == 1, cell).when(F.col("i") < F.col("head"), cell + w.counter).otherwise(start + node * (8 * cell + tags) + part * array)
    # Requests of the trees before it in the process: prefix sums over trees, not over requests.
    before = F.coalesce(F.sum("count").over(W.partitionBy("proc").orderBy("sfc").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    counts = t.select("sfc", before.alias("before"))
    return each.join(counts, "sfc").select("proc", (F.col("before") + F.col("i")).alias("seq"), F.lit(op).alias("op"), "file_id", (F.col("offset") + at).cast("long").alias("offset"), length.cast("long").alias("length"))
