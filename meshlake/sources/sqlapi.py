"""SQL surface: views over a columnar store, and a table function for curve intervals of a box."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..operators.lookup import box_cover
from .store import open_columnar, parameters


@udtf(returnType="lo bigint, hi bigint")
class BoxRanges:
    def eval(self, x0: int, y0: int, z0: int, x1: int, y1: int, z1: int, bits: int):
        yield from box_cover((x0, y0, z0, x1, y1, z1), bits)


def register(spark: SparkSession, path: str) -> None:
    """octree_cells, octree_index, octree_files and octree_params of the store at ``path``, and box_ranges(x0, y0, z0, x1, y1, z1, bits)."""
    cells, first, m = open_columnar(spark, path)
    cells.createOrReplaceTempView("octree_cells")
    first.createOrReplaceTempView("octree_index")
    cells.groupBy("file_id").count().createOrReplaceTempView("octree_files")
    parameters(spark, m).createOrReplaceTempView("octree_params")
    spark.udtf.register("box_ranges", BoxRanges)
