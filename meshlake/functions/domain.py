"""Rows of a table as points of a volume, in whole numbers, so that any engine gives the same cells."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Domain:
    """bits: root bits b of an axis; max_level: deepest refinement level L; variables: (name, how it adds up)."""

    bits: int
    max_level: int
    variables: tuple[tuple[str, str], ...]

    @property
    def fine_bits(self) -> int:
        return self.bits + self.max_level

    @property
    def roots(self) -> int:
        return 1 << (3 * self.bits)


def fine(value: Column, low: int, width: Column | int, bits: int) -> Column:
    """Cell of a clamped value on an axis of 2^bits cells over [low, low + width)."""
    width = F.lit(width) if isinstance(width, int) else width
    v = F.greatest(F.lit(0), F.least(value.cast("long") - low, width - 1))
    return F.call_function("div", v * (1 << bits), width).cast("int")


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def lineitem_points(df: DataFrame, d: Domain) -> DataFrame:
    q = d.fine_bits
    return df.select(
        fine(cents(F.col("l_extendedprice")), 0, 10_500_000, q).alias("fx"), fine(F.datediff(F.col("l_shipdate"), F.lit("1995-01-01").cast("date")), 0, 2560, q).alias("fy"), fine(F.col("l_quantity"), 1, 50, q).alias("fz"),
        F.lit(1).cast("long").alias("v1"), F.col("l_quantity").cast("long").alias("v2"), cents(F.col("l_extendedprice")).alias("v3"), cents(F.col("l_discount")).alias("v4"),
    )


def events_points(df: DataFrame, d: Domain) -> DataFrame:
    q = d.fine_bits
    users = df.agg((F.max("user_id") + 1).alias("users"))  # one row
    seconds = F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), F.col("ts"))
    return df.crossJoin(F.broadcast(users)).select(
        fine(seconds, 0, 2_592_000, q).alias("fx"), fine(F.col("user_id"), 0, F.col("users"), q).alias("fy"), fine(cents(F.col("value")), 0, 50_000, q).alias("fz"),
        F.lit(1).cast("long").alias("v1"), cents(F.col("value")).alias("v2"), cents(F.col("value")).alias("v3"), cents(F.col("value")).alias("v4"),
    )


def orders_points(df: DataFrame, d: Domain) -> DataFrame:
    q = d.fine_bits
    top = df.agg((F.max("o_custkey") + 1).alias("custs"))
    return df.crossJoin(F.broadcast(top)).select(
        fine(F.datediff(F.col("o_orderdate"), F.lit("1995-01-01").cast("date")), 0, 2560, q).alias("fx"), fine(cents(F.col("o_totalprice")), 0, 50_000_000, q).alias("fy"), fine(F.col("o_custkey"), 0, F.col("custs"), q).alias("fz"),
        F.lit(1).cast("long").alias("v1"), cents(F.col("o_totalprice")).alias("v2"), (F.col("o_orderstatus") == "F").cast("long").alias("v3"), (F.col("o_orderstatus") == "O").cast("long").alias("v4"),
    )


def embeddings_points(df: DataFrame, d: Domain) -> DataFrame:
    """The wide case: three components place a vector, all components are variables (an array)."""
    axis = lambda i: F.greatest(F.lit(0), F.least(F.floor((F.get("embedding", F.lit(i)).cast("double") + 0.5) * (1 << d.fine_bits)), F.lit((1 << d.fine_bits) - 1))).cast("int")
    return df.select(axis(0).alias("fx"), axis(1).alias("fy"), axis(2).alias("fz"), "embedding")


SUMS = (("v1", "sum"), ("v2", "sum"), ("v3", "sum"), ("v4", "sum"))
TABLES: dict[str, tuple[Callable[[DataFrame, Domain], DataFrame], tuple[tuple[str, str], ...]]] = {
    "lineitem": (lineitem_points, SUMS),
    "events": (events_points, (("v1", "sum"), ("v2", "sum"), ("v3", "min"), ("v4", "max"))),
    "orders": (orders_points, SUMS),
}


def domain(table: str, bits: int = 3, max_level: int = 4) -> Domain:
    return Domain(bits, max_level, TABLES[table][1])


def points(spark, sf_dir: str, table: str, bits: int = 3, max_level: int = 4) -> tuple[DataFrame, Domain]:
    d = domain(table, bits, max_level)
    return TABLES[table][0](spark.read.parquet(f"{sf_dir}/{table}.parquet"), d), d
