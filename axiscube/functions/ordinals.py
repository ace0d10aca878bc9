"""Ordinal encoders: attributes of facts as places on an axis, all Catalyst expressions or a broadcast dictionary."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def offset(c: Column, low: int = 0) -> Column:
    return (c - F.lit(low)).cast("int")


def scaled(c: Column, scale: int = 100, low: int = 0) -> Column:
    """A decimal step axis: the nearest whole number of 1/scale."""
    return (F.round(c * scale) - low).cast("int")


def cents(c: Column) -> Column:
    """Money as whole cents."""
    return F.round(c * 100).cast("bigint")


def bucket(c: Column, width: int, n: int | None = None) -> Column:
    """Equal steps; values beyond the last of n fall into it."""
    out = ((c - F.pmod(c, F.lit(width))) / F.lit(width)).cast("int")
    return out if n is None else F.least(out, F.lit(n - 1))


def part(c: Column, n: int, of: int) -> Column:
    """The place of one of `of` cells among n parts of the axis, as equal as may be."""
    return F.floor(c * F.lit(n) / F.lit(of)).cast("int")


def log_band(c: Column) -> Column:
    """The whole part of log2, of 1 and up."""
    return F.length(F.bin(F.greatest(c.cast("bigint"), F.lit(1)))).cast("int") - 1


def day(c: Column, origin: str) -> Column:
    return F.datediff(F.to_date(c), F.lit(origin).cast("date")).cast("int")


def month(c: Column, year: int, first_month: int = 1) -> Column:
    return (12 * (F.year(c) - year) + F.month(c) - first_month).cast("int")


def hour(c: Column, origin: str) -> Column:
    """Whole hours since a day's midnight."""
    return (F.datediff(F.to_date(c), F.lit(origin).cast("date")) * 24 + F.hour(c)).cast("int")


def bands(c: Column, cuts: Sequence[float]) -> Column:
    """The number of cuts at or below the value."""
    out = F.lit(0)
    for cut in cuts:
        out = out + (c >= cut).cast("int")
    return out


def dictionary(df: DataFrame, column: str, parent: str | None = None) -> DataFrame:
    """(label, ordinal) of a column's distinct values, sorted (within their parents, so that a hierarchy's nodes are ranges). A table of one axis, not of facts."""
    keys = [c for c in (parent, column) if c]
    order = Window.orderBy(*[F.col(c).asc_nulls_last() for c in keys])
    out = df.select(*keys).where(F.col(column).isNotNull()).distinct()
    return out.withColumn("ordinal", (F.row_number().over(order) - 1).cast("int")).withColumnRenamed(column, "label")


def encode_by(df: DataFrame, column: str, table: DataFrame, out: str, limit: int = 1_000_000) -> DataFrame:
    """df with the ordinal of a column's value, null where the dictionary has none; broadcast if the dictionary has `limit` labels or fewer."""
    side = table.select(F.col("label").alias(f"_{out}_label"), F.col("ordinal").alias(out))
    small = table.limit(limit + 1).count() <= limit
    return df.join(F.broadcast(side) if small else side, F.col(column) == F.col(f"_{out}_label"), "left").drop(f"_{out}_label")


def by_function(f, returns: str = "int"):
    """An encoder of the user's own Python function, where no expression fits: batches go over as Arrow."""
    return F.udf(f, returns, useArrow=True)
