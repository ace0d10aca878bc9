"""Base cubes from facts, and their dense grids."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import CubeSpec


def place(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """df with its coordinate columns c1..cd held to the axes' rules for nulls and places outside."""
    for c, a in zip(spec.coords, spec.axes, strict=True):
        col = F.col(c)
        out = (col < 0) | (col >= a.n)
        if a.outside == "clamp":
            df = df.withColumn(c, F.when(col.isNotNull(), F.greatest(F.lit(0), F.least(col, F.lit(a.n - 1)))).cast("int"))
        elif a.outside == "drop":
            df = df.where(~out | col.isNull())
        else:
            df = df.withColumn(c, F.when(out, F.raise_error(F.concat(F.lit(f"axis {a.name}: no place "), col.cast("string")))).otherwise(col).cast("int"))
        if a.nulls == "drop":
            df = df.where(F.col(c).isNotNull())
        elif a.nulls == "slot":
            df = df.withColumn(c, F.coalesce(F.col(c), F.lit(a.n)).cast("int"))
        else:
            df = df.withColumn(c, F.coalesce(F.col(c), F.raise_error(F.lit(f"axis {a.name}: null"))).cast("int"))
    return df


def places(df: DataFrame, spec: CubeSpec, counted: str | None = None) -> DataFrame:
    """(axis, c, facts): how many facts lie at each place of each axis that has some; rows are facts, or count `counted` facts each. One scan; its shuffle moves no more rows than the axes have cells."""
    each = F.array(*[F.struct(F.lit(a.name).alias("axis"), F.col(c).alias("c")) for c, a in zip(spec.coords, spec.axes, strict=True)])
    weight = F.lit(1) if counted is None else F.col(counted)
    slim = place(df.select(*spec.coords, weight.cast("bigint").alias("_n")), spec)
    return slim.select(F.explode(each).alias("_at"), "_n").groupBy("_at.axis", "_at.c").agg(F.sum("_n").alias("facts"))


def base_cube(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """(addr, c1..cd, values) of the cells that have facts: one scan, aggregated partially before its only shuffle."""
    wanted = list(dict.fromkeys(m.source for m in spec.measures if m.source))
    slim = place(df.select(*spec.coords, *wanted), spec)
    cells = slim.groupBy(*spec.coords).agg(*[a for m in spec.measures for a in m.aggregates()])
    return cells.select(spec.addr().alias("addr"), *spec.coords, *spec.values)


def grid(spark, spec: CubeSpec) -> DataFrame:
    """(addr, c1..cd) of all cells: one range, decoded."""
    return spark.range(spec.size).select(F.col("id").alias("addr"), *spec.decode(F.col("id")))


def densify(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """All cells; those without facts hold the identity."""
    side = base.select(F.col("addr").alias("_addr"), *spec.values)
    zero = [F.coalesce(v, F.lit(0).cast(base.schema[v].dataType)).alias(v) for v in spec.values]
    cells = grid(base.sparkSession, spec)
    return cells.join(side, cells["addr"] == side["_addr"], "left").select("addr", *spec.coords, *zero)
