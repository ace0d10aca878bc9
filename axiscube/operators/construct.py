"""Cubes from base cubes, one axis (or tile of axes) a pass."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..functions import dyadic
from ..measures import combine, difference, running
from ..plans.build import choose_path, plan_build, sized
from .base import densify


def _less_before(df: DataFrame, spec: CubeSpec, i: int) -> DataFrame:
    """Running sums `_p_*` at each cell less those just before its run.

    A running sum goes to its own cell and, with opposite sign, to the cells whose runs start just after it; as rows are dealt by the other axes
    already, adding them up takes no shuffle, and the plan below stands once, however many axes follow.
    """
    enc, c = spec.encodings[i], spec.coords[i]
    others = [x for j, x in enumerate(spec.coords) if j != i]
    after = enc.after_expr(F.col(c))
    if after is None:
        table = enc.after_table(df.sparkSession).withColumnsRenamed({"k": "_k"})
        df = df.join(sized(table, enc.n), df[c] == F.col("_k"), "left").drop("_k")
        after = F.coalesce(F.col("after"), F.array().cast("array<int>"))
    own = F.array(F.struct(F.col(c).alias("j"), F.lit(1).alias("w")))
    rows = df.withColumn("_e", F.explode(F.concat(own, F.transform(after, lambda j: F.struct(j.alias("j"), F.lit(-1).alias("w"))))))
    made = rows.groupBy(*others, F.col("_e.j").alias(c)).agg(*[combine(f"_p_{v}", spec.group(v), F.col("_e.w")).alias(v) for v in spec.values])
    return made.select(spec.addr().alias("addr"), *spec.coords, *[F.col(v).cast(df.schema[f"_p_{v}"].dataType).alias(v) for v in spec.values])


def encode_window(df: DataFrame, spec: CubeSpec, i: int) -> DataFrame:
    """One axis by windows. Prefix, equal-block local and anchored encodings need block windows alone; others take running sums less those before each run."""
    enc, c = spec.encodings[i], spec.coords[i]
    if enc.name == "raw":
        return df
    others = [F.col(x) for j, x in enumerate(spec.coords) if j != i] or [F.lit(0)]
    rows = (Window.unboundedPreceding, Window.currentRow)
    line = Window.partitionBy(*others).orderBy(c).rowsBetween(*rows)
    block = enc.block_expr(F.col(c))
    if block is not None:
        inner = Window.partitionBy(*others, block).orderBy(c).rowsBetween(*rows)
        if enc.name == "local":
            made = {v: running(v, spec.group(v), inner) for v in spec.values}
        elif enc.name == "prefix":
            made = {v: running(v, spec.group(v), line) for v in spec.values}
        else:
            made = {}
            for v in spec.values:
                head = F.first(v).over(inner)
                rest = difference(running(v, spec.group(v), inner), head, spec.group(v))
                made[v] = F.when(F.col(c) == block, running(v, spec.group(v), line)).otherwise(rest)
        return df.select("addr", *spec.coords, *[made[v].alias(v) for v in spec.values])
    summed = df.select("addr", *spec.coords, *[running(v, spec.group(v), line).alias(f"_p_{v}") for v in spec.values])
    return _less_before(summed, spec, i)


def encode_scan(df: DataFrame, spec: CubeSpec, i: int, chunk: int = 1 << 16) -> DataFrame:
    """One long axis by chunks: totals of chunks, their running sums, then windows within chunks; no window holds a whole line."""
    enc, c = spec.encodings[i], spec.coords[i]
    if enc.name == "raw":
        return df
    others = [x for j, x in enumerate(spec.coords) if j != i]
    mine = ((F.col(c) - F.pmod(F.col(c), F.lit(chunk))) / F.lit(chunk)).cast("int")
    df = df.withColumn("_chunk", mine)
    inner = Window.partitionBy(*others, "_chunk").orderBy(c).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    local = df.select("addr", *spec.coords, "_chunk", *[running(v, spec.group(v), inner).alias(f"_w_{v}") for v in spec.values])
    # The last running sum of a chunk is its total; both uses of `local` read one shuffle.
    totals = local.where((F.pmod(F.col(c), F.lit(chunk)) == chunk - 1) | (F.col(c) == enc.n - 1))
    line = Window.partitionBy(*([F.col(x) for x in others] or [F.lit(0)])).orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(*[F.col(x).alias(f"_t_{x}") for x in [*others, "_chunk"]], *[running(f"_w_{v}", spec.group(v), line).alias(f"_t_{v}") for v in spec.values])
    cond = F.lit(True)
    for x in [*others, "_chunk"]:
        cond &= F.col(x) == F.col(f"_t_{x}")

    def plus(v: str) -> Column:
        g, b = spec.group(v), F.coalesce(F.col(f"_t_{v}"), F.lit(0).cast("bigint"))
        if g == "xor":
            return F.col(f"_w_{v}").bitwiseXOR(b)
        out = F.col(f"_w_{v}") + b
        return F.pmod(out, F.lit(int(g[4:]))).cast("bigint") if g.startswith("mod:") else out

    summed = local.join(offsets, cond, "left").select("addr", *spec.coords, *[plus(v).alias(f"_p_{v}") for v in spec.values])
    return _less_before(summed, spec, i)


def encode_tile(df: DataFrame, spec: CubeSpec, which: Sequence[int]) -> DataFrame:
    """Several axes in one pass: cells that share the other coordinates form a tile, encoded in memory along each axis.

    Cells of a tile that are not there hold the identity; a tile without any cell is left out.
    """
    which = [i for i in which if spec.encodings[i].name != "raw"]
    if not which:
        return df
    rest = [i for i in range(spec.d) if i not in which]
    shape = [spec.shape[i] for i in which]
    los = [spec.encodings[i].los() for i in which]
    columns, strides, groups, values = spec.coords, spec.strides, {v: spec.group(v) for v in spec.values}, spec.values

    def along(a: np.ndarray, lo: np.ndarray, group: str) -> np.ndarray:
        """Encode the first dimension."""
        acc = np.bitwise_xor.accumulate(a, axis=0) if group == "xor" else np.cumsum(a, axis=0)
        p = np.concatenate([np.zeros((1, *a.shape[1:]), a.dtype), acc])
        out = p[1:] ^ p[lo] if group == "xor" else p[1:] - p[lo]
        return out % int(group[4:]) if group.startswith("mod:") else out

    def work(table: pa.Table) -> pa.Table:
        at = np.ravel_multi_index([table[columns[i]].to_numpy() for i in which], shape)
        places = dict(zip(which, np.unravel_index(np.arange(int(np.prod(shape))), shape), strict=True))
        places |= {i: np.full(int(np.prod(shape)), table[columns[i]][0].as_py()) for i in rest}
        addr = sum(places[i].astype(np.int64) * strides[i] for i in range(len(columns)))
        made = [pa.array(addr, pa.int64()), *[pa.array(places[i].astype(np.int32), pa.int32()) for i in range(len(columns))]]
        for v in values:
            kind = table.schema.field(v).type
            exact = pa.types.is_decimal(kind)
            given = np.array([int(x) for x in table[v].to_pylist()], object) if exact else table[v].to_numpy()
            # Every sum on the way is one over a box of the tile, so the sum of all sizes bounds it; beyond a bigint, exact integers go on and the result raises if one does not fit.
            if not exact and groups[v] != "xor" and np.abs(given.astype(float)).sum() >= 2.0**62:
                given = np.array(given.tolist(), object)
            a = np.zeros(int(np.prod(shape)), given.dtype)
            (np.bitwise_xor if groups[v] == "xor" else np.add).at(a, at, given)
            a = a.reshape(shape)
            for k, lo in enumerate(los):
                a = np.moveaxis(along(np.moveaxis(a, k, 0), lo, groups[v]), 0, k)
            flat = a.ravel()
            made.append(pa.array([int(x) for x in flat], pa.decimal128(38, 0)).cast(kind) if exact else pa.array(flat.tolist() if flat.dtype == object else np.ascontiguousarray(flat), kind))
        return pa.table(made, names=["addr", *columns, *values])

    slim = df.select("addr", *columns, *values)
    return slim.groupBy(*[F.col(columns[i]) for i in rest]).applyInArrow(work, slim.schema)  # no others: one tile of TILE_CELLS cells at most


def _tiles(base: DataFrame, spec: CubeSpec, which: Sequence[int]) -> DataFrame:
    """base with a cell of the identity in each tile, so that none is left out: a row a tile, where a dense grid has a row a cell."""
    rest = [i for i in range(spec.d) if i not in which]
    sub = CubeSpec(tuple(spec.axes[i] for i in rest), spec.measures) if rest else None
    spark = base.sparkSession
    tiles = spark.range(sub.size).select(*[c.alias(spec.coords[i]) for i, c in zip(rest, sub.decode(F.col("id")), strict=True)]) if sub else spark.range(1)
    zero = {c: F.lit(0).cast("int") for i, c in enumerate(spec.coords) if i in which} | {v: F.lit(0).cast(base.schema[v].dataType) for v in spec.values}
    return base.unionByName(tiles.withColumns(zero).withColumn("addr", spec.addr()).select("addr", *spec.coords, *spec.values))


def encode_scatter(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """Straight from the cells that have facts: each goes to all cells that it changes. Cells that none reaches are left out; any encoding, real weights included.

    The cells that a cell changes are a closed form, or the runs whose segments are on its path, by an equi-join; matrices have a table of weights.
    """
    df, weight = base.select(*spec.coords, *spec.values), None
    for c, e in zip(spec.coords, spec.encodings, strict=True):
        if e.name == "raw":
            continue
        if not e.integral:
            table = e.touch_table(df.sparkSession).withColumnsRenamed({"k": "_k", "cells": "_cells"})
            df = df.join(sized(table, e.table_rows()), df[c] == F.col("_k")).withColumn("_e", F.explode("_cells"))
            df = df.withColumn(c, F.col("_e.l")).withColumn("_w", F.col("_e.w") if weight is None else F.col("_w") * F.col("_e.w")).drop("_k", "_cells", "_e")
            weight = "_w"
        elif (cells := e.touched_expr(F.col(c))) is not None:
            df = df.withColumn(c, F.explode(cells))
        else:
            runs = e.segments(df.sparkSession).withColumnsRenamed({"seg": "_run", "j": "_j"})
            df = df.withColumn("_seg", F.explode(dyadic.path(F.col(c), e.n))).join(sized(runs, e.table_rows()), F.col("_seg") == F.col("_run"))
            df = df.withColumn(c, F.col("_j")).drop("_seg", "_run", "_j")
    made = df.groupBy(*spec.coords).agg(*[combine(v, spec.group(v), F.col("_w") if weight else None).alias(v) for v in spec.values])
    return made.select(spec.addr().alias("addr"), *spec.coords, *spec.values)


KERNELS = {"window": encode_window, "scan": encode_scan}


def encode_axis(df: DataFrame, spec: CubeSpec, i: int, kernel: str = "window") -> DataFrame:
    """All lines along axis i of a dense cube by its encoding."""
    return encode_tile(df, spec, [i]) if kernel == "tile" else KERNELS[kernel](df, spec, i)


def build_cube(base: DataFrame, spec: CubeSpec, kernel: str = "auto", order: Sequence[int] | None = None, base_cells: int | None = None) -> DataFrame:
    """The encoded cube of a base cube. Dense, unless built by scatter, which leaves out cells that hold the identity.

    kernel: "window", "scan", "tile", "scatter", or "auto": scatter if `base_cells` says that it is cheaper, else the passes of plan_build.
    """
    if kernel == "scatter" or (kernel == "auto" and choose_path(spec, base_cells) == "scatter"):
        return encode_scatter(base, spec)
    passes = plan_build(spec, order, kernel)
    if len(passes) == 1 and passes[0].kernel == "tile":
        return encode_tile(_tiles(base.select("addr", *spec.coords, *spec.values), spec, passes[0].axes), spec, passes[0].axes)
    df = densify(base, spec)
    for p in passes:
        if p.kernel == "tile":
            df = encode_tile(df, spec, p.axes)
        else:
            for i in p.axes:
                df = KERNELS[p.kernel](df, spec, i)
    return df.select("addr", *spec.coords, *spec.values)


def decode_axis(df: DataFrame, spec: CubeSpec, i: int) -> DataFrame:
    """Source values along axis i: each is the sum of the few cells that its unit range needs."""
    enc, c = spec.encodings[i], spec.coords[i]
    if enc.name == "raw":
        return df
    table = enc.unit_table(df.sparkSession).withColumnsRenamed({"j": "_j", "l": "_l", "w": "_w"})
    joined = df.join(sized(table, enc.table_rows()), df[c] == F.col("_l"))
    keys = [x for j, x in enumerate(spec.coords) if j != i]
    made = joined.groupBy(*keys, F.col("_j").alias(c)).agg(*[combine(v, spec.group(v), F.col("_w")).alias(v) for v in spec.values])
    return made.select(spec.addr().alias("addr"), *spec.coords, *spec.values)


def decode_cube(cube: DataFrame, spec: CubeSpec) -> DataFrame:
    """The base cube, with its empty cells."""
    for i in range(spec.d):
        cube = decode_axis(cube, spec, i)
    return cube
