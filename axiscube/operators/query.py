"""Range queries over encoded cubes: single boxes as pushed-down filters, batches as joins."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..measures import combine
from ..plans.build import sized

Box = Sequence[tuple[int, int]]
BROADCAST_CELLS = 2_000_000  # rows of (qid, address, weight), 24 bytes each, that a batch may broadcast
LISTED = 1000  # cells whose addresses are stated in the filter, for row-group pruning


def coefficients(spec: CubeSpec, box: Box) -> list[dict]:
    """Of each axis, the cells and weights that its range needs; cells that cancel are gone. They depend on no other axis."""
    return [e.needed_for(x, y) for e, (x, y) in zip(spec.encodings, spec.box(box), strict=True)]


def query_cost(spec: CubeSpec, box: Box) -> int:
    """Distinct cells that the box reads."""
    n = 1
    for c in coefficients(spec, box):
        n *= len(c)
    return n


def cell_list(spec: CubeSpec, box: Box) -> list[tuple[int, object]]:
    """(address, weight) of every cell that the box reads."""
    out = []
    for combo in product(*[c.items() for c in coefficients(spec, box)]):
        addr, w = 0, 1
        for (cell, weight), stride in zip(combo, spec.strides, strict=True):
            addr += cell * stride
            w *= weight
        out.append((addr, w))
    return out


def _literal(w) -> Column:
    return F.lit(int(w)) if w == int(w) else F.lit(float(w))


def _weight(c: str, needed: dict) -> Column:
    """The weight of a coordinate as a chain of cases, one for each distinct weight."""
    groups: dict[object, list[int]] = {}
    for cell, w in needed.items():
        groups.setdefault(w, []).append(cell)
    if len(groups) == 1:
        return _literal(next(iter(groups)))
    out = F.lit(0)
    for w, cells in groups.items():
        out = F.when(F.col(c).isin(cells), _literal(w)).otherwise(out)
    return out


def _filtered(cube: DataFrame, spec: CubeSpec, needed: list[tuple[int, dict | tuple[int, int]]]) -> tuple[DataFrame, Column | None]:
    weight: Column | None = None
    for i, n in needed:
        c = spec.coords[i]
        if isinstance(n, tuple):
            cube = cube.where(F.col(c).between(*n))
        else:
            cube = cube.where(F.col(c).isin(list(n))) if n else cube.where(F.lit(False))
            if n and set(n.values()) != {1}:
                w = _weight(c, n)
                weight = w if weight is None else weight * w
    return cube, weight


def _needs(spec: CubeSpec, box: Box, which: Sequence[int]) -> list[tuple[int, dict | tuple[int, int]]]:
    """A raw axis is a range filter; other axes are lists of cells."""
    ranges = spec.box(box)
    return [(i, ranges[i] if spec.encodings[i].name == "raw" else spec.encodings[i].needed_for(*ranges[i])) for i in which]


def range_agg(cube: DataFrame, spec: CubeSpec, box: Box | None = None, finish: bool = True) -> DataFrame:
    """One row: the measures over a closed box of the source cube (None: all of it; an empty range gives the identity). Layers in `cube` add up."""
    needed = _needs(spec, box, range(spec.d))
    kept, weight = _filtered(cube, spec, needed)
    lists = [n for _, n in needed if isinstance(n, dict)]
    cells = 1
    for n in lists:
        cells *= len(n)
    if len(lists) == spec.d and 0 < cells <= LISTED and "addr" in cube.columns:
        kept = kept.where(F.col("addr").isin([a for a, _ in cell_list(spec, spec.box(box))]))
    got = kept.agg(*[combine(v, spec.group(v), weight).alias(v) for v in spec.values])
    return got.select(*[c for m in spec.measures for c in m.result()]) if finish else got


def prefix_agg(cube: DataFrame, spec: CubeSpec, end: Sequence[int]) -> DataFrame:
    """The box from the first cell to `end`."""
    return range_agg(cube, spec, [(0, y) for y in end])


def cell_value(cube: DataFrame, spec: CubeSpec, cell: Sequence[int]) -> DataFrame:
    """The source value of one cell."""
    return range_agg(cube, spec, [(c, c) for c in cell])


def batch_cells(queries: DataFrame, spec: CubeSpec, which: Sequence[int] | None = None) -> DataFrame:
    """(qid, addr, w): the cells that each query (qid, lo1, hi1, lo2, ...) reads, or their parts on some axes, with the other columns of queries.

    The walks of both ends are expressions or come from tables of each axis; cells on both walks cancel before axes are multiplied, so that the rows of a
    query are the cells it reads.
    """
    df = queries
    spark = queries.sparkSession
    addr, w = F.lit(0).cast("long"), F.lit(1)
    for i in range(spec.d) if which is None else which:
        e = spec.encodings[i]
        lo, hi, out = f"lo{i + 1}", f"hi{i + 1}", f"_e{i + 1}"
        if e.name == "raw":
            cells = F.when(F.col(lo) <= F.col(hi), F.transform(F.sequence(lo, hi), lambda l: F.struct(l.cast("int").alias("l"), F.lit(1).cast("bigint").alias("w"))))
        else:
            end, before = e.chain_expr(F.col(hi)), e.chain_expr(F.col(lo) - 1)
            if end is not None:
                df = df.withColumns({"_hc": end, "_lc": before})
            else:
                df = _walks(df, sized(e.chain_table(spark), e.table_rows()), lo, hi)
            less = F.transform(F.array_except("_lc", "_hc"), lambda p: F.struct(p["l"].alias("l"), (-p["w"]).alias("w")))
            cells = F.when(F.col(lo) <= F.col(hi), F.concat(F.array_except("_hc", "_lc"), less))
        df = df.withColumn(out, F.explode(cells)).drop("_hy", "_hc", "_ly", "_lc")
        addr = addr + F.col(f"{out}.l").cast("long") * F.lit(spec.strides[i])
        w = w * F.col(f"{out}.w")
    return df.select("qid", addr.alias("addr"), w.alias("w"), *([] if which is None else [c for c in queries.columns if c != "qid"]))


def _walks(df: DataFrame, table: DataFrame, lo: str, hi: str) -> DataFrame:
    """df with the walks of both ends, from the table of an axis's walks."""
    ends = table.withColumnsRenamed({"y": "_hy", "cells": "_hc"})
    starts = table.withColumnsRenamed({"y": "_ly", "cells": "_lc"})
    return df.join(ends, F.col(hi) == F.col("_hy")).join(starts, F.col(lo) - 1 == F.col("_ly"))


def range_agg_batch(cube: DataFrame, spec: CubeSpec, queries: DataFrame, finish: bool = True, costs: bool = False) -> DataFrame:
    """(qid, measures) of each query (qid, lo1, hi1, ...); with costs, also `cells`, the distinct cells read. Queries with an empty range give the identity.

    Cells are met by their address on the encoded axes; on raw axes, ranges filter them, unless all axes are raw: then cells are listed.
    """
    raw = [i for i, e in enumerate(spec.encodings) if e.name == "raw"]
    if len(raw) == spec.d:
        raw = []
    listed = [i for i in range(spec.d) if i not in raw]
    cells = batch_cells(queries, spec, listed).withColumnsRenamed({"addr": "_addr"})
    most = 1
    for i in listed:
        most *= spec.encodings[i].query_bound()
    # Rows of cells that the queries can make at most: few enough, and they go to the cube rather than the cube to them.
    small = most <= BROADCAST_CELLS and queries.limit(BROADCAST_CELLS // most + 1).count() * most <= BROADCAST_CELLS
    rest = cube["addr"]
    for i in raw:
        rest = rest - cube[spec.coords[i]].cast("long") * F.lit(spec.strides[i])
    cond = rest == F.col("_addr")
    for i in raw:
        cond &= cube[spec.coords[i]].between(F.col(f"lo{i + 1}"), F.col(f"hi{i + 1}"))
    joined = cube.join(F.broadcast(cells) if small else cells, cond)
    # A row of no weight for each query: those that read nothing answer with the identity, without a join back.
    none = queries.select("qid", F.lit(0).cast(cells.schema["w"].dataType).alias("w"), *[F.lit(0).cast(cube.schema[v].dataType).alias(v) for v in spec.values])
    every = joined.select("qid", "w", *spec.values).unionByName(none).groupBy("qid").agg(*[combine(v, spec.group(v), F.col("w")).alias(v) for v in spec.values])
    if costs:
        wide = F.lit(1).cast("long")
        for i in raw:
            wide = wide * F.greatest(F.col(f"hi{i + 1}") - F.col(f"lo{i + 1}") + 1, F.lit(0))
        read = cells.groupBy(F.col("qid").alias("_cq")).agg((F.count_distinct("_addr") * F.max(wide)).alias("cells"))
        every = every.join(read, F.col("qid") == F.col("_cq"), "left").select("qid", *spec.values, F.coalesce("cells", F.lit(0)).alias("cells"))
    if not finish:
        return every
    return every.select("qid", *[c for m in spec.measures for c in m.result()], *(["cells"] if costs else []))


def range_group(cube: DataFrame, spec: CubeSpec, keep: Sequence[int], box: Box | None = None) -> DataFrame:
    """The measures of each cell of the kept axes within the box, over the box's ranges of the others: these collapse by their coefficients first, then the kept ones are decoded."""
    from .construct import decode_axis

    drop = [i for i in range(spec.d) if i not in keep]
    kept, weight = _filtered(cube, spec, _needs(spec, box, drop))
    small = CubeSpec(tuple(spec.axes[i] for i in keep), spec.measures, tuple(spec.encodings[i] for i in keep))
    got = kept.groupBy(*[F.col(spec.coords[i]).alias(c) for i, c in zip(keep, small.coords, strict=True)]).agg(*[combine(v, spec.group(v), weight).alias(v) for v in spec.values])
    got = got.select(small.addr().alias("addr"), *small.coords, *small.values)
    for i in range(small.d):
        got = decode_axis(got, small, i)
    for c, i in zip(small.coords, keep, strict=True):
        got = got.where(F.col(c).between(*spec.box(box)[i]))
    return got.select(*[F.col(c).alias(spec.coords[i]) for c, i in zip(small.coords, keep, strict=True)], *[c for m in spec.measures for c in m.result()])


def moving_range(cube: DataFrame, spec: CubeSpec, axis: int, width: int, box: Box | None = None) -> DataFrame:
    """(ordinal, measures): for each place of an axis, the sum of the `width` cells that end there, as differences of stored cells."""
    ranges = spec.box(box)
    n = spec.shape[axis]
    q = cube.sparkSession.range(n).select(F.col("id").cast("int").alias("qid"))
    for i, (x, y) in enumerate(ranges):
        lo, hi = (F.greatest(F.col("qid") - width + 1, F.lit(0)), F.col("qid")) if i == axis else (F.lit(x), F.lit(y))
        q = q.withColumns({f"lo{i + 1}": lo, f"hi{i + 1}": hi})
    return range_agg_batch(cube, spec, q).withColumnRenamed("qid", "ordinal")
