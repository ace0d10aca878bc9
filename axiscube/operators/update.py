"""Updates: every encoding is linear, so a batch of changes is a cube of its own that adds to the others."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..measures import combine
from ..plans.build import choose_path
from .construct import build_cube, encode_scatter
from .query import cell_value

LISTED = 100_000  # cells of one change that the driver lists


def normalise(deltas: DataFrame, spec: CubeSpec) -> DataFrame:
    """One change for each cell."""
    return deltas.groupBy(*spec.coords).agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])


def touched(spec: CubeSpec, cell: Sequence[int]) -> int:
    """Stored cells that a change of one source cell changes."""
    n = 1
    for e, u in zip(spec.encodings, cell, strict=True):
        n *= len(e.touched_by(u))
    return n


def fan_out(deltas: DataFrame, spec: CubeSpec) -> DataFrame:
    """(addr, c1..cd, values): the changes of stored cells that changes of source cells make."""
    return encode_scatter(normalise(deltas, spec), spec)


def layer_of(deltas: DataFrame, spec: CubeSpec, delta_cells: int | None = None) -> DataFrame:
    """The layer of a batch of changes: by fan-out, or, where that makes more rows than dense passes move, by encoding the changes as a cube. `delta_cells`, the source cells changed, is counted if not given."""
    small = normalise(deltas, spec)
    if choose_path(spec, small.count() if delta_cells is None else delta_cells) == "scatter":
        return encode_scatter(small, spec)
    return build_cube(small.select(spec.addr().alias("addr"), *spec.coords, *spec.values), spec)


def apply_batch(cube: DataFrame, spec: CubeSpec, deltas: DataFrame, delta_cells: int | None = None) -> DataFrame:
    """cube with a layer of changes added."""
    return cube.unionByName(layer_of(deltas, spec, delta_cells))


def _change(cube: DataFrame, spec: CubeSpec, cell: Sequence[int], values: Mapping[str, int]) -> DataFrame:
    row = {c: int(x) for c, x in zip(spec.coords, cell, strict=True)} | {v: int(values.get(v, 0)) for v in spec.values}
    kinds = ", ".join([*(f"{c} int" for c in spec.coords), *(f"{v} {cube.schema[v].dataType.simpleString()}" for v in spec.values)])
    if "decimal" in kinds:
        df = cube.sparkSession.createDataFrame([tuple(row.values())], ", ".join([*(f"{c} int" for c in spec.coords), *(f"{v} bigint" for v in spec.values)]))
        return df.select(*spec.coords, *[F.col(v).cast(cube.schema[v].dataType).alias(v) for v in spec.values])
    return cube.sparkSession.createDataFrame([tuple(row.values())], kinds)


def apply_delta(cube: DataFrame, spec: CubeSpec, cell: Sequence[int], values: Mapping[str, int]) -> DataFrame:
    """cube with one source cell changed by `values`, as one more layer of the cells that this touches; they are listed on the driver up to `LISTED`."""
    if touched(spec, cell) > LISTED or any(not e.integral for e in spec.encodings):
        return cube.unionByName(fan_out(_change(cube, spec, cell, values), spec))
    rows = []
    for cells in product(*[e.touched_by(u) for e, u in zip(spec.encodings, cell, strict=True)]):
        rows.append((sum(c * s for c, s in zip(cells, spec.strides, strict=True)), *cells, *[int(values.get(v, 0)) for v in spec.values]))
    kinds = ", ".join(["addr bigint", *(f"{c} int" for c in spec.coords), *(f"{v} bigint" for v in spec.values)])
    layer = cube.sparkSession.createDataFrame(rows, kinds)
    return cube.unionByName(layer.select("addr", *spec.coords, *[F.col(v).cast(cube.schema[v].dataType).alias(v) for v in spec.values]))


def set_cell(cube: DataFrame, spec: CubeSpec, cell: Sequence[int], values: Mapping[str, int]) -> DataFrame:
    """cube with one source cell set: its old value is asked first."""
    old = cell_value(cube, spec, cell).first()
    return apply_delta(cube, spec, cell, {v: int(x) - int(old[v]) for v, x in values.items()})


def compact(layers: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row for each cell."""
    return layers.groupBy("addr", *spec.coords).agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])
