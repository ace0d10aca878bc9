"""SQL surface: table functions for coefficients, cubes as views, boxes with named parameters."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .domain import CubeSpec
from .operators.query import range_agg
from .techniques.core import make


@F.udtf(returnType="cell int, weight int")
class NeededCells:
    """needed_cells(encoding, n, param, x, y): the stored cells that range x..y of an axis needs; param 0 is the encoding's own choice."""

    def eval(self, encoding: str, n: int, param: int, x: int, y: int):
        for cell, w in make(encoding, n, *([param] if param else [])).needed_for(x, y).items():
            yield cell, int(w)


@F.udtf(returnType="cell int, weight int")
class TouchedCells:
    """touched_cells(encoding, n, param, u): the stored cells that a change of source cell u changes."""

    def eval(self, encoding: str, n: int, param: int, u: int):
        for cell, w in make(encoding, n, *([param] if param else [])).touched_by(u).items():
            yield cell, int(w)


def register(spark: SparkSession, cubes: dict[str, DataFrame] | None = None) -> None:
    spark.udtf.register("needed_cells", NeededCells)
    spark.udtf.register("touched_cells", TouchedCells)
    for name, cube in (cubes or {}).items():
        cube.createOrReplaceTempView(name)


def range_sql(spark: SparkSession, cube: DataFrame, value: str, encodings: Sequence[tuple[str, int, int]], box: Sequence[tuple[int, int]]) -> DataFrame:
    """A box by SQL alone: one lateral coefficient list an axis, joined to the cube's view on coordinates."""
    register(spark)
    lists = ", ".join(f"needed_cells('{e}', {n}, {p}, :x{i}, :y{i}) AS a{i}(cell{i}, w{i})" for i, (e, n, p) in enumerate(encodings))
    match = " AND ".join(f"c{i + 1} = cell{i}" for i in range(len(encodings)))
    weight = " * ".join(f"w{i}" for i in range(len(encodings)))
    args = {f"{e}{i}": int(v) for i, xy in enumerate(box) for e, v in zip("xy", xy, strict=True)}
    return spark.sql(f"SELECT coalesce(sum({value} * {weight}), 0) AS {value} FROM {{cube}}, {lists} WHERE {match}", args=args, cube=cube)


class CubeView:
    """Aggregate-over-filter queries answered from a cube: the explicit form of a rewrite from base table to cube."""

    def __init__(self, cube: DataFrame, spec: CubeSpec) -> None:
        self.cube, self.spec, self.box = cube, spec, [(0, n - 1) for n in spec.shape]

    def between(self, axis: str, x: int, y: int) -> CubeView:
        out = CubeView(self.cube, self.spec)
        out.box = list(self.box)
        i = [a.name for a in self.spec.axes].index(axis)
        out.box[i] = (max(x, out.box[i][0]), min(y, out.box[i][1]))
        return out

    def agg(self) -> DataFrame:
        return range_agg(self.cube, self.spec, self.box)
