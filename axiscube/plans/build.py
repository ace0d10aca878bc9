"""Which kernel encodes which axes, decided on the driver from sizes alone."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import CubeSpec

TILE_CELLS = 1 << 22  # of the axes that one tile pass holds in memory: 32 MB a measure
LONG_AXIS = 1 << 22  # cells of a line beyond which one window would hold too much
BROADCAST_ROWS = 2_000_000  # rows of an axis's table, of 16 to 24 bytes, that may be broadcast


@dataclass(frozen=True)
class Pass:
    """One pass over all cells: the axes it encodes and the kernel that does."""

    kernel: str
    axes: tuple[int, ...]


def sized(table: DataFrame, rows: int) -> DataFrame:
    """table to be broadcast if a bound of its rows, known without running it, allows; else for a join by shuffle, whatever the planner reckons its size to be."""
    return F.broadcast(table) if rows <= BROADCAST_ROWS else table.hint("merge")


def choose_path(spec: CubeSpec, base_cells: int | None) -> str:
    """"scatter" straight from a sparse base where that makes fewer rows than dense passes, else "dense"."""
    if any(not e.integral for e in spec.encodings):
        return "scatter"
    if base_cells is None:
        return "dense"
    fan = 1.0
    for e in spec.encodings:
        fan *= e.avg_update()
    return "scatter" if base_cells * fan < 3 * spec.size else "dense"


def plan_build(spec: CubeSpec, order: Sequence[int] | None = None, kernel: str = "auto") -> list[Pass]:
    """Passes for a dense build. Axes are encoded in any order with the same result; axes that fit a tile together share one pass, so that all cells are
    shuffled once rather than once an axis; axes left raw need none."""
    todo = [i for i in (order or range(spec.d)) if spec.encodings[i].name != "raw"]
    if kernel != "auto":
        return [Pass(kernel, tuple(todo))] if kernel == "tile" and todo else [Pass(kernel, (i,)) for i in todo]
    out, tile, cells = [], [], 1
    for i in sorted(todo, key=lambda i: spec.shape[i]) if order is None else todo:
        n = spec.shape[i]
        if n > LONG_AXIS:
            out.append(Pass("scan", (i,)))
        elif cells * n <= TILE_CELLS:
            tile.append(i)
            cells *= n
        else:
            if tile:
                out.append(Pass("tile", tuple(tile)))
            tile, cells = [i], n
    if tile:
        # A single short axis that block windows can build stays in the JVM.
        e = spec.encodings[tile[0]]
        out.append(Pass("window", tuple(tile)) if len(tile) == 1 and e.lo_expr is not None else Pass("tile", tuple(tile)))
    return out


def construction_cost(spec: CubeSpec) -> int:
    """Cells written by the passes, one for each axis: d times the cube where each encoding is linear."""
    return sum(spec.size * (1 if e.integral else e.n) for e in spec.encodings)
