"""Axes, cube specifications and linear cell addresses."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from .measures import Measure
from .techniques.core import AxisEncoding, Raw, make


@dataclass(frozen=True)
class Axis:
    """An ordered finite domain 0..n-1. nulls and outside: what becomes of rows without a place on it."""

    name: str
    n: int
    nulls: str = "drop"  # or "slot" (one more ordinal, the last), "error"
    outside: str = "error"  # or "clamp", "drop"

    @property
    def cells(self) -> int:
        return self.n + (self.nulls == "slot")


@dataclass(frozen=True)
class CubeSpec:
    """Axes, measures and, for each axis, its encoding."""

    axes: tuple[Axis, ...]
    measures: tuple[Measure, ...]
    encodings: tuple[AxisEncoding, ...] = field(default=())

    def __post_init__(self) -> None:
        if not self.encodings:
            object.__setattr__(self, "encodings", tuple(Raw(a.cells) for a in self.axes))
        if [e.n for e in self.encodings] != [a.cells for a in self.axes]:
            raise ValueError("each encoding has as many cells as its axis")
        if self.size >= 1 << 63:
            raise ValueError("the cube has too many cells to be addressed")

    @property
    def d(self) -> int:
        return len(self.axes)

    @property
    def shape(self) -> tuple[int, ...]:
        return tuple(a.cells for a in self.axes)

    @property
    def size(self) -> int:
        return reduce(lambda a, b: a * b, self.shape, 1)

    @property
    def coords(self) -> list[str]:
        return [f"c{i + 1}" for i in range(self.d)]

    @property
    def strides(self) -> list[int]:
        out = [1] * self.d
        for i in range(self.d - 2, -1, -1):
            out[i] = out[i + 1] * self.shape[i + 1]
        return out

    @property
    def values(self) -> list[str]:
        return [c for m in self.measures for c in m.columns]

    def group(self, column: str) -> str:
        return next(m.groups[m.columns.index(column)] for m in self.measures if column in m.columns)

    def addr(self, coords: Sequence[Column] | None = None) -> Column:
        coords = coords or [F.col(c) for c in self.coords]
        return reduce(lambda a, b: a + b, [c.cast("long") * F.lit(s) for c, s in zip(coords, self.strides, strict=True)])

    def place_of(self, cell: Sequence[int]) -> int:
        """The address of a cell, on the driver."""
        return sum(c * s for c, s in zip(cell, self.strides, strict=True))

    def ends(self, box: Sequence[tuple[int, int]]) -> tuple[int, int]:
        """The addresses of a box's first and last cell."""
        return self.place_of([x for x, _ in box]), self.place_of([y for _, y in box])

    def decode(self, addr: Column) -> list[Column]:
        """Coordinates of an address; integer arithmetic only."""
        return [F.pmod((addr - F.pmod(addr, F.lit(s))) / F.lit(s), F.lit(n)).cast("int").alias(c) if s > 1 else F.pmod(addr, F.lit(n)).cast("int").alias(c) for c, s, n in zip(self.coords, self.strides, self.shape, strict=True)]

    def with_encodings(self, *encodings: AxisEncoding | str) -> CubeSpec:
        made = [make(e, a.cells) if isinstance(e, str) else e for e, a in zip(encodings, self.axes, strict=True)]
        return CubeSpec(self.axes, self.measures, tuple(made))

    def box(self, box: Sequence[tuple[int, int]] | None) -> list[tuple[int, int]]:
        """A closed box, checked; None is all cells."""
        got = [(0, n - 1) for n in self.shape] if box is None else [tuple(b) for b in box]
        if len(got) != self.d:
            raise ValueError("a box has a range for each axis")
        for (x, y), n in zip(got, self.shape, strict=True):
            if x <= y and not (0 <= x and y < n):
                raise IndexError(f"{x}..{y} is not within 0..{n - 1}")
        return got

    def to_json(self) -> str:
        return json.dumps(
            {
                "axes": [vars(a) for a in self.axes],
                "measures": [m.to_dict() for m in self.measures],
                "lo": [e.los().tolist() if e.integral else [[str(w) for w in row] for row in e.alpha] for e in self.encodings],
                "names": [e.name for e in self.encodings],
            }
        )

    @classmethod
    def from_json(cls, text: str) -> CubeSpec:
        from .techniques.core import Coeff, LowerBound, Prefix

        got = json.loads(text)
        encs = []
        for name, lo in zip(got["names"], got["lo"], strict=True):
            simple = {"raw": Raw, "prefix": Prefix}.get(name)
            encs.append(simple(len(lo)) if simple else Coeff(len(lo), lo) if name == "coeff" else LowerBound(len(lo), lo))
        return cls(tuple(Axis(**a) for a in got["axes"]), tuple(Measure(**m) for m in got["measures"]), tuple(encs))


def axes(*named: tuple[str, int]) -> tuple[Axis, ...]:
    return tuple(Axis(name, n) for name, n in named)
