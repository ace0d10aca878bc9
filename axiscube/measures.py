"""Measures over groups: an aggregate fits if it can be undone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


class UnsupportedMeasure(ValueError):
    """The aggregate has no inverse, so a cube of sums cannot answer it; scan the facts instead."""


KINDS = ("sum", "count", "avg", "var", "xor", "mod_sum")
REFUSED = ("min", "max", "count_distinct", "percentile", "approx_count_distinct", "first", "last")


@dataclass(frozen=True)
class Measure:
    """kind over a whole-number column of the facts (money as cents); wide: sums as decimal(38,0) rather than bigint."""

    kind: str
    source: str | None = None
    name: str = "v"
    wide: bool = False
    modulus: int = 0

    def __post_init__(self) -> None:
        if self.kind in REFUSED:
            raise UnsupportedMeasure(f"{self.kind} has no inverse; see operators.baselines.scan_range_agg")
        if self.kind not in KINDS:
            raise ValueError(f"measures are {', '.join(KINDS)}")
        if self.kind == "mod_sum" and self.modulus < 2:
            raise ValueError("mod_sum needs a modulus")

    @property
    def columns(self) -> list[str]:
        n = self.name
        return {"sum": [f"{n}_sum"], "count": [f"{n}_cnt"], "avg": [f"{n}_sum", f"{n}_cnt"], "var": [f"{n}_sum", f"{n}_sqr", f"{n}_cnt"], "xor": [f"{n}_xor"], "mod_sum": [f"{n}_mod"]}[self.kind]

    @property
    def groups(self) -> list[str]:
        return {"xor": ["xor"], "mod_sum": [f"mod:{self.modulus}"]}.get(self.kind, ["sum"] * len(self.columns))

    @property
    def type(self) -> str:
        return "decimal(38,0)" if self.wide else "bigint"

    def aggregates(self) -> list[Column]:
        """Of facts within one cell. A null measure adds the identity; a count of a column leaves nulls out, a count of rows does not."""
        v = F.col(self.source).cast(self.type) if self.source else F.lit(1).cast(self.type)
        zero = F.lit(0).cast(self.type)
        made = {
            "sum": F.coalesce(F.sum(v), zero).cast(self.type),
            "cnt": F.count(F.col(self.source) if self.source else F.lit(1)),
            "sqr": F.coalesce(F.sum(v.cast("decimal(19,0)") * v.cast("decimal(19,0)")), F.lit(0)).cast("decimal(38,0)"),
            "xor": F.coalesce(F.bit_xor(v), zero),
            "mod": F.coalesce(F.pmod(F.sum(F.pmod(v, F.lit(self.modulus or 1))), F.lit(self.modulus or 1)), zero).cast(self.type),
        }
        return [made[c.rsplit("_", 1)[1]].alias(c) for c in self.columns]

    def result(self) -> list[Column]:
        """The answer from the sums of a range; an average or variance of no rows is null."""
        if self.kind == "avg":
            s, n = self.columns
            return [F.col(s), F.col(n), (F.col(s).cast("double") / F.when(F.col(n) != 0, F.col(n))).alias(f"{self.name}_avg")]
        if self.kind == "var":
            s, q, n = self.columns
            count = F.when(F.col(n) != 0, F.col(n)).cast("double")
            mean = F.col(s) / count
            return [F.col(s), F.col(q), F.col(n), (F.col(q) / count - mean * mean).alias(f"{self.name}_var")]
        return [F.col(c) for c in self.columns]

    def to_dict(self) -> dict:
        return {"kind": self.kind, "source": self.source, "name": self.name, "wide": self.wide, "modulus": self.modulus}


def needs_wide(rows: int, largest: int) -> bool:
    """Whether sums of so many rows may leave a bigint."""
    return rows * abs(largest) > 1 << 62


def combine(column: str, group: str, weight: Column | None = None) -> Column:
    """The group's sum of a column's values, each taken `weight` times."""
    v = F.col(column)
    if group == "xor":
        return F.coalesce(F.bit_xor(v if weight is None else F.when(F.pmod(weight, F.lit(2)) != 0, v).otherwise(F.lit(0).cast("bigint"))), F.lit(0).cast("bigint")).alias(column)
    total = F.coalesce(F.sum(v if weight is None else v * weight), F.lit(0))
    if group.startswith("mod:"):
        return F.pmod(total, F.lit(int(group[4:]))).cast("bigint").alias(column)
    return total.alias(column)


def difference(a: Column, b: Column, group: str) -> Column:
    """a less b in the group; a null b is the identity."""
    if group == "xor":
        return a.bitwiseXOR(F.coalesce(b, F.lit(0).cast("bigint")))
    out = a - F.coalesce(b, F.lit(0))
    return F.pmod(out, F.lit(int(group[4:]))).cast("bigint") if group.startswith("mod:") else out


def running(column: str, group: str, window) -> Column:
    if group == "xor":
        return F.bit_xor(column).over(window)
    total = F.sum(column).over(window)
    return F.pmod(total, F.lit(int(group[4:]))).cast("bigint") if group.startswith("mod:") else total
