"""One-dimensional encodings.

Cell j of an interval encoding stores the sum of the source cells lo(j)..j. The one function lo therefore gives the cells
that an update of u changes (lo(j) <= u <= j) and those that a range needs: walk y, lo(y) - 1, ... for its end, the same
walk from the cell before its start with opposite sign, and cells on both walks cancel.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import dyadic

WALKED = "array<struct<l:int,w:bigint>>"


class AxisEncoding:
    """A linear map from n cells to n cells along one axis."""

    name = "interval"
    integral = True

    def __init__(self, n: int) -> None:
        if n < 1:
            raise ValueError("an axis has one cell at least")
        self.n = int(n)

    def lo(self, j: int) -> int:
        raise NotImplementedError

    def lo_expr(self, j: Column) -> Column | None:
        """lo as a Catalyst expression, or None where it needs the axis table."""
        return None

    def block_expr(self, j: Column) -> Column | None:
        """The start of j's block, for encodings that block windows can build."""
        return None

    def chain_expr(self, y: Column) -> Column | None:
        """The walk of an end as an array of (l, w), or None where it needs the chain table."""
        return None

    def after_expr(self, k: Column) -> Column | None:
        """The cells whose runs start just after k as an array, or None where it needs a table."""
        return None

    def touched_expr(self, k: Column) -> Column | None:
        """The cells that a change of k changes as an array, or None where they come from the runs' segments."""
        return None

    def unit_expr(self, j: Column) -> Column | None:
        """The cells that give source cell j back as an array of (l, w), or None where it needs a table."""
        return None

    def describe(self) -> str:
        return f"{self.name}({self.n})"

    def los(self) -> np.ndarray:
        return np.array([self.lo(j) for j in range(self.n)], np.int64)

    def chain(self, y: int) -> list[int]:
        """Cells whose runs tile 0..y."""
        out = []
        while y >= 0:
            out.append(y)
            y = self.lo(y) - 1
        return out

    def needed_for(self, x: int, y: int) -> dict[int, int]:
        """The stored cells, with weights, whose weighted sum is that of x..y; an empty range needs none."""
        if x > y:
            return {}
        self._inside(x, y)
        plus, minus = self.chain(y), self.chain(x - 1)
        out = dict.fromkeys(plus, 1)
        for c in minus:
            if c in out:
                del out[c]
            else:
                out[c] = -1
        return out

    def touched_by(self, u: int) -> dict[int, int]:
        """The stored cells, with weights, that a change of source cell u changes."""
        self._inside(u, u)
        return {j: 1 for j in range(u, self.n) if self.lo(j) <= u}

    def _inside(self, x: int, y: int) -> None:
        if not 0 <= x <= y < self.n:
            raise IndexError(f"{x}..{y} is not within 0..{self.n - 1}")

    def encode(self, a: Sequence) -> list:
        p = [0, *np.cumsum(np.asarray(a, object)).tolist()]
        return [p[j + 1] - p[self.lo(j)] for j in range(self.n)]

    # exact costs

    def range_costs(self) -> np.ndarray:
        """(n, n): the cells that range x..y needs, at [x, y]; 0 below the diagonal."""
        up = self.los() - 1
        x, y = np.triu_indices(self.n)
        a, b, cost = x - 1, y.copy(), np.zeros(len(x), np.int64)
        live = np.arange(len(x))
        while len(live):
            av, bv = a[live], b[live]
            higher = np.maximum(av, bv)
            cost[live] += 1
            a[live] = np.where(av == higher, up[higher], av)
            b[live] = np.where(bv == higher, up[higher], bv)
            live = live[a[live] != b[live]]
        out = np.zeros((self.n, self.n), np.int64)
        out[x, y] = cost
        return out

    def query_bound(self) -> int:
        """At least the worst query cost, in one pass over the axis: the longest walks of both ends."""
        depth = np.zeros(self.n, np.int64)
        for j, lo in enumerate(self.los().tolist()):
            depth[j] = 1 + (depth[lo - 1] if lo else 0)
        return int(2 * depth.max())

    def worst_query(self) -> int:
        """Exact: range x..y needs as many cells as the walks down from y and from x - 1 have steps before they meet, so the worst is the longest path of the tree of steps."""
        deep, worst = np.zeros(self.n + 1, np.int64).tolist(), 0  # longest walk up to each place, the end before the first cell at 0
        for j, up in zip(range(self.n, 0, -1), self.los()[::-1].tolist(), strict=True):
            worst = max(worst, deep[up] + deep[j] + 1)
            deep[up] = max(deep[up], deep[j] + 1)
        return worst

    def avg_query(self, ranges: Sequence[tuple[int, int]] | None = None) -> float:
        """Over all ranges, or over a stated workload."""
        if ranges is not None:
            return float(np.mean([len(self.needed_for(x, y)) for x, y in ranges]))
        sizes, total = [1] * (self.n + 1), 0  # a step of the tree lies on the path of each range with one end above it
        for j, up in zip(range(self.n, 0, -1), self.los()[::-1].tolist(), strict=True):
            total += sizes[j] * (self.n + 1 - sizes[j])
            sizes[up] += sizes[j]
        return total / (self.n * (self.n + 1) / 2)

    def update_costs(self) -> np.ndarray:
        d = np.zeros(self.n + 1, np.int64)
        np.add.at(d, self.los(), 1)
        d[1:] -= 1  # each run ends at its own cell
        return np.cumsum(d)[: self.n]

    def worst_update(self) -> int:
        return int(self.update_costs().max())

    def avg_update(self) -> float:
        return float(self.update_costs().mean())

    # tables: n rows of the axis, never of the cube

    def axis_table(self, spark: SparkSession) -> DataFrame:
        """(j, lo) of the axis; from an expression where lo has one."""
        j = F.col("id").cast("int")
        expr = self.lo_expr(j)
        if expr is not None:
            return spark.range(self.n).select(j.alias("j"), expr.cast("int").alias("lo"))
        return _frame(spark, {"j": np.arange(self.n, dtype=np.int32), "lo": self.los().astype(np.int32)}, "j int, lo int")

    def table_rows(self) -> int:
        """A bound of the rows of the tables below."""
        return (self.n + 1) * max(self.query_bound(), 2 * dyadic.levels(self.n))

    def _walked(self, spark: SparkSession, n: int, made: Callable[[np.ndarray, np.ndarray], pa.RecordBatch], schema: str) -> DataFrame:
        """Rows made of ids 0..n-1 on the executors, which get the runs' starts: 8 bytes a cell of the axis."""
        held = spark.sparkContext.broadcast(self.los())

        def work(batches):
            for batch in batches:
                yield made(batch.column(0).to_numpy(zero_copy_only=False), held.value)

        return spark.range(n).mapInArrow(work, schema)

    def chain_table(self, spark: SparkSession) -> DataFrame:
        """(y, cells) with y from -1: the walk of each end, as pairs (cell, weight)."""

        def made(ids: np.ndarray, los: np.ndarray) -> pa.RecordBatch:
            at, cells, cur, live = [], [], ids - 1, np.arange(len(ids))
            while len(live := live[cur[live] >= 0]):
                at.append(live)
                cells.append(cur[live])
                cur[live] = los[cur[live]] - 1
            where = np.concatenate(at or [np.zeros(0, np.int64)])
            order = np.argsort(where, kind="stable")
            l = np.concatenate(cells or [np.zeros(0, np.int64)])[order]
            steps = pa.StructArray.from_arrays([pa.array(l.astype(np.int32)), pa.array(np.ones(len(l), np.int64))], ["l", "w"])
            lists = pa.ListArray.from_arrays(pa.array(np.searchsorted(where[order], np.arange(len(ids) + 1)).astype(np.int32)), steps)
            return pa.RecordBatch.from_arrays([pa.array((ids - 1).astype(np.int32)), lists], names=["y", "cells"])

        return self._walked(spark, self.n + 1, made, f"y int, cells {WALKED}")

    def segments(self, spark: SparkSession) -> DataFrame:
        """(seg, j): the runs lo(j)..j as nodes of a binary tree; source cell k changes the j whose nodes are on its path."""
        axis = self.axis_table(spark)
        return axis.select(F.explode(dyadic.cover(F.col("lo"), F.col("j"), self.n)).alias("seg"), "j")

    def after_table(self, spark: SparkSession) -> DataFrame:
        """(k, after): the cells whose runs start just after k."""
        return self.axis_table(spark).where("lo > 0").groupBy((F.col("lo") - 1).alias("k")).agg(F.collect_list("j").alias("after"))

    def unit_table(self, spark: SparkSession) -> DataFrame:
        """(j, l, w): the cells that give source cell j back: its own walk less that of the cell before, the higher end first until both meet."""
        j = F.col("id").cast("int")
        expr = self.unit_expr(j)
        if expr is not None:
            return spark.range(self.n).select(j.alias("j"), F.explode(expr).alias("e")).select("j", "e.l", "e.w")

        def made(ids: np.ndarray, los: np.ndarray) -> pa.RecordBatch:
            up, down, live = los[ids] - 1, ids - 1, np.arange(len(ids))
            rows = [(ids, ids, np.ones(len(ids), np.int64))]
            while len(live := live[up[live] != down[live]]):
                a, b = up[live], down[live]
                high = np.maximum(a, b)
                rows.append((ids[live], high, np.where(b == high, -1, 1)))
                up[live], down[live] = np.where(a == high, los[high] - 1, a), np.where(b == high, los[high] - 1, b)
            j, l, w = (np.concatenate(x) for x in zip(*rows, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(j.astype(np.int32)), pa.array(l.astype(np.int32)), pa.array(w.astype(np.int64))], names=["j", "l", "w"])

        return self._walked(spark, self.n, made, "j int, l int, w bigint")


def _frame(spark: SparkSession, columns: dict, schema: str) -> DataFrame:
    import pandas as pd

    return spark.createDataFrame(pd.DataFrame(columns), schema)


def _step(y: Column) -> Column:
    return F.struct(y.cast("int").alias("l"), F.lit(1).cast("bigint").alias("w"))


def _no_steps() -> Column:
    return F.array().cast(WALKED)


def _less(j: Column, *others: Column) -> Column:
    """Cell j less others."""
    return F.array(_step(j), *[F.struct(o.cast("int").alias("l"), F.lit(-1).cast("bigint").alias("w")) for o in others])


class Raw(AxisEncoding):
    """The source itself: a range reads all of its cells, an update one."""

    name = "raw"

    def lo(self, j):
        return j

    def lo_expr(self, j):
        return j

    def los(self):
        return np.arange(self.n)

    def touched_expr(self, k):
        return F.array(k)

    def unit_expr(self, j):
        return F.array(_step(j))

    def worst_query(self):
        return self.n

    def avg_query(self, ranges=None):
        return super().avg_query(ranges) if ranges is not None else (self.n + 2) / 3

    def query_bound(self):
        return self.n


class Prefix(AxisEncoding):
    """Cumulative sums: a range reads two cells at most, an update changes all that follow."""

    name = "prefix"

    def lo(self, j):
        return 0

    def lo_expr(self, j):
        return F.lit(0)

    def los(self):
        return np.zeros(self.n, np.int64)

    def touched_expr(self, k):
        return F.sequence(k, F.lit(self.n - 1))

    def unit_expr(self, j):
        return F.when(j == 0, F.array(_step(j))).otherwise(_less(j, j - 1))

    def chain_expr(self, y):
        return F.when(y >= 0, F.array(_step(y))).otherwise(_no_steps())

    def after_expr(self, k):
        return F.array().cast("array<int>")

    def block_expr(self, j):
        return F.lit(0)


class _Blocks:
    """Blocks of an axis: of a size, as equal as may be in a number, or of stated sizes."""

    def __init__(self, n: int, sizes: Sequence[int]) -> None:
        if sum(sizes) != n or min(sizes) < 1:
            raise ValueError("block sizes are positive and add up to the axis")
        self.sizes = list(sizes)
        self.starts = [0, *np.cumsum(self.sizes)[:-1].tolist()]
        self.of = np.repeat(np.arange(len(sizes)), self.sizes)

    def start(self, j: int) -> int:
        return self.starts[self.of[j]]

    def end(self, j: int) -> int:
        b = self.of[j]
        return self.starts[b] + self.sizes[b] - 1


def equal_sizes(n: int, t: int) -> list[int]:
    """t sizes as equal as may be, larger first."""
    q, r = divmod(n, t)
    return [q + 1] * r + [q] * (t - r)


class Anchored(AxisEncoding):
    """Each block's head holds the sum of all up to it; its other cells hold sums within the block without the head.

    Equal blocks of `s` cells (the root of n by default), or blocks of stated sizes. Heads are the first cells of blocks,
    or with heads="last" their last ones, where sums over whole blocks are then found directly.
    """

    name = "anchored"

    def __init__(self, n: int, s: int | None = None, sizes: Sequence[int] | None = None, heads: str = "first") -> None:
        super().__init__(n)
        if heads not in ("first", "last"):
            raise ValueError("heads are 'first' or 'last'")
        self.s = None if sizes else min(n, s or max(1, round(n**0.5)))
        self.heads = heads
        self.blocks = _Blocks(n, sizes or [self.s] * (n // self.s) + ([n % self.s] if n % self.s else []))

    def lo(self, j):
        a = self.blocks.start(j)
        if self.heads == "first":
            return 0 if j == a else a + 1
        return 0 if j == self.blocks.end(j) else a

    def los(self):
        j = np.arange(self.n)
        start = np.array(self.blocks.starts)[self.blocks.of]
        if self.heads == "first":
            return np.where(j == start, 0, start + 1)
        return np.where(j == start + np.array(self.blocks.sizes)[self.blocks.of] - 1, 0, start)

    def lo_expr(self, j):
        if self.s is None or self.heads == "last":
            return None
        return F.when(j % self.s == 0, F.lit(0)).otherwise(j - j % self.s + 1)

    def touched_expr(self, k):
        if self.s is None or self.heads == "last":
            return None
        head, end = k - k % self.s, F.lit(self.n - 1)
        heads = F.when(head + self.s <= end, F.sequence(head + self.s, end, F.lit(self.s))).otherwise(F.array().cast("array<int>"))
        return F.concat(F.when(k == head, F.array(k)).otherwise(F.sequence(k, F.least(head + self.s - 1, end))), heads)

    def unit_expr(self, j):
        if self.s is None or self.heads == "last":
            return None
        place, before = j % self.s, j - 1 - (j - 1) % self.s
        first = F.when(j == 0, F.array(_step(j))).when(j - 1 == before, _less(j, j - 1)).otherwise(_less(j, j - 1, before))
        return F.when(place == 0, first).when(place == 1, F.array(_step(j))).otherwise(_less(j, j - 1))

    def block_expr(self, j):
        return None if self.s is None or self.heads == "last" else (j - j % self.s)

    def chain_expr(self, y):
        if self.s is None or self.heads == "last":
            return None
        head = y - y % self.s
        return F.when(y < 0, _no_steps()).when(y == head, F.array(_step(y))).otherwise(F.array(_step(y), _step(head)))

    def after_expr(self, k):
        if self.s is None or self.heads == "last":
            return None
        last = F.least(k + self.s - 1, F.lit(self.n - 1))
        return F.when((k % self.s == 0) & (last > k), F.sequence(k + 1, last)).otherwise(F.array().cast("array<int>"))

    def describe(self):
        return f"anchored({self.n}, {self.s or self.blocks.sizes}, {self.heads})"


class Local(AxisEncoding):
    """Cumulative sums that start anew in each of t blocks (as equal as may be, or of stated sizes)."""

    name = "local"

    def __init__(self, n: int, t: int | None = None, sizes: Sequence[int] | None = None) -> None:
        super().__init__(n)
        self.t = None if sizes else min(n, t or max(1, round(n**0.5)))
        self.blocks = _Blocks(n, sizes or equal_sizes(n, self.t))

    def lo(self, j):
        return self.blocks.start(j)

    def lo_expr(self, j):
        if self.t is None:
            return None
        q, r = divmod(self.n, self.t)
        cut = r * (q + 1)
        return F.when(j < cut, j - j % (q + 1)).otherwise(j - (j - cut) % max(1, q))

    def block_expr(self, j):
        return self.lo_expr(j)

    def los(self):
        return np.array(self.blocks.starts)[self.blocks.of]

    def touched_expr(self, k):
        if self.t is None:
            return None
        q, r = divmod(self.n, self.t)
        return F.sequence(k, self.lo_expr(k) + F.when(k < r * (q + 1), F.lit(q)).otherwise(F.lit(max(1, q) - 1)))

    def chain_expr(self, y):
        if self.t is None:
            return None
        q, r = divmod(self.n, self.t)
        cut = r * (q + 1)
        block = F.when(y < cut, F.floor(y / F.lit(q + 1))).otherwise(r + F.floor((y - cut) / F.lit(q))).cast("int")
        starts = F.when(block > 0, F.sequence(block, F.lit(1), F.lit(-1))).otherwise(F.array().cast("array<int>"))
        ends = F.transform(starts, lambda b: _step(F.when(b <= r, b * (q + 1)).otherwise(F.lit(cut) + (b - r) * q) - 1))
        return F.when(y < 0, _no_steps()).otherwise(F.concat(F.array(_step(y)), ends))

    def unit_expr(self, j):
        return None if self.t is None else F.when(j == self.lo_expr(j), F.array(_step(j))).otherwise(_less(j, j - 1))

    def describe(self):
        return f"local({self.n}, {self.t or self.blocks.sizes})"


class Nested(AxisEncoding):
    """Blocks within blocks: a block's head holds the sum of its enclosing sub-array up to it, and the cells besides heads are split again.

    `fanout` blocks a level, as equal as may be, larger first; or `levels`, a list of block starts for each level from the top (a
    hierarchy such as years and months), with running sums below the last. heads as in Anchored.
    """

    name = "nested"

    def __init__(self, n: int, fanout: int = 2, levels: Sequence[Sequence[int]] | None = None, heads: str = "first") -> None:
        super().__init__(n)
        if fanout < 2:
            raise ValueError("a level has two blocks at least")
        self.fanout, self.levels, self.heads = fanout, levels, heads
        self._lo = np.zeros(n, np.int64)
        self.level = np.zeros(n, np.int64)
        todo = [(0, n, 0)]
        while todo:
            a, b, depth = todo.pop()
            for start, end in self._split(a, b, depth):
                if levels is not None and depth >= len(levels):
                    self._lo[start:end], self.level[start:end] = a, depth
                    continue
                head = start if heads == "first" else end - 1
                self._lo[head], self.level[head] = a, depth
                inner = (start + 1, end) if heads == "first" else (start, end - 1)
                if inner[0] < inner[1]:
                    todo.append((*inner, depth + 1))

    def _split(self, a: int, b: int, depth: int):
        if self.levels is None:
            sizes = [s for s in equal_sizes(b - a, self.fanout) if s]
            cuts = [a, *(a + np.cumsum(sizes)).tolist()]
        elif depth >= len(self.levels):
            cuts = [a, b]
        else:
            cuts = [a, *sorted(c for c in self.levels[depth] if a < c < b), b]
        return list(zip(cuts, cuts[1:], strict=False))

    def lo(self, j):
        return int(self._lo[j])

    def los(self):
        return self._lo.copy()

    def describe(self):
        return f"nested({self.n}, {self.fanout if self.levels is None else 'levels'}, {self.heads})"


class LowerBound(AxisEncoding):
    """An interval encoding by a function or list of the user's."""

    name = "lower_bound"

    def __init__(self, n: int, lo: Callable[[int], int] | Sequence[int]) -> None:
        super().__init__(n)
        values = [lo(j) for j in range(n)] if callable(lo) else list(lo)
        if len(values) != n or any(not 0 <= v <= j for j, v in enumerate(values)):
            raise ValueError("lo(j) lies within 0..j for each of the n cells")
        self._lo = values

    def lo(self, j):
        return self._lo[j]

    def los(self):
        return np.array(self._lo, np.int64)


def bit_tree(n: int) -> LowerBound:
    """The binary indexed tree: cell j covers as many cells as the lowest set bit of j + 1."""
    return LowerBound(n, lambda j: j + 1 - ((j + 1) & -(j + 1)))


class Coeff(AxisEncoding):
    """Any invertible matrix: row j holds the weights of the source cells in stored cell j.

    Coefficients of ranges and updates are exact fractions; the tables carry them as doubles, so answers over cubes are to
    rounding where a weight is no binary fraction.
    """

    name = "coeff"
    integral = False

    def __init__(self, n: int, rows: Sequence[Sequence]) -> None:
        super().__init__(n)
        self.alpha = [[Fraction(v) for v in row] for row in rows]
        self.inverse = _inverse(self.alpha)

    def encode(self, a):
        return [sum(w * x for w, x in zip(row, a, strict=True)) for row in self.alpha]

    def needed_for(self, x, y):
        if x > y:
            return {}
        self._inside(x, y)
        sums = [sum(self.inverse[k][l] for k in range(x, y + 1)) for l in range(self.n)]
        return {l: w for l, w in enumerate(sums) if w}

    def touched_by(self, u):
        self._inside(u, u)
        return {j: row[u] for j, row in enumerate(self.alpha) if row[u]}

    def range_costs(self):
        out = np.zeros((self.n, self.n), np.int64)
        for x in range(self.n):
            for y in range(x, self.n):
                out[x, y] = len(self.needed_for(x, y))
        return out

    def query_bound(self):
        return self.n

    def worst_query(self):
        return int(self.range_costs().max())

    def avg_query(self, ranges=None):
        return super().avg_query(ranges) if ranges is not None else float(self.range_costs().sum() / (self.n * (self.n + 1) / 2))

    def update_costs(self):
        return np.array([len(self.touched_by(u)) for u in range(self.n)])

    def table_rows(self):
        return (self.n + 1) * self.n

    def chain_table(self, spark):
        rows = [(y, [(l, float(w)) for l, w in self.needed_for(0, y).items()]) for y in range(-1, self.n)]
        return spark.createDataFrame(rows, "y int, cells array<struct<l:int,w:double>>")

    def touch_table(self, spark):
        rows = [(k, [(j, float(w)) for j, w in self.touched_by(k).items()]) for k in range(self.n)]
        return spark.createDataFrame(rows, "k int, cells array<struct<l:int,w:double>>")

    def unit_table(self, spark):
        rows = [(j, l, float(w)) for j in range(self.n) for l, w in self.needed_for(j, j).items()]
        return spark.createDataFrame(rows, "j int, l int, w double")


def averaging(n: int) -> Coeff:
    """Averages and differences of halves, recursively: a wavelet-like transform of 2^k cells."""
    rows = [[Fraction(1, n)] * n]
    width = n
    while width > 1:
        for a in range(0, n, width):
            row = [Fraction(0)] * n
            for k in range(width):
                row[a + k] = Fraction(1 if k < width // 2 else -1, width)
            rows.append(row)
        width //= 2
    return Coeff(n, rows)


def _inverse(m: list[list[Fraction]]) -> list[list[Fraction]]:
    n = len(m)
    if any(len(r) != n for r in m):
        raise ValueError("the matrix is square")
    work = [[*row, *(Fraction(int(i == j)) for j in range(n))] for i, row in enumerate(m)]
    for c in range(n):
        p = next((r for r in range(c, n) if work[r][c]), None)
        if p is None:
            raise ValueError("the matrix has no inverse: some range could not be answered")
        work[c], work[p] = work[p], work[c]
        f = work[c][c]
        work[c] = [v / f for v in work[c]]
        for r in range(n):
            if r != c and (g := work[r][c]):
                work[r] = [v - g * w for v, w in zip(work[r], work[c], strict=True)]
    return [row[n:] for row in work]


def check_complete(enc: AxisEncoding) -> bool:
    """Whether stored cells answer every range: unit vectors are encoded and every range of each is asked."""
    for k in range(enc.n):
        stored = enc.encode([int(i == k) for i in range(enc.n)])
        for x in range(enc.n):
            for y in range(x, enc.n):
                if sum(w * stored[l] for l, w in enc.needed_for(x, y).items()) != int(x <= k <= y):
                    return False
    return True


REGISTRY: dict[str, Callable[..., AxisEncoding]] = {
    "raw": Raw,
    "prefix": Prefix,
    "anchored": Anchored,
    "nested": Nested,
    "local": Local,
    "bit_tree": bit_tree,
    "averaging": averaging,
}


def register_encoding(name: str, make: Callable[..., AxisEncoding]) -> None:
    """Add an encoding of the user's under a name, for specifications and SQL."""
    REGISTRY[name] = make


def make(name: str, n: int, *args, **options) -> AxisEncoding:
    return REGISTRY[name](n, *args, **options)


def encoding_from_hierarchy(kind: str, n: int, levels: Sequence[Sequence[int]], heads: str = "first") -> AxisEncoding:
    """An encoding whose blocks are the nodes of a hierarchy: `levels` lists block starts from the top level down. Anchored and local blocks take the lowest level."""
    low = sorted({0, *levels[-1]})
    sizes = np.diff([*low, n]).tolist()
    if kind == "nested":
        return Nested(n, levels=levels, heads=heads)
    if kind == "anchored":
        return Anchored(n, sizes=sizes, heads=heads)
    if kind == "local":
        return Local(n, sizes=sizes)
    raise ValueError("hierarchies fit nested, anchored and local encodings")
