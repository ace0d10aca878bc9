"""What encoded cubes are compared with: scans, all-range tables, direct d-dimensional schemes, hierarchical rectangles and bands."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..functions import dyadic
from ..measures import combine
from ..techniques.core import Anchored, Local, Nested, Prefix
from .base import grid
from .construct import build_cube, densify
from .query import Box


def scan_range_agg(placed: DataFrame, spec: CubeSpec, box: Box | None = None, extra: Sequence[Column] = ()) -> DataFrame:
    """A box answered from facts with coordinates; any aggregate can come along."""
    for c, (x, y) in zip(spec.coords, spec.box(box), strict=True):
        placed = placed.where(F.col(c).between(x, y))
    return placed.agg(*[a for m in spec.measures for a in m.aggregates()], *extra)


def base_range_agg(base: DataFrame, spec: CubeSpec, box: Box | None = None) -> DataFrame:
    """A box answered from the base cube: it reads every cell of the box."""
    for c, (x, y) in zip(spec.coords, spec.box(box), strict=True):
        base = base.where(F.col(c).between(x, y))
    return base.agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])


def base_range_agg_batch(base: DataFrame, spec: CubeSpec, queries: DataFrame) -> DataFrame:
    """Queries (qid, lo1, hi1, ...) answered from the base cube by a range join on all axes."""
    cond = reduce(lambda a, b: a & b, [F.col(c).between(F.col(f"lo{i + 1}"), F.col(f"hi{i + 1}")) for i, c in enumerate(spec.coords)])
    return queries.join(base, cond, "left").groupBy("qid").agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])


def build_all_pairs(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """(lo1, hi1, lo2, ...: values) of every box: a product of the all-range tables of the axes, for small domains only."""
    cells = 1
    for n in spec.shape:
        cells *= n * (n + 1) // 2
    if cells > 1 << 24:
        raise ValueError(f"{cells} ranges are too many to store")
    p = build_cube(base, spec.with_encodings(*[Prefix(n) for n in spec.shape]), kernel="window")
    spark = base.sparkSession
    ranges = None
    for i, n in enumerate(spec.shape):
        one = spark.range(n).select(F.col("id").cast("int").alias(f"hi{i + 1}")).withColumn(f"lo{i + 1}", F.explode(F.sequence(F.lit(0), F.col(f"hi{i + 1}"))))
        ranges = one if ranges is None else ranges.crossJoin(F.broadcast(one))
    keys = [f"{e}{i + 1}" for i in range(spec.d) for e in ("lo", "hi")]
    # Corners of each box, by inclusion and exclusion.
    corners = F.explode(F.array(*[F.struct(*[(F.col(f"hi{i + 1}") if not s else F.col(f"lo{i + 1}") - 1).alias(f"k{i + 1}") for i, s in enumerate(signs)], F.lit((-1) ** sum(signs)).alias("w")) for signs in product((0, 1), repeat=spec.d)]))
    at = ranges.withColumn("_c", corners)
    cond = reduce(lambda a, b: a & b, [F.col(f"_c.k{i + 1}") == p[c] for i, c in enumerate(spec.coords)])
    return at.join(p, cond, "left").groupBy(*keys).agg(*[combine(v, spec.group(v), F.col("_c.w")).alias(v) for v in spec.values])


def all_pairs_update_cost(n: int, u: int) -> int:
    """Ranges that contain u."""
    return (u + 1) * (n - u)


def _direct(base: DataFrame, spec: CubeSpec, lows: Sequence[Column]) -> DataFrame:
    """Cells that hold the sum of the box from `lows` (of their coordinates) to themselves, straight from that definition.

    A box is the disjoint union of products of tree nodes, of at most two a level on each axis, and a source cell lies in one product of its path's nodes: an equi-join on the
    nodes of all axes, where a range join would compare all cells with all others.
    """
    cells = grid(base.sparkSession, spec)
    asked = cells.select("addr", *[F.col(c) for c in spec.coords], *[low.cast("int").alias(f"_lo{i}") for i, low in enumerate(lows)])
    source = base.select(*spec.coords, *spec.values)
    for i, (c, n) in enumerate(zip(spec.coords, spec.shape, strict=True)):
        asked = asked.withColumn(f"_a{i}", F.explode(dyadic.cover(F.col(f"_lo{i}"), F.col(c), n)))
        source = source.withColumn(f"_b{i}", F.explode(dyadic.path(F.col(c), n)))
    nodes = [f"_b{i}" for i in range(spec.d)]
    summed = source.groupBy(*nodes).agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])
    cond = reduce(lambda a, b: a & b, [F.col(f"_a{i}") == F.col(f"_b{i}") for i in range(spec.d)])
    got = asked.select("addr", *[f"_a{i}" for i in range(spec.d)]).join(summed, cond).groupBy("addr").agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])
    return densify(got, spec)


def direct_prefix(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each cell holds the sum of the box from the origin to it."""
    return _direct(base, spec, [F.lit(0)] * spec.d)


def direct_anchored(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """The d-dimensional definition of block-anchored sums: on each axis of equal blocks, the box of a cell begins at the origin if the cell is a head there, else after its block's head."""
    lows = []
    for c, e in zip(spec.coords, spec.encodings, strict=True):
        if not (isinstance(e, Anchored) and e.s and e.heads == "first"):
            raise ValueError("blocks are equal and their heads first")
        place = F.pmod(F.col(c), F.lit(e.s))
        lows.append(F.when(place == 0, F.lit(0)).otherwise(F.col(c) - place + 1))
    return _direct(base, spec, lows)


def _heads_above(k: Column, n: int) -> Column:
    """The heads that a cell of an axis counts in: down the tree of halves, those of its segment at or after it, until it is a head itself."""
    start = F.struct(F.lit(0).alias("s"), F.lit(n).alias("l"), F.array().cast("array<int>").alias("heads"))

    def step(at: Column, _: Column) -> Column:
        s, l = at["s"], at["l"]
        half = F.shiftright(l + 1, 1)
        second = s + half
        heads = F.concat(
            at["heads"],
            F.when((l >= 1) & (k == s), F.array(s)).otherwise(F.array().cast("array<int>")),
            F.when((l >= 2) & (k <= second), F.array(second)).otherwise(F.array().cast("array<int>")),
        )
        first_half = k < second
        stop = (l < 1) | (k == s) | ((l >= 2) & (k == second))
        return F.struct(
            F.when(first_half, s + 1).otherwise(second + 1).cast("int").alias("s"),
            F.when(stop, F.lit(0)).when(first_half, half - 1).otherwise(l - half - 1).cast("int").alias("l"),
            heads.alias("heads"),
        )

    rounds = F.sequence(F.lit(1), F.lit(n.bit_length() + 1))
    return F.aggregate(rounds, start, step, lambda at: at["heads"])


def direct_nested(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """The d-dimensional nested scheme by its own recursion: the heads of the first axis hold surfaces, cumulative values of one dimension less, which are stored as nested cubes in the same way.

    Every source cell descends the tree of halves of an axis and counts in the heads that it passes; what falls on one head is its surface. Neither running sums nor the bounds of runs are used.
    """
    if any(not isinstance(e, Nested) or e.levels is not None or e.fanout != 2 or e.heads != "first" for e in spec.encodings):
        raise ValueError("blocks are halves and their heads first")
    surface = base.select(*spec.coords, *spec.values)
    for c, n in zip(spec.coords, spec.shape, strict=True):
        surface = surface.withColumn(c, F.explode(_heads_above(F.col(c), n)))
        surface = surface.groupBy(*spec.coords).agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])
    return densify(surface.select(spec.addr().alias("addr"), *spec.values), spec)


def rect_cube(base: DataFrame, spec: CubeSpec, height: int) -> DataFrame:
    """Hierarchical rectangles: of height 1 the dense base itself, of height 2 sums from the start of each cell's block; the axes' local encodings state the blocks.

    Cells meet the source cells of their own block alone: an equi-join on the blocks of all axes, then those up to the cell.
    """
    if height == 1:
        return densify(base, spec)
    if height != 2:
        raise NotImplementedError("heights above 2 are not defined by the reference")
    blocks = [_block_of(F.col(c), e) for c, e in zip(spec.coords, spec.encodings, strict=True)]
    cells = grid(base.sparkSession, spec).withColumns({f"_a{i}": b for i, b in enumerate(blocks)})
    source = base.select(*[F.col(c).alias(f"_s{i}") for i, c in enumerate(spec.coords)], *[b.alias(f"_b{i}") for i, b in enumerate(blocks)], *spec.values)
    cond = reduce(lambda a, b: a & b, [(F.col(f"_a{i}") == F.col(f"_b{i}")) & (F.col(f"_s{i}") <= F.col(c)) for i, c in enumerate(spec.coords)])
    return densify(cells.join(source, cond).groupBy("addr").agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values]), spec)


def _block_of(c: Column, e: Local) -> Column:
    """The number of a cell's block, from the blocks' sizes: of equal blocks the larger come first."""
    if not isinstance(e, Local) or e.t is None:
        raise ValueError("blocks are as equal as may be")
    size, larger = divmod(e.n, e.t)
    cut = larger * (size + 1)
    return F.when(c < cut, F.floor(c / F.lit(size + 1))).otherwise(larger + F.floor((c - cut) / F.lit(max(1, size)))).cast("int")


class Bands:
    """Hierarchical bands: for each axis a list of digit bases from low to high whose product is its size; all axes have as many digits, the height.

    Digits of a place are read from low to high. A cell whose digits below the highest are zero on all axes is a root.
    """

    def __init__(self, spec: CubeSpec, bases: Sequence[Sequence[int]]) -> None:
        if len({len(b) for b in bases}) != 1:
            raise ValueError("all axes have the same height")
        if [reduce(lambda a, b: a * b, x) for x in bases] != list(spec.shape):
            raise ValueError("an axis's bases multiply to its size")
        self.spec, self.bases, self.height = spec, bases, len(bases[0])

    def place_value(self, i: int, k: int) -> int:
        """Of digit k of axis i, from 0: the product of the bases below."""
        return reduce(lambda a, b: a * b, self.bases[i][:k], 1)

    # on the driver, for cells

    def level(self, c: Sequence[int]) -> int:
        for k in range(1, self.height):
            if any(x % self.place_value(i, k) for i, x in enumerate(c)):
                return k
        return self.height

    def parent(self, c: Sequence[int]) -> tuple[int, ...] | None:
        k = self.level(c)
        return None if k == self.height else tuple(x - x % self.place_value(i, k) for i, x in enumerate(c))

    def chain(self, c: Sequence[int]) -> list[tuple[int, ...]]:
        out, at = [], tuple(c)
        while at is not None:
            out.append(at)
            at = self.parent(at)
        return out

    def needed_for(self, box: Box) -> dict[tuple[int, ...], int]:
        """Cells and weights: the chains of the box's corners, with the corners' signs."""
        out: dict[tuple[int, ...], int] = {}
        for signs in product((0, 1), repeat=self.spec.d):
            corner = [y if not s else x - 1 for s, (x, y) in zip(signs, box, strict=True)]
            if min(corner) >= 0:
                for cell in self.chain(corner):
                    out[cell] = out.get(cell, 0) + (-1) ** sum(signs)
        return {c: w for c, w in out.items() if w}

    # as expressions

    def level_expr(self, coords: Sequence[Column]) -> Column:
        out = F.lit(self.height)
        for k in range(self.height - 1, 0, -1):
            some = reduce(lambda a, b: a | b, [c % self.place_value(i, k) != 0 for i, c in enumerate(coords)])
            out = F.when(some, F.lit(k)).otherwise(out)
        return out

    def parent_exprs(self, coords: Sequence[Column]) -> list[Column]:
        """The parent's coordinates; null for roots."""
        level = self.level_expr(coords)
        out = []
        for i, c in enumerate(coords):
            e = F.lit(None).cast("int")
            for k in range(self.height - 1, 0, -1):
                e = F.when(level == k, c - c % self.place_value(i, k)).otherwise(e)
            out.append(e.cast("int"))
        return out

    def cube(self, base: DataFrame) -> DataFrame:
        """Roots hold the sum from the origin; others that sum less the parent's."""
        spec = self.spec.with_encodings(*[Prefix(n) for n in self.spec.shape])
        p = build_cube(base, spec, kernel="window")
        coords = [F.col(c) for c in spec.coords]
        mine = p.withColumns({f"_p{i}": e for i, e in enumerate(self.parent_exprs(coords))})
        up = p.select(*[F.col(c).alias(f"_u_{c}") for c in spec.coords], *[F.col(v).alias(f"_u_{v}") for v in spec.values])
        cond = reduce(lambda a, b: a & b, [F.col(f"_p{i}") == F.col(f"_u_{c}") for i, c in enumerate(spec.coords)])
        return mine.join(up, cond, "left").select("addr", *spec.coords, *[(F.col(v) - F.coalesce(F.col(f"_u_{v}"), F.lit(0))).alias(v) for v in spec.values])

    def range_agg_batch(self, cube: DataFrame, queries: DataFrame, costs: bool = False) -> DataFrame:
        """Queries (qid, lo1, hi1, ...) from a band cube: corners, then a chain of at most `height` steps for each."""
        spec, d = self.spec, self.spec.d
        corners = [F.struct(*[(F.col(f"lo{i + 1}") - 1 if s else F.col(f"hi{i + 1}")).cast("int").alias(f"k{i + 1}") for i, s in enumerate(signs)], F.lit((-1) ** sum(signs)).alias("w")) for signs in product((0, 1), repeat=d)]
        at = queries.withColumn("_c", F.explode(F.array(*corners))).select("qid", *[F.col(f"_c.k{i + 1}").alias(f"k{i + 1}") for i in range(d)], F.col("_c.w").alias("w"))
        at = at.where(reduce(lambda a, b: a & b, [F.col(f"k{i + 1}") >= 0 for i in range(d)]))
        steps, coords = [], [F.col(f"k{i + 1}") for i in range(d)]
        for _ in range(self.height):
            steps.append(F.when(coords[0].isNotNull(), F.struct(*[c.alias(f"k{i + 1}") for i, c in enumerate(coords)])))
            coords = self.parent_exprs(coords)
        cells = at.withColumn("_s", F.explode(F.array_compact(F.array(*steps)))).select("qid", spec.addr([F.col(f"_s.k{i + 1}") for i in range(d)]).alias("_addr"), "w")
        netted = cells.groupBy("qid", "_addr").agg(F.sum("w").alias("w")).where("w <> 0")
        aggs = [combine(v, spec.group(v), F.col("w")).alias(v) for v in spec.values]
        if costs:
            aggs.append(F.count("w").alias("cells"))
        return netted.join(cube, F.col("_addr") == cube["addr"]).groupBy("qid").agg(*aggs)

    def touched(self, spark, u: Sequence[int]) -> DataFrame:
        """Cells whose band contains u: u is at or below the cell but not at or below its parent."""
        cells = grid(spark, self.spec)
        coords = [F.col(c) for c in self.spec.coords]
        parents = self.parent_exprs(coords)
        within = reduce(lambda a, b: a & b, [F.lit(int(x)) <= c for x, c in zip(u, coords, strict=True)])
        in_parent = reduce(lambda a, b: a & b, [F.lit(int(x)) <= p for x, p in zip(u, parents, strict=True)])
        return cells.where(within & (parents[0].isNull() | ~in_parent))

    def fan_out(self, base: DataFrame) -> DataFrame:
        """(u1..ud, addr, c1..cd, values): the cells that the facts of each source cell u change, and by how much; summed by addr they are the cube. A join by inequalities, for small grids."""
        coords = self.spec.coords
        source = base.select(*[F.col(c).alias(f"u{i + 1}") for i, c in enumerate(coords)], *self.spec.values)
        cells = grid(base.sparkSession, self.spec).withColumns({f"_p{i}": p for i, p in enumerate(self.parent_exprs([F.col(c) for c in coords]))})
        within = reduce(lambda a, b: a & b, [F.col(f"u{i + 1}") <= F.col(c) for i, c in enumerate(coords)])
        in_parent = reduce(lambda a, b: a & b, [F.col(f"u{i + 1}") <= F.col(f"_p{i}") for i in range(self.spec.d)])
        return source.join(F.broadcast(cells), within & (F.col("_p0").isNull() | ~in_parent)).drop(*[f"_p{i}" for i in range(self.spec.d)])

    def update_costs(self) -> dict[tuple[int, ...], int]:
        """Exact number of cells that a change of each source cell changes; by enumeration, for small grids."""
        every = list(product(*[range(n) for n in self.spec.shape]))
        out = dict.fromkeys(every, 0)
        for c in every:
            p = self.parent(c)
            for u in product(*[range(x + 1) for x in c]):
                if p is None or not all(a <= b for a, b in zip(u, p, strict=True)):
                    out[u] += 1
        return out

    def boxes(self) -> Iterator[Box]:
        """All boxes, for small grids."""
        return product(*[[(x, y) for x in range(n) for y in range(x, n)] for n in self.spec.shape])

    def worst_query(self) -> int:
        """By enumeration, for small grids."""
        return max(len(self.needed_for(box)) for box in self.boxes())

    def lower_bound(self) -> int:
        """Of the worst update: the largest face across an axis whose lowest base exceeds one; 0 for height 1, where the bound does not hold."""
        if self.height < 2:
            return 0
        size = self.spec.size
        return max((size // n for n, b in zip(self.spec.shape, self.bases, strict=True) if b[0] > 1), default=0)
