"""Query sets, update sets and examples over the cubes: the workloads of the reference on the given tables."""

from __future__ import annotations

from datetime import date

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .domain import CubeSpec
from .operators import base as b
from .operators import construct, query
from .operators.advisor import aligned_ranges
from .sources.facts import CUBES, ORIGIN_YEAR
from .techniques.core import Anchored, AxisEncoding, Local, Nested, Prefix, Raw

DAY0 = date(ORIGIN_YEAR, 1, 1)
ORDER_DAYS, SHIP_DAYS = 2405, 2500
# The literal examples.
LINE = [4, 1, 7, 0, 2, 9, 5, 3, 8, 6]
GRID = [[(7 * i + 3 * j) % 10 for j in range(9)] for i in range(9)]


def month_starts(n: int) -> list[int]:
    """Ordinals of the first days of months within n days."""
    out, at = [], DAY0
    while (at - DAY0).days < n:
        out.append((at - DAY0).days)
        at = date(at.year + at.month // 12, at.month % 12 + 1, 1)
    return out


def year_starts(n: int) -> list[int]:
    return [(date(y, 1, 1) - DAY0).days for y in range(ORIGIN_YEAR, ORIGIN_YEAR + n // 365 + 2) if (date(y, 1, 1) - DAY0).days < n]


def spans(n: int = ORDER_DAYS) -> list[tuple[int, int]]:
    """Of the day axis: all of it, years, quarters, 30-day windows every 37 days and single days every 97."""
    def ends(starts):
        return list(zip(starts, [x - 1 for x in [*starts[1:], n]], strict=True))

    out = [(0, n - 1), *ends(year_starts(n)), *ends(month_starts(n)[::3])]
    out += [(x, x + 29) for x in range(0, n - 29, 37)]
    return out + [(x, x) for x in range(0, n, 97)]


def q_c1() -> list[tuple[int, ...]]:
    """(qid, lo1, hi1, lo2, hi2): every interval of regions with every span."""
    boxes = [(x, y, *s) for x in range(5) for y in range(x, 5) for s in spans()]
    return [(i, *box) for i, box in enumerate(boxes)]


def q_mixed(shape: tuple[int, ...], count: int) -> list[tuple[int, ...]]:
    """Boxes spread by multiples of primes, edge boxes first: full, first and last cell."""
    primes = (7919, 104729, 1299709, 15485863, 32452843)
    out = [(0, *[v for n in shape for v in (0, n - 1)]), (1, *[0] * (2 * len(shape))), (2, *[n - 1 for n in shape for _ in (0, 1)])]
    for q in range(3, count):
        row = [q]
        for i, n in enumerate(shape):
            lo = q * primes[i] % n
            row += [lo, lo + (q * primes[i] // 97) % (n - lo)]
        out.append(tuple(row))
    return out


def aligned(n: int = ORDER_DAYS, longest: int = 12) -> list[tuple[int, int]]:
    """Spans of 1 to 12 whole months."""
    return aligned_ranges(month_starts(n), n, longest)


def unaligned(n: int = ORDER_DAYS, width: int = 30) -> list[tuple[int, int]]:
    return [(x, x + width - 1) for x in range(n - width)]


def frame(spark: SparkSession, rows: list[tuple[int, ...]]) -> DataFrame:
    d = (len(rows[0]) - 1) // 2
    return spark.createDataFrame(rows, ", ".join(["qid int", *[f"{e}{i + 1} int" for i in range(d) for e in ("lo", "hi")]]))


def calendar_encodings(n: int = ORDER_DAYS) -> dict[str, AxisEncoding]:
    """Encodings of a day axis, with and without the calendar's blocks."""
    months, years = month_starts(n), year_starts(n)
    sizes = [y - x for x, y in zip(months, [*months[1:], n], strict=True)]
    levels = [years, months]
    return {
        "raw": Raw(n),
        "prefix": Prefix(n),
        "anchored": Anchored(n),
        "anchored_month_first": Anchored(n, sizes=sizes),
        "anchored_month_last": Anchored(n, sizes=sizes, heads="last"),
        "local_month": Local(n, sizes=sizes),
        "nested": Nested(n),
        "nested_calendar_first": Nested(n, levels=levels),
        "nested_calendar_last": Nested(n, levels=levels, heads="last"),
    }


def cube_of(spark: SparkSession, sf_dir: str, name: str, encodings: list[str | AxisEncoding] | None = None, kernel: str = "auto") -> tuple[DataFrame, CubeSpec]:
    """An encoded cube of a named fact set, with its specification."""
    c = CUBES[name]
    spec = c.spec.with_encodings(*encodings) if encodings else c.spec
    base = b.base_cube(c.facts(spark, sf_dir), spec)
    return construct.build_cube(base, spec, kernel), spec


def selection_encodings() -> list[AxisEncoding]:
    """The four-axis choice: two hierarchical axes nested (the nation axis by region), one prefix, one left raw."""
    return [Nested(83), Nested(25, fanout=5), Prefix(50), Raw(2)]


def selection_example(n: int) -> list[AxisEncoding]:
    return [Nested(n), Nested(n), Prefix(n), Raw(2)]


def local_cube(spark: SparkSession, rows: list[list[int]] | list[int]) -> tuple[DataFrame, CubeSpec]:
    """A base cube of literal values."""
    from .domain import axes
    from .measures import Measure

    if isinstance(rows[0], int):
        spec = CubeSpec(axes(("j", len(rows))), (Measure("sum", "v", "v"),))
        data = [(j, j, v) for j, v in enumerate(rows)]
        return spark.createDataFrame(data, "addr bigint, c1 int, v_sum bigint"), spec
    m = len(rows[0])
    spec = CubeSpec(axes(("row", len(rows)), ("column", m)), (Measure("sum", "v", "v"),))
    data = [(i * m + j, i, j, v) for i, row in enumerate(rows) for j, v in enumerate(row)]
    return spark.createDataFrame(data, "addr bigint, c1 int, c2 int, v_sum bigint"), spec


def line_example(spark: SparkSession) -> DataFrame:
    """(technique, j, value, in_query, in_update) of the ten-cell array, for range 3..7 and an update of cell 4."""
    out = None
    for name, enc in {"raw": Raw(10), "prefix": Prefix(10), "anchored": Anchored(10, 3), "nested": Nested(10), "local": Local(10, sizes=[3, 4, 3])}.items():
        base, spec = local_cube(spark, LINE)
        cube = construct.build_cube(base, spec.with_encodings(enc), "window")
        need, touch = enc.needed_for(3, 7), enc.touched_by(4)
        w = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in need.items() for x in kv]), F.col("c1")), F.lit(0))
        one = cube.select(F.lit(name).alias("technique"), F.col("c1").alias("j"), F.col("v_sum").alias("value"), w.alias("in_query"), F.col("c1").isin(list(touch)).alias("in_update"))
        out = one if out is None else out.unionByName(one)
    return out


def grid_example(spark: SparkSession) -> DataFrame:
    """(c1, c2, stage1, stage2) of the nine by nine grid: blocks of three along rows, then along columns."""
    base, spec = local_cube(spark, GRID)
    one = construct.build_cube(base, spec.with_encodings(Raw(9), Anchored(9, 3)), "window").select("addr", "c1", "c2", F.col("v_sum").alias("stage1"))
    two = construct.build_cube(base, spec.with_encodings(Anchored(9, 3), Anchored(9, 3)), "window").select("addr", F.col("v_sum").alias("stage2"))
    return one.join(two, "addr").select("c1", "c2", "stage1", "stage2")


def streamed(spark: SparkSession, events: DataFrame, spec: CubeSpec, to_cells, parts: int) -> DataFrame:
    """The cells of a cube fed by a stream of `parts` files of events in the order of time, but for the second, which comes last; the last batch is run twice.

    Input, checkpoint and store are folders of their own beside other intermediate tables of the session.
    """
    from .sources.store import CubeStore, work_folder
    from .streaming import stream

    path = work_folder(spark)
    span = events.agg(F.min("ts").alias("a"), F.max("ts").alias("b")).first()
    step = (span["b"] - span["a"]) / parts
    order = [0, *range(2, parts), 1]
    for place, k in enumerate(order):
        low, high = span["a"] + step * k, span["a"] + step * (k + 1)
        part = events.where((F.col("ts") >= F.lit(low)) & ((F.col("ts") < F.lit(high)) if k < parts - 1 else F.lit(True)))
        part.coalesce(1).write.parquet(f"{path}/in/part={place:03d}")
    store = CubeStore(spark, f"{path}/cube")
    store.create(construct.encode_scatter(b.base_cube(to_cells(events.limit(0)), spec), spec), spec)
    source = stream.file_stream(spark, f"{path}/in", events.schema)
    for again in (False, True):
        if again:
            stream.forget_last_batch(spark, f"{path}/checkpoint")
        run = stream.attach(source, store, spec, to_cells, f"{path}/checkpoint").trigger(availableNow=True).start()
        run.awaitTermination()
    return store.compacted().select("addr", *spec.coords, *spec.values)


def answer_batch(cube: DataFrame, spec: CubeSpec, rows: list[tuple[int, ...]], **options) -> DataFrame:
    return query.range_agg_batch(cube, spec, frame(cube.sparkSession, rows), **options)
