"""Registered queries: methods, baselines, measures and workloads over the given tables, each with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as sql
from . import sqlapi
from . import workloads as w
from .domain import CubeSpec, axes
from .functions import ordinals as o
from .measures import Measure
from .operators import advisor, baselines, construct, costs, query, update
from .operators.base import base_cube, densify, grid, places
from .sources import cube_format, facts, store
from .sources.facts import CUBES, table
from .streaming import stream
from .techniques.core import Anchored, Local, Nested, Prefix, Raw, averaging, bit_tree, encoding_from_hierarchy

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def register(name: str, run: Query, text: str | None) -> None:
    _queries[name] = run
    if text is not None:
        _sql[name] = text


def query_of(text: str | None, name: str | None = None):
    def keep(f: Query) -> Query:
        register(name or f.__name__, f, text)
        return f

    return keep


def placed(spark: SparkSession, d: str, name: str) -> DataFrame:
    return CUBES[name].facts(spark, d)


def base_of(spark: SparkSession, d: str, name: str, spec: CubeSpec | None = None) -> DataFrame:
    return base_cube(placed(spark, d, name), spec or CUBES[name].spec)


SHAPES = {k: c.spec.shape for k, c in CUBES.items()}
C1M = CubeSpec(axes(("region", 5), ("order_month", 80)), CUBES["c1"].spec.measures)


def c1_by_month(spark: SparkSession, d: str) -> DataFrame:
    """The facts of c1 with months for days."""
    df = placed(spark, d, "c1")
    day = F.date_add(F.lit(facts.ORIGIN).cast("date"), F.col("c2"))
    return df.select("c1", o.month(day, facts.ORIGIN_YEAR).alias("c2"), "v")


def _enc_sql(name: str, n: int) -> tuple:
    """A registered encoding with its default parameter, for SQL."""
    p = {"anchored": lambda: Anchored(n).s, "local": lambda: Local(n).t}.get(name, lambda: 0)()
    return (name, p)


# base cubes and encoded cells

register("base_c1", lambda s, d: base_of(s, d, "c1").select("c1", "c2", "v_sum", "v_cnt"), sql.base_sql(sql.FACTS["c1"], 2))
register("dense_c1", lambda s, d: densify(base_of(s, d, "c1"), CUBES["c1"].spec), sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("raw",)] * 2))


def _cells(cube: str, encs: list[str], kernel: str = "auto") -> Query:
    return lambda s, d: w.cube_of(s, d, cube, encs, kernel)[0]


for _e in ("raw", "prefix", "anchored", "nested", "local"):
    register(f"c1_{_e}_cells", _cells("c1", [_e, _e]), sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [_enc_sql(_e, n) for n in SHAPES["c1"]]))
    register(f"c3_{_e}_cells", _cells("c3", [_e], "window"), sql.cells_sql(sql.FACTS["c3"], SHAPES["c3"], [_enc_sql(_e, 2500)]))
register("c1_mixed_cells", _cells("c1", ["prefix", "anchored"], "window"), sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("prefix",), _enc_sql("anchored", 2405)]))
for _k in ("window", "scan", "tile"):
    register(f"kernel_{_k}_c4", _cells("c4", ["nested", "local", "prefix"], _k), sql.cells_sql(sql.FACTS["c4"], SHAPES["c4"], [("nested",), _enc_sql("local", 25), ("prefix",)]))


@query_of(sql.cells_sql(sql.FACTS["c4"], SHAPES["c4"], [("nested",), _enc_sql("local", 25), ("prefix",)]))
def kernel_scatter_c4(s, d):
    cube, spec = w.cube_of(s, d, "c4", ["nested", "local", "prefix"], "scatter")
    return densify(cube, spec)


@query_of(sql.cells_sql(sql.FACTS["c4"], SHAPES["c4"], [("nested",), _enc_sql("local", 25), ("prefix",)]))
def axis_order_c4(s, d):
    """The same cube with its axes encoded in another order."""
    spec = CUBES["c4"].spec.with_encodings("nested", "local", "prefix")
    return construct.build_cube(base_of(s, d, "c4"), spec, "window", order=[2, 0, 1])


register("bit_tree_c3", _cells("c3", ["bit_tree"], "window"), sql.cells_sql(sql.FACTS["c3"], SHAPES["c3"], [("bit_tree",)]))


# Five blocks of five nations, then running sums among the other four of each: the same runs as anchored blocks of five.
@query_of(sql.cells_sql(sql.FACTS["c2"], SHAPES["c2"], [("nested",), ("anchored", 5), ("prefix",), ("raw",)]))
def c2_selection_cells(s, d):
    """The four-axis choice: all 207,500 cells."""
    return w.cube_of(s, d, "c2", w.selection_encodings())[0]


def _calendar(kind: str, heads: str) -> Query:
    """c3 with blocks from the hierarchy of years and months."""
    levels = [w.year_starts(2500), w.month_starts(2500)]
    return lambda s, d: w.cube_of(s, d, "c3", [encoding_from_hierarchy(kind, 2500, levels if kind == "nested" else levels[1:], heads)])[0]


for _e, _kind, _heads in (("anchored_month_first", "anchored", "first"), ("anchored_month_last", "anchored", "last"), ("local_month", "local", "first"), ("nested_calendar_first", "nested", "first"), ("nested_calendar_last", "nested", "last")):
    register(f"c3_{_e}_cells", _calendar(_kind, _heads), sql.cells_sql(sql.FACTS["c3"], SHAPES["c3"], [(_e,)]))


# queries

Q1, Q2, Q4, Q12 = w.q_c1(), w.q_mixed(SHAPES["c2"], 60), w.q_mixed(SHAPES["c4"], 200), w.q_mixed(SHAPES["c12"], 100)
BOX = [(1, 3), (100, 700)]
PRODUCTION_C1 = ["prefix", "anchored"]


@query_of(sql.box_sql(sql.FACTS["c1"], BOX))
def range_c1_single(s, d):
    return query.range_agg(*w.cube_of(s, d, "c1", PRODUCTION_C1), BOX)


@query_of(sql.box_sql(sql.FACTS["c1"], [(0, 3), (0, 1234)]))
def prefix_c1(s, d):
    return query.prefix_agg(*w.cube_of(s, d, "c1", PRODUCTION_C1), (3, 1234))


@query_of(sql.box_sql(sql.FACTS["c1"], [(2, 2), (500, 500)]))
def cell_c1(s, d):
    return query.cell_value(*w.cube_of(s, d, "c1", ["anchored", "nested"]), (2, 500))


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1))
def range_c1_batch(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c1", PRODUCTION_C1), Q1)


@query_of(sql.batch_sql(sql.FACTS["c2"], 4, Q2))
def range_c2_batch(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c2", w.selection_encodings()), Q2)


@query_of(sql.batch_sql(f"SELECT * FROM ({sql.FACTS['c4']})", 3, Q4))
def range_c4_batch(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c4", ["local", "nested", "prefix"]), Q4)


@query_of(sql.batch_sql(sql.FACTS["c12"], 3, Q12))
def range_c12_batch(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c12", ["local", "prefix", "anchored"]), Q12)


@query_of(sql.box_sql(sql.FACTS["c1"], BOX, "CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum, count(v) AS v_cnt"))
def scan_c1(s, d):
    return baselines.scan_range_agg(placed(s, d, "c1"), CUBES["c1"].spec, BOX)


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1, "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum, count(f.v) AS v_cnt"))
def base_range_c1_batch(s, d):
    return baselines.base_range_agg_batch(base_of(s, d, "c1"), CUBES["c1"].spec, w.frame(s, Q1))


@query_of(sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("raw",)] * 2))
def decode_c1(s, d):
    return construct.decode_cube(*w.cube_of(s, d, "c1", ["anchored", "nested"]))


@query_of(f"SELECT c1, {sql.SUMS['v_sum']} AS v_sum, count(*) AS v_cnt, CAST(sum(v) AS DOUBLE) / count(*) AS v_avg FROM ({sql.FACTS['c1']}) WHERE c2 BETWEEN 300 AND 1500 GROUP BY c1")
def group_region_over_dates(s, d):
    return query.range_group(*w.cube_of(s, d, "c1", PRODUCTION_C1), [0], [(0, 4), (300, 1500)])


@query_of(f"SELECT g.c2, CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum, count(v) AS v_cnt, CAST(sum(v) AS DOUBLE) / nullif(count(v), 0) AS v_avg FROM (SELECT i::INT AS c2 FROM range(80) t(i)) g LEFT JOIN (SELECT * FROM ({sql.FACTS['c1m']}) WHERE c1 BETWEEN 1 AND 3) f USING (c2) GROUP BY g.c2")
def group_month_over_regions(s, d):
    spec = C1M.with_encodings("prefix", "nested")
    cube = construct.build_cube(base_cube(c1_by_month(s, d), spec), spec)
    return query.range_group(cube, spec, [1], [(1, 3), (0, 79)])


# measures

@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1, "count(f.v) AS n_cnt"))
def count_c1(s, d):
    spec = CubeSpec(CUBES["c1"].spec.axes, (Measure("count", None, "n"),)).with_encodings(*PRODUCTION_C1)
    return w.answer_batch(construct.build_cube(base_of(s, d, "c1", spec), spec), spec, Q1)


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1, "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum, count(f.v) AS v_cnt, CAST(sum(f.v) AS DOUBLE) / nullif(count(f.v), 0) AS v_avg"))
def avg_c1(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c1", ["nested", "anchored"]), Q1)


Q5 = w.q_mixed(SHAPES["c5"], 120)


@query_of(sql.batch_sql(f"SELECT * FROM ({sql.FACTS['c5']})", 2, Q5))
def avg_c5_negative(s, d):
    return w.answer_batch(*w.cube_of(s, d, "c5", ["anchored", "local"]), Q5)


@query_of(f"SELECT CAST(sum(v) AS BIGINT) AS v_sum, CAST(sum(v::HUGEINT * v) AS VARCHAR) AS v_sqr, count(*) AS v_cnt FROM ({sql.FACTS['c1']}) WHERE c1 BETWEEN 1 AND 3 AND c2 BETWEEN 100 AND 700")
def var_c1(s, d):
    """Sums, squares and count of a box: the parts of its variance, exact."""
    spec = CubeSpec(CUBES["c1"].spec.axes, (Measure("var", "v", "v"),)).with_encodings(*PRODUCTION_C1)
    return query.range_agg(construct.build_cube(base_of(s, d, "c1", spec), spec, "window"), spec, BOX).select("v_sum", F.col("v_sqr").cast("string").alias("v_sqr"), "v_cnt")


Q3 = [(i, x, y) for i, (x, y) in enumerate(w.spans(2500))]


@query_of(sql.batch_sql(sql.FACTS["c3"], 1, Q3, "coalesce(bit_xor(f.v), 0)::BIGINT AS v_xor"))
def xor_c3(s, d):
    spec = CubeSpec(CUBES["c3"].spec.axes, (Measure("xor", "v", "v"),)).with_encodings("anchored")
    return w.answer_batch(construct.build_cube(base_of(s, d, "c3", spec), spec), spec, Q3)


@query_of(sql.batch_sql(sql.FACTS["c3"], 1, Q3, "(coalesce(sum(f.v), 0) % 1009)::BIGINT AS v_mod"))
def mod_sum_c3(s, d):
    spec = CubeSpec(CUBES["c3"].spec.axes, (Measure("mod_sum", "v", "v", modulus=1009),)).with_encodings("nested")
    return w.answer_batch(construct.build_cube(base_of(s, d, "c3", spec), spec), spec, Q3)


@query_of(sql.batch_sql(sql.FACTS["c3"], 1, Q3, "CAST(coalesce(sum(f.v), 0) AS VARCHAR) AS v_sum"))
def wide_sum_c3(s, d):
    """Sums as decimal(38,0), for totals that may leave a bigint."""
    spec = CubeSpec(CUBES["c3"].spec.axes, (Measure("sum", "v", "v", wide=True),)).with_encodings("prefix")
    got = w.answer_batch(construct.build_cube(base_of(s, d, "c3", spec), spec, "window"), spec, Q3)
    return got.select("qid", F.col("v_sum").cast("string").alias("v_sum"))


# updates

POINTS = [((0, 0), 1, 0), ((4, 2404), -2, 1), ((2, 49), 1_000_000, 0), ((2, 50), 7, 1), ((2, 1200), -3, 0), ((2, 1200), 10, 0)]


def _point_base_sql() -> str:
    rows = ", ".join(f"({a}, {b}, {v}, {n})" for (a, b), v, n in POINTS)
    return f"SELECT c1, c2, CAST(sum(v_sum) AS BIGINT) AS v_sum, CAST(sum(v_cnt) AS BIGINT) AS v_cnt FROM ({sql.base_sql(sql.FACTS['c1'], 2)} UNION ALL SELECT * FROM (VALUES {rows}) t(c1, c2, v_sum, v_cnt)) GROUP BY c1, c2"


@query_of(sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("prefix",), _enc_sql("anchored", 2405)], base=_point_base_sql()))
def update_point_c1(s, d):
    cube, spec = w.cube_of(s, d, "c1", PRODUCTION_C1, "window")
    for cell, v, n in POINTS:
        cube = update.apply_delta(cube, spec, cell, {"v_sum": v, "v_cnt": n})
    return update.compact(cube, spec)


@query_of(sql.box_sql(sql.FACTS["c1"], BOX, "CAST(sum(v) AS BIGINT) - CAST(sum(CASE WHEN c1 = 2 AND c2 = 300 THEN v ELSE 0 END) AS BIGINT) + 12345 AS v_sum"))
def set_cell_c1(s, d):
    spec0 = CUBES["c1"].spec.with_encodings(*PRODUCTION_C1)
    cube, spec = w.cube_of(s, d, "c1", PRODUCTION_C1)
    return query.range_agg(update.set_cell(cube, spec0, (2, 300), {"v_sum": 12345}), spec, BOX).select("v_sum")


def _held_out(s, d) -> tuple[DataFrame, DataFrame]:
    """Cells of c1 of nine tenths of the orders, and of the tenth held out."""
    orders = table(s, d, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    people = table(s, d, "customer", "c_custkey", "c_nationkey").join(F.broadcast(table(s, d, "nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    df = orders.join(people, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.col("n_regionkey").alias("c1"), o.day(F.col("o_orderdate"), facts.ORIGIN).alias("c2"), o.cents(F.col("o_totalprice")).alias("v"))
    held = F.col("o_orderkey") % 10 == 0
    spec = CUBES["c1"].spec
    return base_cube(df.where(~held), spec), base_cube(df.where(held), spec)


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1))
def update_batch_orders_c1(s, d):
    """A tenth of the orders comes as an overnight batch: a layer beside the cube of the others answers as a rebuild would."""
    old, new = _held_out(s, d)
    spec = CUBES["c1"].spec.with_encodings(*PRODUCTION_C1)
    return w.answer_batch(update.apply_batch(construct.build_cube(old, spec), spec, new), spec, Q1)


@query_of(sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("nested",), ("nested",)]))
def update_layers_compacted_c1(s, d):
    old, new = _held_out(s, d)
    spec = CUBES["c1"].spec.with_encodings("nested", "nested")
    layers = construct.build_cube(old, spec, "window").unionByName(update.fan_out(new, spec))
    return update.compact(layers, spec)


@query_of(sql.cells_sql(f"SELECT * FROM ({sql.FACTS['c1']}) WHERE o_orderkey % 10 <> 0", SHAPES["c1"], [("anchored", Anchored(5).s), _enc_sql("anchored", 2405)]))
def retract_c1(s, d):
    """A batch applied and taken back leaves the cube as it was."""
    old, new = _held_out(s, d)
    spec = CUBES["c1"].spec.with_encodings("anchored", "anchored")
    cube = update.apply_batch(construct.build_cube(old, spec, "window"), spec, new)
    back = new.select(*spec.coords, *[(-F.col(v)).alias(v) for v in spec.values])
    return update.compact(update.apply_batch(cube, spec, back), spec)


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1))
def store_layers_c1(s, d):
    """A cube in a store: nine tenths of the orders as its first layer, the tenth held out appended as another, both compacted, its first tile written anew from all orders; then asked from the files."""
    old, new = _held_out(s, d)
    spec = CUBES["c1"].spec.with_encodings(*PRODUCTION_C1)
    held = store.CubeStore(s, f"{store.work_folder(s)}/cube", tile=4096)
    held.create(construct.build_cube(old, spec), spec)
    held.append(update.layer_of(new, spec))
    held.compact()
    again = w.cube_of(s, d, "c1", PRODUCTION_C1)[0].where(F.col("addr") < 4096)
    held.overwrite_tiles(again, held.layers()[0])
    return w.answer_batch(held.read(), held.spec, Q1)


DAYS = CubeSpec(axes(("order_day", 2405)), (Measure("count", None, "n"),))
DAYS_SQL = "SELECT datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS c1 FROM orders"


def _order_days(s, d) -> DataFrame:
    return table(s, d, "orders", "o_orderdate").select(o.day(F.col("o_orderdate"), facts.ORIGIN).alias("c1"))


@query_of(
    f"WITH x AS (SELECT l.j, l.lo, count(t.j)::INT AS updates FROM ({sql.lo_sql('anchored', 2405, 49)}) l JOIN ({sql.lo_sql('anchored', 2405, 49)}) t ON l.j BETWEEN t.lo AND t.j WHERE l.j BETWEEN 900 AND 1100 GROUP BY l.j, l.lo) "
    f"SELECT j, lo, updates, coalesce(sum(k), 0)::BIGINT AS orders FROM x LEFT JOIN (SELECT c1, count(*) AS k FROM ({DAYS_SQL}) GROUP BY c1) ON c1 BETWEEN lo AND j GROUP BY ALL"
)
def axis_source(s, d):
    """Stored cells of the axis of order days from the data source, with a range filter pushed into its reader, beside the orders that each holds."""
    cube_format.register(s)
    got = s.read.format("axiscube").options(encoding="anchored", n="2405", s="49").load()
    got = got.where((F.col("j") >= 900) & (F.col("j") <= 1100)).select("j", "lo", F.col("updates").cast("int").alias("updates"))
    spec = DAYS.with_encodings(Anchored(2405, 49))
    cube = construct.build_cube(base_cube(_order_days(s, d), spec), spec).select(F.col("c1").alias("_j"), "n_cnt")
    return got.join(cube, F.col("j") == F.col("_j"), "left").select("j", "lo", "updates", F.coalesce("n_cnt", F.lit(0)).alias("orders"))


# competitors

def _both(encs: list, direct: Callable[[DataFrame, CubeSpec], DataFrame]) -> Query:
    def run(s, d):
        spec = CUBES["c4"].spec.with_encodings(*encs)
        base = base_of(s, d, "c4")
        one = construct.build_cube(base, spec).select("addr", *spec.coords, F.col("v_sum").alias("composed"))
        two = direct(base, spec).select(F.col("addr").alias("_a"), F.col("v_sum").alias("direct"))
        return one.join(two, one["addr"] == two["_a"]).drop("_a")

    return run


for _e, _f in (("prefix", baselines.direct_prefix), ("anchored", baselines.direct_anchored), ("nested", baselines.direct_nested)):
    register(f"c4_{_e}_direct_vs_composed", _both([_e] * 3, _f), sql.direct_sql(sql.FACTS["c4"], SHAPES["c4"], [_enc_sql(_e, n) for n in SHAPES["c4"]], doubled=True))
register("rect2_c4", lambda s, d: baselines.rect_cube(base_of(s, d, "c4"), CUBES["c4"].spec.with_encodings("local", "local", "local"), 2), sql.cells_sql(sql.FACTS["c4"], SHAPES["c4"], [_enc_sql("local", n) for n in SHAPES["c4"]]))
register("rect2_c5", lambda s, d: baselines.rect_cube(base_of(s, d, "c5"), CUBES["c5"].spec.with_encodings("local", "local"), 2), sql.cells_sql(sql.FACTS["c5"], SHAPES["c5"], [_enc_sql("local", n) for n in SHAPES["c5"]]))
register("rect1_c4", lambda s, d: baselines.rect_cube(base_of(s, d, "c4"), CUBES["c4"].spec, 1), sql.cells_sql(sql.FACTS["c4"], SHAPES["c4"], [("raw",)] * 3))
BASES = [(5, 5), (1, 5)]


def _band_sql(bases: list[tuple[int, ...]]) -> str:
    """Cells of height 2: the sum from the origin, less that at the parent where the lowest digits are not all zero."""
    low = [b[0] for b in bases]
    p = sql.direct_sql(sql.FACTS["c5"], SHAPES["c5"], [("prefix",), ("prefix",)])
    root = " AND ".join(f"p.c{i + 1} % {b} = 0" for i, b in enumerate(low))
    on = " AND ".join(f"u.c{i + 1} = p.c{i + 1} - p.c{i + 1} % {b}" for i, b in enumerate(low))
    return f"WITH p AS MATERIALIZED ({p}) SELECT p.addr, p.c1, p.c2, (p.v_sum - CASE WHEN {root} THEN 0 ELSE u.v_sum END)::BIGINT AS v_sum, (p.v_cnt - CASE WHEN {root} THEN 0 ELSE u.v_cnt END)::BIGINT AS v_cnt FROM p JOIN p u ON {on}"


@query_of(_band_sql(BASES))
def band_c5_cells(s, d):
    return baselines.Bands(CUBES["c5"].spec, BASES).cube(base_of(s, d, "c5"))


@query_of(sql.batch_sql(f"SELECT * FROM ({sql.FACTS['c5']})", 2, Q5, "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum, count(f.v) AS v_cnt"))
def band_c5_batch(s, d):
    bands = baselines.Bands(CUBES["c5"].spec, [(5, 5), (5, 1)])
    return bands.range_agg_batch(bands.cube(base_of(s, d, "c5")), w.frame(s, Q5))


@query_of(sql.cells_sql(sql.FACTS["c5"], SHAPES["c5"], [("prefix",), ("prefix",)]))
def band_height1_eq_prefix(s, d):
    return baselines.Bands(CUBES["c5"].spec, [(25,), (5,)]).cube(base_of(s, d, "c5"))


@query_of(f"WITH RECURSIVE {sql.band_ctes(SHAPES['c5'], BASES)} SELECT u.c1 AS u1, u.c2 AS u2, c.addr, c.c1, c.c2, u.v_sum, u.v_cnt FROM ({sql.base_sql(sql.FACTS['c5'], 2)}) u JOIN g c ON u.c1 <= c.c1 AND u.c2 <= c.c2 WHERE c.paddr IS NULL OR NOT (u.c1 <= c.p1 AND u.c2 <= c.p2)")
def band_touched_c5(s, d):
    """The cells that the customers of each source cell change in a band cube, and by how much; those of (1, 0) and (7, 0), which are no multiples of the lowest base, change all of the other axis."""
    return baselines.Bands(CUBES["c5"].spec, BASES).fan_out(base_of(s, d, "c5"))


# Grids with bases low to high.
BAND_GRIDS = [
    ((8, 8), [(2, 2, 2)] * 2),
    ((8, 8), [(2, 4)] * 2),
    ((8, 8), [(4, 2)] * 2),
    ((9, 9), [(3, 3)] * 2),
    ((4, 4, 4), [(2, 2)] * 3),
    ((25, 5), [(5, 5), (1, 5)]),
    ((25, 5), [(5, 5), (5, 1)]),
    ((8, 8), [(8,)] * 2),
]


def _bound(shape: tuple[int, ...], bases: list[tuple[int, ...]]) -> int:
    """The largest face across an axis whose lowest base exceeds one."""
    cells = reduce(lambda a, b: a * b, shape)
    return max((cells // n for n, b in zip(shape, bases, strict=True) if b[0] > 1), default=0) if len(bases[0]) > 1 else 0


def _grid_spec(shape: tuple[int, ...]) -> CubeSpec:
    return CubeSpec(axes(*[(f"a{i}", n) for i, n in enumerate(shape)]), (Measure("sum", "v", "v"),))


def _bands_sql() -> str:
    out = []
    for shape, bases in BAND_GRIDS:
        at, low, high = (sql.address([c.format(i=i + 1, n=n) for i, n in enumerate(shape)], shape) for c in ("c{i} % {n}", "lo{i}", "hi{i}"))
        got = (
            f"(WITH RECURSIVE {sql.band_ctes(shape, bases)}, held AS MATERIALIZED (SELECT {at} AS addr, count(*) AS facts FROM ({sql.FACTS['c4']}) GROUP BY 1), "
            f"asked AS (SELECT reads, a.facts::HUGEINT * b.facts AS w FROM boxes JOIN reads USING (bid) JOIN held a ON a.addr = {low} JOIN held b ON b.addr = {high}), q AS (SELECT max(reads)::BIGINT AS q, sum(reads * w)::DOUBLE / sum(w)::DOUBLE AS qa FROM asked) "
            "SELECT q, qa, max(k)::BIGINT AS u, sum(k * facts::HUGEINT)::DOUBLE / sum(facts)::DOUBLE AS ua FROM ups JOIN held USING (addr), q GROUP BY q, qa)"
        )
        out.append(f"SELECT '{'x'.join(map(str, shape))}' AS grid, '{bases}' AS bases, q AS worst_query, qa AS avg_query, {2 ** len(shape) * len(bases[0])}::BIGINT AS query_bound, u AS worst_update, ua AS avg_update, {_bound(shape, bases)}::BIGINT AS update_bound, u >= {_bound(shape, bases)} AS holds FROM {got}")
    return " UNION ALL ".join(out)


@query_of(_bands_sql())
def band_costs(s, d):
    """Counted costs of hierarchical bands beside their bounds, by the parts of c4 folded into small grids: each part changes its cell, and each two ask for the box from one's cell to the other's. holds: a part's change costs the bound at least."""
    every = [baselines.Bands(_grid_spec(shape), bases) for shape, bases in BAND_GRIDS]
    at = [F.struct(F.lit(g).alias("g"), b.spec.addr(_folded(b.spec)).alias("addr")) for g, b in enumerate(every)]
    held = placed(s, d, "c4").select(F.explode(F.array(*at)).alias("_at")).groupBy("_at.g", "_at.addr").agg(F.count("*").cast("decimal(19,0)").alias("facts"))
    boxes = [(g, *b.spec.ends(box), len(b.needed_for(box))) for g, b in enumerate(every) for box in b.boxes()]
    reads = s.createDataFrame(boxes, "g int, low bigint, high bigint, reads bigint")
    low, high = (held.select("g", F.col("addr").alias(e), F.col("facts").alias(f"_{e}")) for e in ("low", "high"))
    asked = reads.join(low, ["g", "low"]).join(high, ["g", "high"]).withColumn("w", F.col("_low") * F.col("_high"))
    q = asked.groupBy("g").agg(F.max("reads").alias("worst_query"), costs.weighted("reads", "w").alias("avg_query"))
    changed = s.createDataFrame([(g, b.spec.place_of(u), k) for g, b in enumerate(every) for u, k in b.update_costs().items()], "g int, addr bigint, changed bigint")
    u = changed.join(held, ["g", "addr"]).groupBy("g").agg(F.max("changed").alias("worst_update"), costs.weighted("changed", "facts").alias("avg_update"))
    rows = [(g, "x".join(map(str, b.spec.shape)), str(b.bases), 2**b.spec.d * b.height, b.lower_bound()) for g, b in enumerate(every)]
    bounds = s.createDataFrame(rows, "g int, grid string, bases string, query_bound bigint, update_bound bigint")
    holds = (F.col("worst_update") >= F.col("update_bound")).alias("holds")
    return bounds.join(q, "g").join(u, "g").select("grid", "bases", "worst_query", "avg_query", "query_bound", "worst_update", "avg_update", "update_bound", holds)


# Grids on which band cubes and their composed rival are built of the same parts: prefix sums on all axes but two, anchored sums on these.
RIVALS = [((16, 16), [(4, 4)] * 2), ((9, 9), [(3, 3)] * 2), ((4, 4, 4), [(2, 2)] * 3)]


def _rival(shape: tuple[int, ...]) -> list:
    return [Prefix(n) for n in shape[:-2]] + [Anchored(n) for n in shape[-2:]]


def _folded(spec: CubeSpec, source: str = "c") -> list:
    """Coordinates of c4 folded into a smaller grid."""
    return [F.pmod(F.col(f"{source}{i + 1}"), F.lit(n)).cast("int").alias(f"c{i + 1}") for i, n in enumerate(spec.shape)]


def _rivals_sql() -> str:
    out = []
    for shape, bases in RIVALS:
        d, n = len(shape), shape[0]
        encs = [(e.name, e.n, getattr(e, "s", 0) or 0) for e in _rival(shape)]
        facts_ = f"SELECT {', '.join(f'(c{i + 1} % {k})::INT AS c{i + 1}' for i, k in enumerate(shape))}, v FROM ({sql.FACTS['c4']})"
        inside = " AND ".join(f"f.c{i + 1} BETWEEN x.lo{i + 1} AND x.hi{i + 1}" for i in range(d))
        costs_ = " * ".join(f"(SELECT {{0}} FROM rival WHERE k = {i})" for i in range(d))
        rival = " UNION ALL ".join(f"SELECT {i} AS k, worst_query AS q, worst_update AS u FROM ({sql.costs_sql([e])})" for i, e in enumerate(encs))
        answers = f"SELECT sum(f.v)::BIGINT FROM boxes x JOIN (SELECT {', '.join(f'c{i + 1}' for i in range(d))}, sum(v) AS v FROM ({facts_}) GROUP BY ALL) f ON {inside}"
        out.append(
            f"(WITH RECURSIVE {sql.band_ctes(shape, bases)}, rival AS MATERIALIZED ({rival}) SELECT '{'x'.join(map(str, shape))}' AS grid, (SELECT count(*) FROM boxes)::BIGINT AS boxes, ({answers}) AS band_answers, ({answers}) AS rival_answers, "
            f"(SELECT max(reads) FROM reads)::BIGINT AS band_query, ({costs_.format('q')})::BIGINT AS rival_query, (SELECT max(k) FROM ups)::BIGINT AS band_update, ({costs_.format('u')})::BIGINT AS rival_update, "
            f"{2 ** (d + 1)}::BIGINT AS band_query_form, {2 ** (d + 2)}::BIGINT AS rival_query_form, {n ** (d - 1)}::BIGINT AS band_update_bound, {4 * n ** (d - 1)}::BIGINT AS rival_update_form)"
        )
    return " UNION ALL ".join(out)


@query_of(_rivals_sql())
def band_beside_rival(s, d):
    """Band cubes of height two and their composed rival, built on the same grids and asked all boxes: the sums of their answers, and the most cells that a box reads and a change of a cell changes, counted."""
    out = None
    for shape, bases in RIVALS:
        spec = _grid_spec(shape)
        mine = spec.with_encodings(*_rival(shape))
        base = base_cube(placed(s, d, "c4").select(*_folded(spec), "v"), spec)
        bands = baselines.Bands(spec, bases)
        boxes = s.range(1)
        for i, n in enumerate(shape):
            boxes = boxes.withColumn(f"lo{i + 1}", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn(f"hi{i + 1}", F.explode(F.sequence(F.col(f"lo{i + 1}"), F.lit(n - 1))))
        qid = reduce(lambda a, b: a * 1000 + b, [F.col(f"{e}{i + 1}").cast("long") for i in range(spec.d) for e in ("lo", "hi")])
        boxes = boxes.withColumn("qid", qid).drop("id")
        one = bands.range_agg_batch(bands.cube(base), boxes, costs=True).agg(F.count("*").alias("boxes"), F.sum("v_sum").alias("band_answers"), F.max("cells").alias("band_query"))
        two = query.range_agg_batch(construct.build_cube(base, mine), mine, boxes, finish=False, costs=True).agg(F.sum("v_sum").alias("rival_answers"), F.max("cells").alias("rival_query"))
        three, four = _most_changed(s, spec, bands).withColumnRenamed("most", "band_update"), _most_changed(s, mine, None).withColumnRenamed("most", "rival_update")
        k, n = spec.d, shape[0]
        forms = {"band_query_form": 2 ** (k + 1), "rival_query_form": 2 ** (k + 2), "band_update_bound": n ** (k - 1), "rival_update_form": 4 * n ** (k - 1)}
        row = one.crossJoin(two).crossJoin(three).crossJoin(four).select(F.lit("x".join(map(str, shape))).alias("grid"), "boxes", "band_answers", "rival_answers", "band_query", "rival_query", "band_update", "rival_update", *[F.lit(v).cast("bigint").alias(c) for c, v in forms.items()])
        out = row if out is None else out.unionByName(row)
    return out


def _most_changed(s, spec: CubeSpec, bands: baselines.Bands | None) -> DataFrame:
    """(most): the most stored cells that a change of one source cell changes, counted over all cells of a small grid."""
    cells = grid(s, spec)
    if bands is None:
        for c, e in zip(spec.coords, spec.encodings, strict=True):
            cells = cells.withColumn(f"_{c}", F.explode(e.touched_expr(F.col(c))))
        return cells.groupBy("addr").count().agg(F.max("count").alias("most"))
    parents = bands.parent_exprs([F.col(c) for c in spec.coords])
    cells = cells.withColumns({f"p{i}": p for i, p in enumerate(parents)})
    for c in spec.coords:
        cells = cells.withColumn(f"u_{c}", F.explode(F.sequence(F.lit(0), F.col(c))))
    in_parent = reduce(lambda a, b: a & b, [F.col(f"u_{c}") <= F.col(f"p{i}") for i, c in enumerate(spec.coords)])
    return cells.where(F.col("p0").isNull() | ~in_parent).groupBy(*[f"u_{c}" for c in spec.coords]).count().agg(F.max("count").alias("most"))


@query_of(
    f"WITH r AS ({sql.box_grid_sql(SHAPES['c9'])}) SELECT r.*, CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum, count(v) AS v_cnt FROM r LEFT JOIN ({sql.FACTS['c9']}) f ON f.c1 BETWEEN lo1 AND hi1 AND f.c2 BETWEEN lo2 AND hi2 GROUP BY ALL"
)
def allpairs_c9(s, d):
    """The answers to all boxes of two axes, stored."""
    return baselines.build_all_pairs(base_of(s, d, "c9"), CUBES["c9"].spec)


@query_of(f"WITH b AS ({sql.base_sql(sql.FACTS['c10'], 1, {'v_cnt': 'count(*)'})}), r AS (SELECT x.i::INT AS lo1, y.i::INT AS hi1 FROM range(32) x(i) JOIN range(32) y(i) ON x.i <= y.i) SELECT lo1, hi1, CAST(coalesce(sum(v_cnt), 0) AS BIGINT) AS v_cnt FROM r LEFT JOIN b ON c1 BETWEEN lo1 AND hi1 GROUP BY lo1, hi1")
def allpairs_c10(s, d):
    return baselines.build_all_pairs(base_of(s, d, "c10"), CUBES["c10"].spec)


@query_of(f"SELECT qid, CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum FROM {sql.queries_values([(i, x, y) for i, (x, y) in enumerate((x, y) for x in range(8) for y in range(x, 8))], 1)} LEFT JOIN (SELECT floor(c1 / 313)::INT AS c1, v FROM ({sql.FACTS['c3']})) f ON c1 BETWEEN lo1 AND hi1 GROUP BY qid")
def coeff_demo(s, d):
    """Averages and differences of halves over eight bands of ship days: real weights, so answers are rounded to whole cents."""
    spec = CubeSpec(axes(("band", 8)), (Measure("sum", "v", "v"),), (averaging(8),))
    df = placed(s, d, "c3").select(o.bucket(F.col("c1"), 313).alias("c1"), "v")
    rows = [(i, x, y) for i, (x, y) in enumerate((x, y) for x in range(8) for y in range(x, 8))]
    got = w.answer_batch(construct.build_cube(base_cube(df, spec), spec), spec, rows)
    return got.select("qid", F.round("v_sum").cast("bigint").alias("v_sum"))


# costs

NS = (3, 5, 9, 10, 16, 25, 50, 64)
TABLE = [(e, n, _enc_sql(e, n)[1]) for n in NS for e in ("raw", "prefix", "anchored", "nested", "local")]


def _made(rows: list[tuple[str, int, int]]) -> list:
    kinds = {"raw": lambda n, p: Raw(n), "prefix": lambda n, p: Prefix(n), "anchored": Anchored, "nested": lambda n, p: Nested(n), "local": Local, "bit_tree": lambda n, p: bit_tree(n)}
    return [kinds[e](n, p) for e, n, p in rows]


def _counted(s, rows: list[tuple[str, int, int]]) -> DataFrame:
    got = costs.counted_costs(s, _made(rows))
    return got.withColumn("param", F.when(F.col("technique") == "nested", 0).otherwise(F.col("param")))


NAMES = {k: [a.name for a in c.spec.axes] for k, c in CUBES.items()}


def _met(held: DataFrame, rows: list[tuple[str, str, int, int]]) -> DataFrame:
    """Costs of encodings (axis, name, n, param) by the facts at places (axis, c, facts)."""
    got = costs.met_costs(held, list(zip([r[0] for r in rows], _made([r[1:] for r in rows]), strict=True)))
    return got.drop("choice").withColumn("param", F.when(F.col("technique") == "nested", 0).otherwise(F.col("param")))


def _held_of(s, d, *cubes: str) -> DataFrame:
    """(axis, c, facts) of several cubes, axes with their cubes' names before their own."""
    each = [places(placed(s, d, k), CUBES[k].spec).withColumn("axis", F.concat(F.lit(f"{k}."), F.col("axis"))) for k in cubes]
    return reduce(DataFrame.unionByName, each)


def _held_of_sql(*cubes: str) -> str:
    return sql.places_sql([(sql.FACTS[k], [f"{k}.{a}" for a in NAMES[k]]) for k in cubes])


MET_AXES = {"c5.segment": 5, "c12.discount": 11, "c2.nation": 25, "c2.quantity": 50, "c2.ship_month": 83}
NS_SQL = sql.places_sql([(f"SELECT {', '.join(f'(c1 * {n} // 2500)::INT AS c{i + 1}' for i, n in enumerate(NS))} FROM ({sql.FACTS['c3']})", [str(n) for n in NS])])
PARTS = [(str(n), e, n, p) for e, n, p in TABLE]


@query_of(sql.met_sql(PARTS, NS_SQL))
def cost_table_1d(s, d):
    """Five encodings on the ship days of line items, cut into 3 to 64 parts, by the items in each."""
    spec = CubeSpec(axes(*[(str(n), n) for n in NS]), ())
    cut = [o.part(F.col("c1"), n, 2500).alias(c) for c, n in zip(spec.coords, NS, strict=True)]
    days = s.createDataFrame(base_of(s, d, "c3").select("c1", "v_cnt").collect(), "c1 int, v_cnt bigint")  # a row a day, so that facts are not cut eight times each
    return _met(places(days.select(*cut, "v_cnt"), spec, "v_cnt"), PARTS)


LOCALS = [("half_hour", "local", 48, t) for t in range(2, 48, 3)]
HALF_HOURS_SQL = sql.places_sql([("SELECT (hour(ts) * 2 + minute(ts) // 30)::INT AS c1 FROM events", ["half_hour"])])


@query_of(sql.met_sql(LOCALS, HALF_HOURS_SQL))
def cost_local_family(s, d):
    """Local blocks of all sizes on the half hours of the day, by the events in them."""
    half = (F.hour("ts") * 2 + F.floor(F.minute("ts") / 30)).cast("int")
    return _met(places(table(s, d, "events", "ts").select(half.alias("c1")), CubeSpec(axes(("half_hour", 48)), ())), LOCALS)


AXES = [(a, e, n, _enc_sql(e, n)[1]) for a, n in MET_AXES.items() for e in ("prefix", "anchored", "nested", "local")]
register("avg_cost_axes", lambda s, d: _met(_held_of(s, d, "c5", "c12", "c2"), AXES), sql.met_sql(AXES, _held_of_sql("c5", "c12", "c2")))


SWEEP = [(e, n, _enc_sql(e, n)[1]) for n in range(3, 131) for e in ("raw", "prefix", "anchored", "nested", "local")]
register("cost_table_sweep", lambda s, d: _counted(s, SWEEP), sql.sweep_sql(SWEEP))


@query_of(sql.complete_sql(COMPLETE := [("raw", 9, 0), ("prefix", 9, 0), ("anchored", 9, 3), ("nested", 10, 0), ("local", 10, 3), ("bit_tree", 13, 0)], sql.FACTS["c3"], 2500))
def complete_encodings(s, d):
    """Whether the stored cells answer every range. Line items of each part of the ship days are encoded by themselves, as a line of a cube: no cell can hide behind another. Every range of each line is asked."""
    days = base_of(s, d, "c3")
    days = s.createDataFrame(days.select("c1", "v_sum").collect(), "c1 int, v bigint")  # a row a day; facts are scanned once
    out = None
    for (name, n, p), enc in zip(COMPLETE, _made(COMPLETE), strict=True):
        spec = CubeSpec(axes(("own", n), ("part", n)), (Measure("sum", "v", "v"),)).with_encodings(Raw(n), enc)
        at = o.part(F.col("c1"), n, 2500)
        base = base_cube(days.select(at.alias("c1"), at.alias("c2"), "v"), spec)
        boxes = s.range(n).select(F.col("id").cast("int").alias("lo1"), F.col("id").cast("int").alias("hi1"), F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("lo2"))
        boxes = boxes.withColumn("hi2", F.explode(F.sequence(F.col("lo2"), F.lit(n - 1)))).withColumn("qid", (F.col("lo1") * n + F.col("lo2")) * n + F.col("hi2"))
        got = query.range_agg_batch(construct.build_cube(base, spec), spec, boxes, finish=False).select("qid", F.col("v_sum").alias("got"))
        own = base.select(F.col("c1").alias("_k"), F.col("v_sum").alias("v"))
        asked = boxes.join(F.broadcast(own), F.col("lo1") == F.col("_k")).join(got, "qid", "left")
        right = F.coalesce("got", F.lit(0)) == F.when(F.col("_k").between(F.col("lo2"), F.col("hi2")), F.col("v")).otherwise(0)
        one = asked.agg(F.bool_and(right).alias("complete"), F.count_distinct("_k").alias("parts"), F.sum(F.coalesce("got", F.lit(0))).cast("bigint").alias("answers"))
        one = one.select(F.lit(name).alias("technique"), F.lit(n).alias("n"), F.lit(p).alias("param"), "complete", "parts", "answers").where("parts > 0")
        out = one if out is None else out.unionByName(one)
    return out


LINE_AXES = ["day", "supplier", "part", "status"]


def _lines(s, d, n: int) -> tuple[DataFrame, CubeSpec]:
    """Line items on n parts of the ship days, n classes of suppliers and of parts, and two states."""
    li = table(s, d, "lineitem", "l_shipdate", "l_suppkey", "l_partkey", "l_linestatus")
    classes = [F.pmod(F.col(k), F.lit(n)).cast("int") for k in ("l_suppkey", "l_partkey")]
    at = [o.part(o.day(F.col("l_shipdate"), facts.ORIGIN), n, 2500), *classes, (F.col("l_linestatus") == "O").cast("int")]
    return li.select(*[c.alias(f"c{i + 1}") for i, c in enumerate(at)]), CubeSpec(axes(*zip(LINE_AXES, (n, n, n, 2), strict=True)), ())


def _lines_sql(n: int) -> str:
    return f"SELECT (datediff('day', DATE '1995-01-01', l_shipdate::DATE) * {n} // 2500)::INT AS c1, (l_suppkey % {n})::INT AS c2, (l_partkey % {n})::INT AS c3, (l_linestatus = 'O')::INT AS c4 FROM lineitem"


PAIRS = [(k, [e] * k) for k in (1, 2, 3) for e in ("prefix", "anchored", "nested")] + [(k, ["prefix"] * (k - 2) + ["anchored"] * 2) for k in (2, 3)]
PAIR_NAMES = [e[0] for _, e in PAIRS[:9]] + ["prefix and two anchored"] * 2


@query_of(sql.product_sql([(f"{k}::BIGINT AS d, '{name}' AS technique", [(a, e, 16, 4 if e == "anchored" else 0) for a, e in zip(LINE_AXES, es, strict=False)]) for (k, es), name in zip(PAIRS, PAIR_NAMES, strict=True)], _lines_sql(16), LINE_AXES))
def cost_section5_pairs(s, d):
    """Costs that line items meet in cubes with 16 cells an axis: one technique on all axes, and prefix with two anchored axes."""
    kinds = {"prefix": Prefix, "anchored": Anchored, "nested": Nested}
    got = costs.product_costs(*_lines(s, d, 16), [[kinds[e](16) for e in es] for _, es in PAIRS])
    rows = [(k, name, *cost) for (k, _), name, cost in zip(PAIRS, PAIR_NAMES, got, strict=False)]
    return s.createDataFrame(rows, "d bigint, technique string, worst_query bigint, avg_query double, worst_update bigint, avg_update double")


def _example_sql() -> str:
    encs = ("nested", "nested", "prefix", "raw")
    each = [sql.product_sql([(f"{n}::BIGINT AS n", [(a, e, m, 0) for a, e, m in zip(LINE_AXES, encs, (n, n, n, 2), strict=True)])], _lines_sql(n), LINE_AXES) for n in (16, 64)]
    return f"SELECT *, (16 * log2(n) ** 2)::BIGINT AS form_query, (n * log2(n) ** 2)::BIGINT AS form_update FROM ({' UNION ALL '.join(f'SELECT * FROM ({x})' for x in each)})"


@query_of(_example_sql())
def cost_selection_example(s, d):
    """Costs that line items meet in the four-axis example, beside 16 log2(n)^2 and n log2(n)^2."""
    rows = []
    for n in (16, 64):
        k = n.bit_length() - 1
        rows += [(n, *cost, 16 * k * k, n * k * k) for cost in costs.product_costs(*_lines(s, d, n), [w.selection_example(n)])]
    return s.createDataFrame(rows, "n bigint, worst_query bigint, avg_query double, worst_update bigint, avg_update double, form_query bigint, form_update bigint")


CALENDAR = [("raw", 2405, 0), ("prefix", 2405, 0), ("anchored", 2405, Anchored(2405).s), *[(e, 2405, 0) for e in ("anchored_month_first", "anchored_month_last", "local_month", "nested", "nested_calendar_first", "nested_calendar_last")]]


@query_of(sql.workload_sql(CALENDAR, sql.calendar_work_sql(2405), sql.places_sql([(DAYS_SQL, ["order_day"])])))
def aligned_vs_unaligned_cost(s, d):
    """Cells read for whole months and for 30 days anywhere, by encodings with and without the calendar's blocks; each order changes its day's cell and asks for the ranges that it lies in."""
    return advisor.workload_costs(places(_order_days(s, d), DAYS), w.calendar_encodings(), {"months": w.aligned(), "thirty_days": w.unaligned()})


REPORT = [(f"{k}.{a.name}", a.n) for k, c in CUBES.items() for a in c.spec.axes]


def _report_sql() -> str:
    """Worst costs of all axes; raw axes by their definition, as their walks are as long as the axis."""
    rows = [(a, e, n, 2 if e == "nested" else _enc_sql(e, n)[1]) for a, n in REPORT for e in ("prefix", "anchored", "nested", "local")]
    form_q = "CASE technique WHEN 'raw' THEN n WHEN 'prefix' THEN 2 WHEN 'anchored' THEN 4 WHEN 'nested' THEN 2 * ceil(log2(n)) WHEN 'local' THEN param + 1 END"
    root = "CASE WHEN floor(sqrt(n)) ** 2 = n THEN 2 * floor(sqrt(n)) - 2 ELSE floor(2 * sqrt(n)) END"
    form_u = f"CASE technique WHEN 'raw' THEN 1 WHEN 'prefix' THEN n WHEN 'anchored' THEN {root} WHEN 'nested' THEN ceil(log2(n)) WHEN 'local' THEN (n + param - 1) // param END"
    form_q, form_u = (f"CASE WHEN n >= 3 THEN {f} END" for f in (form_q, form_u))
    raw = f"SELECT axis, 'raw' AS technique, n, 0 AS param, (max(c) - min(c) + 1)::BIGINT AS worst_query, 1::BIGINT AS worst_update FROM (VALUES {', '.join(str(x) for x in REPORT)}) s(axis, n) JOIN ({_held_of_sql(*CUBES)}) USING (axis) GROUP BY axis, n"
    met = f"SELECT axis, technique, n, param, worst_query, worst_update FROM ({sql.met_sql(rows, _held_of_sql(*CUBES))}) UNION ALL {raw}"
    return f"SELECT axis, technique, n, param, worst_query, worst_update, ({form_q})::BIGINT AS form_query, ({form_u})::BIGINT AS form_update, worst_query <= {form_q} AND worst_update <= {form_u} AS holds FROM ({met})"


@query_of(_report_sql())
def cost_report(s, d):
    """Worst costs that the facts of all cubes meet on all of their axes, beside the published forms, which start at three cells."""
    return costs.cost_report(_held_of(s, d, *CUBES), [(a, e) for a, n in REPORT for e in (Raw(n), Prefix(n), Anchored(n), Nested(n), Local(n))])


def _candidates(shape: tuple[int, ...]) -> list[list[tuple[str, int, int]]]:
    """The advisor's candidates for each axis, for SQL."""
    return [[(e.name, e.n, 0 if e.name == "nested" else costs.param(e)) for e in costs.candidates(n)] for n in shape]


@query_of(sql.tradeoff_sql(_candidates(SHAPES["c4"]), False))
def tradeoff_c4(s, d):
    """The worst (query, update) of every choice for c4, and which no other choice beats."""
    every = costs.tradeoff_table(s, [costs.candidates(n) for n in SHAPES["c4"]])
    choices = [f"choice{i + 1}" for i in range(3)]
    best = costs.pareto(every).select(*choices, F.lit(True).alias("undominated"))
    return every.join(best, choices, "left").select(*choices, "query_cost", "update_cost", F.coalesce("undominated", F.lit(False)).alias("undominated"))


C2_PLACES = sql.places_sql([(sql.FACTS["c2"], NAMES["c2"])])


@query_of(f"SELECT choice1, choice2, choice3, choice4, query_cost, update_cost, query_cost * 10.0::DOUBLE + update_cost AS cost FROM ({sql.tradeoff_sql(_candidates(SHAPES['c2']), True, C2_PLACES, NAMES['c2'])}) WHERE undominated")
def advise_c2(s, d):
    """Undominated choices for c2 with ten queries an update, by where its line items are."""
    spec = CUBES["c2"].spec
    return advisor.advise(s, spec, queries_per_update=10, met=places(placed(s, d, "c2"), spec))


@query_of(f"SELECT technique, worst_query, worst_update FROM ({sql.costs_sql([('raw', 2, 0), ('prefix', 2, 0)])})")
def tiny_axis_costs(s, d):
    """An axis of two values: encoding it gains nothing."""
    return s.createDataFrame([(e.name, e.worst_query(), e.worst_update()) for e in (Raw(2), Prefix(2))], "technique string, worst_query bigint, worst_update bigint")


def _c1_costs_sql() -> str:
    encs = [("prefix", 5, 0), ("anchored", 2405, Anchored(2405).s)]
    reads = "len(list_filter(a{i}.cells, lambda c: NOT list_contains(b{i}.cells, c))) + len(list_filter(b{i}.cells, lambda c: NOT list_contains(a{i}.cells, c)))"
    joins = " ".join(f"JOIN walks a{i} ON a{i}.e = {i} AND a{i}.y = q.hi{i + 1} JOIN walks b{i} ON b{i}.e = {i} AND b{i}.y = q.lo{i + 1} - 1" for i in range(2))
    return f"WITH {sql.walks_sql(encs)} SELECT q.qid, (({reads.format(i=0)}) * ({reads.format(i=1)}))::BIGINT AS cells FROM {sql.queries_values(Q1, 2)} {joins}"


@query_of(_c1_costs_sql())
def query_cost_c1(s, d):
    """Distinct cells read by each query of the batch, counted from its coefficient rows."""
    spec = CUBES["c1"].spec.with_encodings(*PRODUCTION_C1)
    return costs.batch_costs(query.batch_cells(w.frame(s, Q1), spec))


@query_of(f"WITH l1 AS ({sql.lo_sql('prefix', 5)}), l2 AS ({sql.lo_sql('anchored', 2405, 49)}) SELECT u.c1, u.c2, count(*) AS cells FROM (VALUES (0, 0), (2, 48), (2, 49), (4, 2404)) u(c1, c2) JOIN l1 ON u.c1 BETWEEN l1.lo AND l1.j JOIN l2 ON u.c2 BETWEEN l2.lo AND l2.j GROUP BY ALL")
def update_cost_c1(s, d):
    """Stored cells that one change makes, counted from its fan-out."""
    spec = CUBES["c1"].spec.with_encodings(*PRODUCTION_C1)
    out = None
    for cell in ((0, 0), (2, 48), (2, 49), (4, 2404)):
        change = s.createDataFrame([(*cell, 1, 1)], "c1 int, c2 int, v_sum bigint, v_cnt bigint")
        one = costs.update_fan(update.fan_out(change, spec)).select(F.lit(cell[0]).alias("c1"), F.lit(cell[1]).alias("c2"), "cells")
        out = one if out is None else out.unionByName(one)
    return out


@query_of(
    f"WITH s AS (SELECT 'anchored' AS scheme, (SELECT count(*) FROM ({sql.cells_sql(sql.FACTS['c1'], SHAPES['c1'], [_enc_sql('anchored', n) for n in SHAPES['c1']])})) AS stored, (SELECT count(*) FROM ({sql.grid_sql(SHAPES['c1'])})) AS cells "
    f"UNION ALL SELECT 'all pairs', (SELECT count(*) FROM ({sql.box_grid_sql(SHAPES['c10'])})), (SELECT count(*) FROM ({sql.grid_sql(SHAPES['c10'])}))) SELECT *, stored - cells AS overhead FROM s"
)
def storage_cost(s, d):
    """Encoded cubes store no cell more than their source; all ranges do."""
    cube, spec = w.cube_of(s, d, "c1", ["anchored", "anchored"], "window")
    pairs = baselines.build_all_pairs(base_of(s, d, "c10"), CUBES["c10"].spec)
    one = costs.storage_cells(cube, spec).select(F.lit("anchored").alias("scheme"), "stored", "cells", "overhead")
    return one.unionByName(costs.storage_cells(pairs, CUBES["c10"].spec).select(F.lit("all pairs").alias("scheme"), "stored", "cells", "overhead"))


@query_of(
    f"WITH a AS ({sql.batch_sql(sql.FACTS['c1'], 2, Q1, 'CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v')}), p AS MATERIALIZED ({sql.cells_sql(sql.FACTS['c1'], SHAPES['c1'], [('prefix',), ('prefix',)])}), "
    f"b AS (SELECT qid, sum(w * p.v_sum) AS v FROM (SELECT qid, hi1 AS x, hi2 AS y, 1 AS w FROM {sql.queries_values(Q1, 2)} UNION ALL SELECT qid, lo1 - 1, hi2, -1 FROM {sql.queries_values(Q1, 2)} UNION ALL SELECT qid, hi1, lo2 - 1, -1 FROM {sql.queries_values(Q1, 2)} "
    f"UNION ALL SELECT qid, lo1 - 1, lo2 - 1, 1 FROM {sql.queries_values(Q1, 2)}) k JOIN p ON p.c1 = k.x AND p.c2 = k.y GROUP BY qid) SELECT max(abs(a.v - b.v))::BIGINT AS max_error FROM a JOIN b USING (qid)"
)
def exactness_c1(s, d):
    """The largest difference between answers of the cube and of the base."""
    cube, spec = w.cube_of(s, d, "c1", ["nested", "local"])
    mine = w.answer_batch(cube, spec, Q1, finish=False)
    return costs.max_abs_error(mine, baselines.base_range_agg_batch(base_of(s, d, "c1"), spec, w.frame(s, Q1)), ["qid"], "v_sum")


@query_of(f"SELECT count(*)::BIGINT AS rows FROM ({sql.base_sql(sql.FACTS['c3'], 1)})")
def run_rows_c3(s, d):
    """Rows that a run of the base cube makes, as its measures say."""
    return s.createDataFrame([(costs.measure_run(base_of(s, d, "c3"))["rows"],)], "rows bigint")


# calendar workloads

MONTHS = [(i, *r) for i, r in enumerate(w.aligned())]
THIRTY = [(i, *r) for i, r in enumerate(w.unaligned())]


@query_of(sql.batch_sql(sql.FACTS["c3"], 1, MONTHS))
def monthly_aligned_sales(s, d):
    months = w.month_starts(2500)
    sizes = [b - a for a, b in zip(months, [*months[1:], 2500], strict=True)]
    return w.answer_batch(*w.cube_of(s, d, "c3", [Anchored(2500, sizes=sizes, heads="last")]), MONTHS)


@query_of(sql.batch_sql(sql.FACTS["c3"], 1, THIRTY))
def thirty_day_sales(s, d):
    levels = [w.year_starts(2500), w.month_starts(2500)]
    return w.answer_batch(*w.cube_of(s, d, "c3", [Nested(2500, levels=levels, heads="last")]), THIRTY)


@query_of(f"WITH b AS ({sql.base_sql(sql.FACTS['c3'], 1)}) SELECT g.i::INT AS ordinal, CAST(coalesce(sum(v_sum), 0) AS BIGINT) AS v_sum FROM range(2500) g(i) LEFT JOIN b ON c1 BETWEEN g.i - 29 AND g.i GROUP BY g.i")
def moving_30d_from_cube(s, d):
    return query.moving_range(*w.cube_of(s, d, "c3", ["prefix"], "window"), 0, 30).select("ordinal", "v_sum")


@query_of(f"WITH b AS ({sql.base_sql(sql.FACTS['c3'], 1)}) SELECT g.c1, CAST(sum(x.v_sum) AS BIGINT) AS v_sum FROM b g JOIN b x ON x.c1 BETWEEN g.c1 - 29 AND g.c1 GROUP BY g.c1")
def moving_30d_window(s, d):
    """The same by a range window over the base cube, where facts fall on the day."""
    b = base_of(s, d, "c3")
    lane = (F.col("c1") - F.pmod("c1", F.lit(100))).alias("lane")
    # Lanes of 100 days, each with the 29 days before it, so that no window holds the whole axis.
    lanes = b.select("c1", "v_sum", lane, F.lit(True).alias("own")).unionByName(
        b.where(F.pmod("c1", F.lit(100)) >= 71).select("c1", "v_sum", (F.col("c1") - F.pmod("c1", F.lit(100)) + 100).alias("lane"), F.lit(False).alias("own"))
    )
    span = Window.partitionBy("lane").orderBy("c1").rangeBetween(-29, 0)
    return lanes.select("c1", "own", F.sum("v_sum").over(span).alias("v_sum")).where("own").select("c1", "v_sum")


# reports around cubes

@query_of(f"SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, {sql.SUMS['v_sum']} AS v_sum FROM ({sql.FACTS['c1']}) GROUP BY ROLLUP (y, m)")
def rollup_date(s, d):
    """Totals of months, years and all, answered from a cube: one batch of boxes a level."""
    spec = C1M.with_encodings("prefix", "nested")
    cube = construct.build_cube(base_cube(c1_by_month(s, d), spec), spec)
    months = query.range_group(cube, spec, [1], [(0, 4), (0, 79)]).where("v_cnt > 0")
    return months.select((F.lit(facts.ORIGIN_YEAR) + F.floor(F.col("c2") / 12)).cast("int").alias("y"), (F.pmod("c2", F.lit(12)) + 1).cast("int").alias("m"), "v_sum").rollup("y", "m").agg(F.sum("v_sum").alias("v_sum"))


def _status(s, d) -> DataFrame:
    orders = table(s, d, "orders", "o_custkey", "o_orderstatus", "o_totalprice")
    people = table(s, d, "customer", "c_custkey", "c_nationkey").join(F.broadcast(table(s, d, "nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey"))
    return orders.join(people, F.col("o_custkey") == F.col("c_custkey")).select(F.col("n_regionkey").alias("region"), F.col("o_orderstatus").alias("status"), o.cents(F.col("o_totalprice")).alias("v"))


@query_of(f"SELECT c1 AS region, o_orderstatus AS status, {sql.SUMS['v_sum']} AS v_sum FROM ({sql.FACTS['c1']}) GROUP BY CUBE (region, status)")
def cube_region_status(s, d):
    return _status(s, d).cube("region", "status").agg(F.sum("v").alias("v_sum"))


@query_of(f"SELECT c1 AS region, o_orderstatus AS status, {sql.SUMS['v_sum']} AS v_sum, count(*) AS n FROM ({sql.FACTS['c1']}) GROUP BY GROUPING SETS ((region), (status))")
def grouping_sets_c1(s, d):
    df = _status(s, d)
    region, status = F.col("region"), F.col("status")
    return df.groupingSets([[region], [status]], region, status).agg(F.sum("v").alias("v_sum"), F.count("*").alias("n"))


@query_of("SELECT c1, " + ", ".join(f"CAST(coalesce(sum(CASE WHEN year(o_orderdate) = {y} THEN v END), 0) AS BIGINT) AS y{y}" for y in range(1995, 2002)) + f" FROM ({sql.FACTS['c1']}) GROUP BY c1")
def pivot_region_year(s, d):
    """Region by year, each number one box of the cube."""
    years = w.year_starts(2405)
    rows = [(r * 10 + i, r, r, a, b - 1) for r in range(5) for i, (a, b) in enumerate(zip(years, [*years[1:], 2405], strict=True))]
    got = w.answer_batch(*w.cube_of(s, d, "c1", PRODUCTION_C1), rows)
    flat = got.select(F.floor(F.col("qid") / 10).cast("int").alias("c1"), F.concat(F.lit("y"), F.lit(1995) + F.col("qid") % 10).alias("y"), "v_sum")
    return flat.groupBy("c1").pivot("y", [f"y{y}" for y in range(1995, 2002)]).agg(F.sum("v_sum"))


@query_of(f"SELECT c1, {sql.SUMS['v_sum']} AS v_sum FROM ({sql.FACTS['c1']}) WHERE c2 BETWEEN 365 AND 1095 GROUP BY c1 ORDER BY v_sum DESC, c1 LIMIT 3")
def topk_regions(s, d):
    got = query.range_group(*w.cube_of(s, d, "c1", PRODUCTION_C1), [0], [(0, 4), (365, 1095)])
    return got.select("c1", "v_sum").orderBy(F.desc("v_sum"), "c1").limit(3)


@query_of(f"WITH b AS ({sql.base_sql(sql.FACTS['c3'], 1)}) SELECT c1, last_value(CASE WHEN c1 % 50 < 3 THEN v_sum END IGNORE NULLS) OVER (PARTITION BY c1 // 500 ORDER BY c1 ROWS UNBOUNDED PRECEDING) AS anchor FROM b")
def asof_anchor(s, d):
    """The last value at or before each day among the first three days of blocks of 50, within spans of 500."""
    b = base_of(s, d, "c3")
    line = Window.partitionBy(F.floor(F.col("c1") / 500)).orderBy("c1").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return b.select("c1", F.last(F.when(F.col("c1") % 50 < 3, F.col("v_sum")), ignorenulls=True).over(line).alias("anchor"))


@query_of("SELECT c_custkey, c_mktsegment FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderkey % 10 = 0)")
def semi_held_out(s, d):
    held = table(s, d, "orders", "o_orderkey", "o_custkey").where("o_orderkey % 10 = 0")
    return table(s, d, "customer", "c_custkey", "c_mktsegment").join(held, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query_of("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def anti_orphans(s, d):
    return table(s, d, "customer", "c_custkey").join(table(s, d, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query_of(sql.box_sql(sql.FACTS["c1"], BOX, "CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum"))
def sql_range_c1(s, d):
    """A box by SQL: table functions give each axis's coefficients to a join."""
    cube, spec = w.cube_of(s, d, "c1", ["prefix", "nested"])
    return sqlapi.range_sql(s, cube, "v_sum", [("prefix", 5, 0), ("nested", 2405, 0)], BOX)


@query_of(sql.box_sql(sql.FACTS["c1"], BOX, "min(v) AS v_min, max(v) AS v_max, count(DISTINCT v) AS v_distinct, CAST(sum(v) AS BIGINT) AS v_sum, count(v) AS v_cnt"))
def scan_without_inverse(s, d):
    """Aggregates that cannot be undone come from the facts, beside those that can."""
    extra = [F.min("v").alias("v_min"), F.max("v").alias("v_max"), F.count_distinct("v").alias("v_distinct")]
    return baselines.scan_range_agg(placed(s, d, "c1"), CUBES["c1"].spec, BOX, extra)


@query_of(
    f"WITH b AS ({sql.base_sql(sql.FACTS['c1m'], 2)}), r AS (SELECT *, row_number() OVER (PARTITION BY c1 ORDER BY v_sum DESC, c2) AS rn, rank() OVER (PARTITION BY c1 ORDER BY v_cnt DESC) AS rk, "
    "ntile(4) OVER (PARTITION BY c1 ORDER BY c2) AS quarter, v_sum - lag(v_sum) OVER (PARTITION BY c1 ORDER BY c2) AS step, lead(v_sum) OVER (PARTITION BY c1 ORDER BY c2) AS following FROM b) "
    "SELECT c1, c2, v_sum, rn::INT AS rn, rk::INT AS rk, quarter::INT AS quarter, step::BIGINT AS step, following::BIGINT AS following FROM r WHERE rn <= 5"
)
def months_ranked(s, d):
    """The five best months of each region, with ranks, quartiles and steps from month to month."""
    spec = C1M.with_encodings("prefix", "anchored")
    cells = construct.decode_cube(construct.build_cube(base_cube(c1_by_month(s, d), spec), spec), spec).where("v_cnt > 0")
    by, line = Window.partitionBy("c1"), Window.partitionBy("c1").orderBy("c2")
    cells = cells.select(
        "c1",
        "c2",
        "v_sum",
        F.row_number().over(by.orderBy(F.desc("v_sum"), "c2")).alias("rn"),
        F.rank().over(by.orderBy(F.desc("v_cnt"))).alias("rk"),
        F.ntile(4).over(line).alias("quarter"),
        (F.col("v_sum") - F.lag("v_sum").over(line)).alias("step"),
        F.lead("v_sum").over(line).alias("following"),
    )
    return cells.where("rn <= 5")


@query_of(f"SELECT axis, technique, (SELECT count(*) FROM ({sql.grid_sql(SHAPES['c4'])})) AS rows FROM (VALUES ('size', 'nested'), ('brand', 'local'), ('type', 'prefix')) t(axis, technique)")
def construction_cost_c4(s, d):
    """Cells written by the pass of each axis, counted on the way: d times the cube in all."""
    return costs.construction_report(s, CUBES["c4"].spec.with_encodings("nested", "local", "prefix"), base_of(s, d, "c4"))


@query_of(sql.cells_sql(sql.FACTS["c1"], SHAPES["c1"], [("raw",), ("raw",)]))
def layers_union_c1(s, d):
    """Two halves of the base as layers: their union, summed, is the whole."""
    spec = CUBES["c1"].spec
    old, new = _held_out(s, d)
    return densify(update.compact(old.unionByName(new), spec), spec)


@query_of(sql.batch_sql(sql.FACTS["c1"], 2, Q1, "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum"))
def lateral_c1(s, d):
    """A batch by a lateral join: each query's corner cells are listed for its row, then met by an equi-join."""
    cube, spec = w.cube_of(s, d, "c1", ["prefix", "prefix"])
    corners = s.createDataFrame([(0, 0, 1), (0, 1, -1), (1, 0, -1), (1, 1, 1)], "a int, b int, w int")
    q = w.frame(s, Q1).alias("q")
    k1 = F.when(F.col("a") == 0, F.col("hi1").outer()).otherwise(F.col("lo1").outer() - 1)
    k2 = F.when(F.col("b") == 0, F.col("hi2").outer()).otherwise(F.col("lo2").outer() - 1)
    cells = q.lateralJoin(corners.select(k1.alias("k1"), k2.alias("k2"), "w"))
    joined = cells.join(cube, (F.col("k1") == cube["c1"]) & (F.col("k2") == cube["c2"]), "left")
    return joined.groupBy("qid").agg(F.coalesce(F.sum(F.col("v_sum") * F.col("w")), F.lit(0)).alias("v_sum"))


# streams, other tables, dimensions

@query_of(sql.cells_sql(sql.FACTS["c6"], SHAPES["c6"], [("anchored", Anchored(720).s), ("prefix",), ("raw",)]))
def events_hour_cube(s, d):
    return w.cube_of(s, d, "c6", ["anchored", "prefix", "raw"])[0]


@query_of(sql.cells_sql(sql.FACTS["c6"], SHAPES["c6"], [("nested",), ("prefix",), ("raw",)]))
def events_layers(s, d):
    """The events in eight batches, each a layer: one scan, with the batch as one more axis; the sum of the layers is the cube of all."""
    events = table(s, d, "events", "event_id", "ts", "event_type", "user_id", "value")
    spec = CUBES["c6"].spec.with_encodings("nested", "prefix", "raw")
    cells = facts.event_cells(events, F.pmod("event_id", F.lit(8)).cast("int").alias("c4"))
    layered = CubeSpec((*spec.axes, *axes(("batch", 8))), spec.measures, (*spec.encodings, Raw(8)))
    layers = construct.encode_scatter(base_cube(cells, layered), layered)
    return densify(update.compact(layers.drop("c4").withColumn("addr", spec.addr()), spec), spec)


@query_of(sql.cells_sql(sql.FACTS["c6"], SHAPES["c6"], [("nested",), ("prefix",), ("raw",)]))
def events_batch_replay(s, d):
    """The events as a stream of eight files, a micro-batch each: one file of early events comes last, and after the end the last batch is run once more, as after a failure. The store's layers add up to the cube of all."""
    events = table(s, d, "events", "event_id", "ts", "event_type", "user_id", "value")
    spec = CUBES["c6"].spec.with_encodings("nested", "prefix", "raw")
    return densify(w.streamed(s, events, spec, facts.event_cells, parts=8), spec)


def _events(s, d):
    return table(s, d, "events", "ts", "event_type", "user_id", "value").withColumn("cents", o.cents(F.col("value")))


@query_of("SELECT date_trunc('hour', ts)::TIMESTAMP AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY 1, 2")
def events_hourly(s, d):
    return stream.hourly(_events(s, d))


@query_of("SELECT w.start::TIMESTAMP AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events, LATERAL (VALUES (date_trunc('hour', ts)), (date_trunc('hour', ts) - INTERVAL 1 HOUR)) w(start) GROUP BY 1, 2")
def events_sliding(s, d):
    return stream.sliding(_events(s, d))


@query_of(
    "WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), "
    "g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) "
    "SELECT user_id, min(ts)::TIMESTAMP AS start, (max(ts) + INTERVAL 30 MINUTE)::TIMESTAMP AS \"end\", count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM g GROUP BY user_id, k"
)
def events_session(s, d):
    return stream.sessions(_events(s, d))


for _c, _encs, _count in (("c7", ["prefix", "anchored", "nested"], 80), ("c9", ["prefix", "raw"], 40), ("c11", ["prefix", "anchored"], 60)):
    _q = w.q_mixed(SHAPES[_c], _count)
    _out = None if _c != "c11" else "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum"
    _name = {"c7": "docs_c7_batch", "c9": "conv_c9", "c11": "embed_c11"}[_c]
    register(_name, (lambda c, encs, q: lambda s, d: w.answer_batch(*w.cube_of(s, d, c, encs), q))(_c, _encs, _q), sql.batch_sql(f"SELECT * FROM ({sql.FACTS[_c]})", len(SHAPES[_c]), _q, _out))
for _c, _encs in (("c8", ["raw", "raw", "prefix"]), ("c10", ["local"])):
    _q = w.q_mixed(SHAPES[_c], 40)
    _name = {"c8": "labels_c8", "c10": "pages_c10"}[_c]
    register(_name, (lambda c, encs, q: lambda s, d: w.answer_batch(*w.cube_of(s, d, c, encs), q))(_c, _encs, _q), sql.batch_sql(f"SELECT * FROM ({sql.FACTS[_c]})", len(SHAPES[_c]), _q, "count(f.v) AS v_cnt"))

C2R = CubeSpec((*CUBES["c2"].spec.axes, *axes(("returnflag", 3))), CUBES["c2"].spec.measures)
Q5D = w.q_mixed(C2R.shape, 30)
_FLAG = "(list_position(['A', 'N', 'R'], l_returnflag) - 1)::INT"


@query_of(sql.batch_sql(f"SELECT c1, c2, c3, c4, {_FLAG} AS c5, v FROM ({sql.FACTS['c2']})", 5, Q5D))
def range_5d_batch(s, d):
    """Five axes, each with an encoding of its own."""
    li = table(s, d, "lineitem", "l_suppkey", "l_quantity", "l_extendedprice", "l_linestatus", "l_shipdate", "l_returnflag")
    supp = table(s, d, "supplier", "s_suppkey", "s_nationkey").join(F.broadcast(facts.nation_axis(s, d)), F.col("s_nationkey") == F.col("label")).select("s_suppkey", F.col("ordinal").alias("c2"))
    flag = F.array_position(F.array(F.lit("A"), F.lit("N"), F.lit("R")), F.col("l_returnflag")).cast("int") - 1
    df = li.join(supp, F.col("l_suppkey") == F.col("s_suppkey")).select(
        o.month(F.col("l_shipdate"), facts.ORIGIN_YEAR).alias("c1"), "c2", o.offset(F.col("l_quantity"), 1).alias("c3"), (F.col("l_linestatus") == "O").cast("int").alias("c4"), flag.alias("c5"), o.cents(F.col("l_extendedprice")).alias("v")
    )
    spec = C2R.with_encodings(Nested(83), Nested(25, fanout=5), Local(50, 5), Raw(2), Prefix(3))
    return w.answer_batch(construct.build_cube(base_cube(df, spec), spec), spec, Q5D)


def _line_sql() -> str:
    rows = ", ".join(f"({i}, {v})" for i, v in enumerate(w.LINE))
    out = []
    for name, lo in (("raw", sql.lo_sql("raw", 10)), ("prefix", sql.lo_sql("prefix", 10)), ("anchored", sql.lo_sql("anchored", 10, 3)), ("nested", sql.lo_sql("nested", 10)), ("local", "SELECT i::INT AS j, (CASE WHEN i < 3 THEN 0 WHEN i < 7 THEN 3 ELSE 7 END)::INT AS lo FROM range(10) t(i)")):
        walk = f"WITH RECURSIVE k(s, c) AS (SELECT 1, 7 UNION ALL SELECT -1, 2 UNION ALL SELECT k.s, l.lo - 1 FROM k JOIN ({lo}) l ON l.j = k.c WHERE l.lo > 0) SELECT c, sum(s) AS n FROM k GROUP BY c"
        out.append(f"SELECT '{name}' AS technique, l.j, (SELECT sum(v) FROM (VALUES {rows}) a(i, v) WHERE i BETWEEN l.lo AND l.j)::BIGINT AS value, coalesce(q.n, 0)::INT AS in_query, (l.lo <= 4 AND l.j >= 4) AS in_update FROM ({lo}) l LEFT JOIN ({walk}) q ON q.c = l.j")
    return " UNION ALL ".join(out)


register("line_example", lambda s, d: w.line_example(s), _line_sql())


def _grid_sql() -> str:
    rows = ", ".join(f"({i}, {j}, {v})" for i, row in enumerate(w.GRID) for j, v in enumerate(row))
    lo = sql.lo_sql("anchored", 9, 3)
    return (
        f"WITH g(c1, c2, v) AS (VALUES {rows}), l AS ({lo}) SELECT g.c1, g.c2, "
        "(SELECT sum(v) FROM g x WHERE x.c1 = g.c1 AND x.c2 BETWEEN b.lo AND b.j)::BIGINT AS stage1, "
        "(SELECT sum(v) FROM g x WHERE x.c1 BETWEEN a.lo AND a.j AND x.c2 BETWEEN b.lo AND b.j)::BIGINT AS stage2 "
        "FROM g JOIN l a ON a.j = g.c1 JOIN l b ON b.j = g.c2"
    )


register("grid_example", lambda s, d: w.grid_example(s), _grid_sql())


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order totals by region and year, each number a few cells of an encoded cube."""
    return pivot_region_year(spark, sf_dir)

