"""Cubes on Spark against brute force: kernels, queries, updates, measures, edges."""

import random

import pytest
from helpers import same
from pyspark.sql import functions as F

from axiscube.domain import Axis, CubeSpec, axes
from axiscube.measures import Measure, UnsupportedMeasure, needs_wide
from axiscube.operators import baselines, construct, query, update
from axiscube.operators.base import base_cube, densify
from axiscube.plans.build import choose_path, construction_cost, plan_build
from axiscube.plans.inspect import exchanges, plan_text, pushed_filters, read_schema
from axiscube.sources.facts import CUBES
from axiscube.techniques.core import Anchored, Local, LowerBound, Nested, Prefix, Raw, averaging, bit_tree

SPEC = CubeSpec(axes(("a", 7), ("b", 5), ("c", 4)), (Measure("avg", "v", "v"),))


@pytest.fixture(scope="module")
def facts(spark):
    r = random.Random(5)
    rows = [(r.randrange(7), r.randrange(5), r.randrange(4), r.randrange(-50, 50)) for _ in range(80)]
    return spark.createDataFrame(rows, "c1 int, c2 int, c3 int, v bigint"), rows


@pytest.fixture(scope="module")
def base(facts):
    return base_cube(facts[0], SPEC).cache()


ENCODINGS = [
    [Prefix(7), Anchored(5, 2), Nested(4)],
    [Local(7, 3), Raw(5), bit_tree(4)],
    [Nested(7, fanout=3), Local(5, sizes=[1, 3, 1]), Anchored(4, sizes=[1, 3], heads="last")],
]


@pytest.mark.parametrize("encs", ENCODINGS, ids=lambda e: "-".join(x.name for x in e))
def test_kernels_queries_and_updates(spark, facts, base, encs):
    spec = SPEC.with_encodings(*encs)
    cube = construct.build_cube(base, spec, "window").cache()
    assert cube.count() == spec.size
    for kernel in ("scan", "tile", "auto"):
        assert same(cube, construct.build_cube(base, spec, kernel))
    assert same(cube, densify(construct.encode_scatter(base, spec), spec))
    assert same(cube, construct.build_cube(base, spec, "window", order=[2, 0, 1]))
    assert same(densify(base, spec), construct.decode_cube(cube, spec))
    r = random.Random(1)
    rows = []
    for q in range(12):
        box = [sorted((r.randrange(n), r.randrange(n))) for n in spec.shape]
        rows.append((q, *[v for xy in box for v in xy]))
    rows.append((99, 3, 2, 0, 4, 0, 3))  # an empty range
    frame = spark.createDataFrame(rows, "qid int, lo1 int, hi1 int, lo2 int, hi2 int, lo3 int, hi3 int")
    got = {x["qid"]: x for x in query.range_agg_batch(cube, spec, frame, costs=True).collect()}
    for q, *b in rows:
        box = [(b[0], b[1]), (b[2], b[3]), (b[4], b[5])]
        vs = [v for *c, v in facts[1] if all(x <= k <= y for k, (x, y) in zip(c, box))]
        assert (got[q]["v_sum"], got[q]["v_cnt"]) == (sum(vs), len(vs))
        assert got[q]["cells"] == query.query_cost(spec, box)
    box = [(1, 5), (0, 3), (2, 3)]
    vs = [v for *c, v in facts[1] if all(x <= k <= y for k, (x, y) in zip(c, box))]
    one = query.range_agg(cube, spec, box).first()
    assert (one["v_sum"], one["v_cnt"], one["v_avg"]) == (sum(vs), len(vs), sum(vs) / len(vs))
    changed = update.apply_delta(cube, spec, (3, 2, 2), {"v_sum": 11, "v_cnt": 1})
    assert changed.count() - cube.count() == update.touched(spec, (3, 2, 2))
    again = base_cube(facts[0].unionByName(spark.createDataFrame([(3, 2, 2, 11)], facts[0].schema)), spec)
    assert same(update.compact(changed, spec), construct.build_cube(again, spec, "window"))
    setted = update.set_cell(cube, spec, (0, 0, 0), {"v_sum": 5})
    assert query.cell_value(setted, spec, (0, 0, 0)).first()["v_sum"] == 5
    back = base.select(*spec.coords, *[(-F.col(v)).alias(v) for v in spec.values])
    assert update.compact(update.apply_batch(cube, spec, back), spec).where("v_sum <> 0 or v_cnt <> 0").isEmpty()


def test_groups_over_ranges(facts, base):
    spec = SPEC.with_encodings(*ENCODINGS[0])
    got = {(r["c1"], r["c3"]): r["v_sum"] for r in query.range_group(construct.build_cube(base, spec), spec, [0, 2], [(1, 5), (1, 3), (0, 3)]).collect()}
    assert len(got) == 5 * 4
    for (a, c), v in got.items():
        assert v == sum(x for i, j, k, x in facts[1] if (i, k) == (a, c) and 1 <= j <= 3)


@pytest.mark.parametrize("kind", ["xor", "mod_sum", "var", "sum"])
def test_measures(facts, kind):
    spec = CubeSpec(SPEC.axes, (Measure(kind, "v", "v", wide=kind == "sum", modulus=7 if kind == "mod_sum" else 0),)).with_encodings("nested", "anchored", "prefix")
    base = base_cube(facts[0], spec)
    cube = construct.build_cube(base, spec, "window")
    assert same(cube, construct.build_cube(base, spec, "tile")) and same(cube, densify(construct.encode_scatter(base, spec), spec))
    box = [(1, 6), (0, 3), (1, 2)]
    scan = baselines.scan_range_agg(facts[0], spec, box).first()
    got = query.range_agg(cube, spec, box).first()
    assert all(int(got[c]) == int(scan[c]) for c in spec.values)


def test_measures_without_inverse_are_refused():
    for kind in ("min", "max", "count_distinct", "percentile"):
        with pytest.raises(UnsupportedMeasure):
            Measure(kind, "v")
    assert needs_wide(600_000_000_000, 10_000_000) and not needs_wide(1000, 1000)


def test_real_weights(spark, facts):
    spec = CubeSpec(axes(("b", 4)), (Measure("sum", "v", "v"),), (averaging(4),))
    base = base_cube(facts[0].select(F.col("c3").alias("c1"), "v"), spec)
    got = query.range_agg(construct.build_cube(base, spec), spec, [(1, 2)]).first()["v_sum"]
    assert got == pytest.approx(sum(v for *_, c, v in facts[1] if 1 <= c <= 2))


def test_direct_schemes_equal_composed_ones(base):
    for encs, direct in (([Prefix(7), Prefix(5), Prefix(4)], baselines.direct_prefix), ([Anchored(7, 3), Anchored(5, 2), Anchored(4, 2)], baselines.direct_anchored), ([Nested(7), Nested(5), Nested(4)], baselines.direct_nested)):
        spec = SPEC.with_encodings(*encs)
        assert same(construct.build_cube(base, spec, "window"), direct(base, spec))
    spec = SPEC.with_encodings(Local(7, 2), Local(5, 2), Local(4, 2))
    assert same(construct.build_cube(base, spec, "window"), baselines.rect_cube(base, spec, 2))
    assert same(densify(base, spec), baselines.rect_cube(base, spec, 1))
    with pytest.raises(NotImplementedError):
        baselines.rect_cube(base, spec, 3)
    for encs, direct in (([Anchored(7, sizes=[3, 4]), Anchored(5), Anchored(4)], baselines.direct_anchored), ([Nested(7, fanout=3), Nested(5), Nested(4)], baselines.direct_nested)):
        with pytest.raises(ValueError):
            direct(base, SPEC.with_encodings(*encs))
    for n in (1, 2, 3, 6, 9, 13):
        one = CubeSpec(axes(("x", n)), (Measure("sum", "v", "v"),))
        line = base.sparkSession.createDataFrame([(i, i, 3**i % 17) for i in range(n)], "addr bigint, c1 int, v_sum bigint")
        got = baselines.direct_nested(line, one.with_encodings("nested")).orderBy("c1").collect()
        assert [r["v_sum"] for r in got] == Nested(n).encode([3**i % 17 for i in range(n)])


def test_dyadic_nodes(spark):
    from axiscube.functions import dyadic

    for n in (1, 2, 5, 16, 21):
        rows = [(lo, hi) for lo in range(n) for hi in range(lo - 1, n)]
        ranges = spark.createDataFrame(rows, "lo int, hi int").select("lo", "hi", F.explode_outer(dyadic.cover(F.col("lo"), F.col("hi"), n)).alias("s"))
        places = spark.range(n).select(F.col("id").cast("int").alias("k"), F.explode(dyadic.path(F.col("id").cast("int"), n)).alias("p"))
        got = sorted((r["lo"], r["hi"], r["k"]) for r in ranges.join(places, F.col("s") == F.col("p")).collect())
        assert got == sorted((lo, hi, k) for lo, hi in rows for k in range(lo, hi + 1))


def test_tables_of_walks_and_units(spark):
    for e in (Raw(9), Prefix(9), Anchored(9, 3), Anchored(10, 4), Anchored(9, 1), Anchored(9, sizes=[2, 4, 3], heads="last"), Local(10, 3), Local(7, 7), Nested(11), Nested(12, fanout=3, heads="last"), bit_tree(13), LowerBound(6, [0, 0, 2, 1, 3, 0])):
        units = {}
        for r in e.unit_table(spark).collect():
            units.setdefault(r["j"], {})[r["l"]] = r["w"]
        assert units == {j: e.needed_for(j, j) for j in range(e.n)}
        walks = {r["y"]: [c["l"] for c in r["cells"]] for r in e.chain_table(spark).collect()}
        assert walks == {y: e.chain(y) for y in range(-1, e.n)}
        if (steps := e.chain_expr(F.col("y"))) is not None:
            rows = spark.range(e.n + 1).select((F.col("id") - 1).cast("int").alias("y")).select("y", steps.alias("t")).collect()
            assert {r["y"]: [c["l"] for c in r["t"]] for r in rows} == walks
        rows = sum(len(c) for c in walks.values())
        assert e.table_rows() >= max(rows, sum(map(len, units.values())), e.segments(spark).count())
        assert e.los().tolist() == [e.lo(j) for j in range(e.n)]
        cells = e.touched_expr(F.col("k"))
        if cells is not None:
            got = {r["k"]: set(r["t"]) for r in spark.range(e.n).select(F.col("id").cast("int").alias("k")).select("k", cells.alias("t")).collect()}
            assert got == {k: set(e.touched_by(k)) for k in range(e.n)}


@pytest.mark.parametrize("enc", [Prefix(1 << 20), Anchored(1 << 17), Local(1 << 17, 64), Nested(1 << 17)], ids=lambda e: e.name)
def test_long_lines(spark, enc):
    """Scatter, dense passes, batches and decoding of long axes, by closed forms and by segments, with tables too large to broadcast."""
    n = enc.n
    cells = [(k, k * 3 - n) for k in (0, 1, 777, n // 2, n - 1)]
    base = spark.createDataFrame([(k, k, v) for k, v in cells], "addr bigint, c1 int, v_sum bigint")
    asked = spark.createDataFrame([(1, 0, n - 1), (2, 1, 777), (3, 778, n - 2), (4, n - 1, n - 1)], "qid int, lo1 int, hi1 int")
    want = {q: sum(v for k, v in cells if a <= k <= b) for q, a, b in asked.collect()}
    spec = CubeSpec(axes(("x", n)), (Measure("sum", "v", "v"),), (enc,))
    thin = construct.encode_scatter(base, spec).cache()
    text = plan_text(construct.encode_scatter(base, spec))
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    assert enc.name != "nested" or ("BroadcastHashJoin" not in text and thin.count() <= 5 * 17)
    dense = construct.build_cube(base, spec)
    for cube in (thin, dense):
        assert {r["qid"]: r["v_sum"] for r in query.range_agg_batch(cube, spec, asked).collect()} == want
    back = construct.decode_cube(thin, spec).where("v_sum <> 0")
    assert {(r["c1"], r["v_sum"]) for r in back.collect()} == set(cells)
    small = spark.createDataFrame([(5, 7)], "c1 int, v_sum bigint")
    assert choose_path(spec, 1) == "scatter" and query.range_agg(update.apply_batch(thin, spec, small), spec, [(2, 100)]).first()["v_sum"] == 7
    thin.unpersist()


def test_sums_beyond_a_bigint_raise_in_every_kernel(spark):
    spec = CubeSpec(axes(("x", 4), ("y", 2)), (Measure("sum", "v", "v"),)).with_encodings("prefix", "prefix")
    big = spark.createDataFrame([(2 * i, i, 0, (1 << 62) - 1) for i in range(4)], "addr bigint, c1 int, c2 int, v_sum bigint")
    for kernel in ("window", "scan", "tile", "scatter", "auto"):
        with pytest.raises(Exception):
            construct.build_cube(big, spec, kernel).collect()
    fits = spark.createDataFrame([(0, 0, 0, (1 << 62)), (2, 1, 0, (1 << 62) - 1), (4, 2, 0, -(1 << 62))], "addr bigint, c1 int, c2 int, v_sum bigint")
    for kernel in ("window", "tile"):
        assert construct.build_cube(fits, spec, kernel).where("c1 = 1 and c2 = 1").first()["v_sum"] == (1 << 63) - 1


def test_batches_choose_their_path_by_counted_changes(spark, base):
    spec = SPEC.with_encodings(Prefix(7), Prefix(5), Prefix(4))
    few = base.select(*spec.coords, *spec.values).limit(1)
    assert choose_path(spec, 1) == "scatter" and choose_path(spec, base.count()) == "dense"
    assert "ArrowPython" not in plan_text(update.layer_of(few, spec)) and "InArrow" not in plan_text(update.layer_of(few, spec))
    assert "InArrow" in plan_text(update.layer_of(base, spec))


def test_bands(spark):
    spec = CubeSpec(axes(("x", 8), ("y", 8)), (Measure("sum", "v", "v"),))
    bands = baselines.Bands(spec, [(2, 2, 2)] * 2)
    assert bands.level((4, 4)) == 3 and bands.level((2, 4)) == 2 and bands.level((5, 4)) == 1
    assert bands.parent((5, 6)) == (4, 6) and bands.parent((2, 6)) == (0, 4) and bands.parent((4, 0)) is None
    base = spark.createDataFrame([(8 * i + j, i, j, (5 * i + 3 * j) % 11) for i in range(8) for j in range(8)], "addr bigint, c1 int, c2 int, v_sum bigint")
    cube = bands.cube(base).cache()
    q = spark.createDataFrame([(1, 2, 5, 1, 6), (2, 0, 7, 0, 7), (3, 3, 3, 3, 3)], "qid int, lo1 int, hi1 int, lo2 int, hi2 int")
    got = {r["qid"]: r for r in bands.range_agg_batch(cube, q, costs=True).collect()}
    for qid, a, b, c, d in q.collect():
        assert got[qid]["v_sum"] == sum((5 * i + 3 * j) % 11 for i in range(a, b + 1) for j in range(c, d + 1))
        assert got[qid]["cells"] == len(bands.needed_for([(a, b), (c, d)]))
    costs = bands.update_costs()
    u = (1, 0)  # not a multiple of the lowest base: it changes all of the other axis
    assert bands.touched(spark, u).count() == costs[u] >= 8 == bands.lower_bound()
    with pytest.raises(ValueError):
        baselines.Bands(spec, [(2, 2), (2, 2)])


def test_all_pairs(spark):
    spec = CubeSpec(axes(("x", 4), ("y", 3)), (Measure("sum", "v", "v"),))
    base = spark.createDataFrame([(3 * i + j, i, j, i * 10 + j) for i in range(4) for j in range(3)], "addr bigint, c1 int, c2 int, v_sum bigint")
    rows = baselines.build_all_pairs(base, spec).collect()
    assert len(rows) == 10 * 6
    assert all(r["v_sum"] == sum(i * 10 + j for i in range(r["lo1"], r["hi1"] + 1) for j in range(r["lo2"], r["hi2"] + 1)) for r in rows)
    assert max(baselines.all_pairs_update_cost(8, u) for u in range(8)) >= 8 * 8 / 4


def test_null_and_outside_places(spark):
    df = spark.createDataFrame([(0, 5), (None, 7), (9, 11), (2, None)], "c1 int, v bigint")
    cases = {("drop", "clamp"): {0: 5, 2: 11}, ("slot", "drop"): {0: 5, 2: 0, 3: 7}, ("drop", "drop"): {0: 5, 2: 0}}
    for (nulls, outside), want in cases.items():
        spec = CubeSpec((Axis("x", 3, nulls, outside),), (Measure("sum", "v", "v"),))
        assert {r["c1"]: r["v_sum"] for r in base_cube(df, spec).collect()} == want
    for nulls, outside in (("drop", "error"), ("error", "drop")):
        with pytest.raises(Exception, match="axis x"):
            base_cube(df, CubeSpec((Axis("x", 3, nulls, outside),), (Measure("sum", "v", "v"),))).collect()
    spec = CubeSpec((Axis("x", 3, "drop", "drop"),), (Measure("count", "v", "v"), Measure("count", None, "rows")))
    assert {r["c1"]: (r["v_cnt"], r["rows_cnt"]) for r in base_cube(df, spec).collect()} == {0: (1, 1), 2: (0, 1)}


def test_empty_input_and_single_cells(spark):
    spec = CubeSpec(axes(("x", 1), ("y", 2)), (Measure("avg", "v", "v"),)).with_encodings("prefix", "nested")
    none = spark.createDataFrame([], "c1 int, c2 int, v bigint")
    cube = construct.build_cube(base_cube(none, spec), spec, "window")
    assert cube.count() == 2 and query.range_agg(cube, spec).first()["v_avg"] is None
    with pytest.raises(ValueError):
        CubeSpec(axes(("x", 1 << 31), ("y", 1 << 31), ("z", 4)), spec.measures, (Raw(1),) * 3)


def test_plans(spark, sf):
    c = CUBES["c1"]
    spec = c.spec.with_encodings("prefix", "anchored")
    base = base_cube(c.facts(spark, sf), spec)
    text = plan_text(base)
    assert "BroadcastHashJoin" in text and "CartesianProduct" not in text and "PythonUDF" not in text
    assert any("o_totalprice" in r and "o_orderpriority" not in r for r in read_schema(base))
    cube = construct.build_cube(densify(base, spec), spec.with_encodings("raw", "local"), "window")
    assert "BatchEvalPython" not in plan_text(cube)
    dense = spark.range(1)
    assert exchanges(dense) == 0
    assert [p.kernel for p in plan_build(spec)] == ["tile"] and plan_build(spec)[0].axes == (0, 1)
    assert choose_path(spec, 3) == "scatter" and choose_path(spec, 10**9) == "dense"
    assert construction_cost(spec) == 2 * spec.size


def test_pushdown_into_the_store(spark, sf, tmp_path):
    from axiscube.sources.store import CubeStore

    c = CUBES["c1"]
    spec = c.spec.with_encodings("prefix", "anchored")
    cube = construct.build_cube(base_cube(c.facts(spark, sf), spec), spec)
    store = CubeStore(spark, str(tmp_path / "cube"), tile=1000)
    store.create(cube, spec)
    read = store.spec
    assert [e.los().tolist() for e in read.encodings] == [e.los().tolist() for e in spec.encodings]
    box = [(1, 3), (100, 700)]
    asked = query.range_agg(store.read(), read, box)
    assert any("addr" in f for f in pushed_filters(asked))
    want = baselines.scan_range_agg(c.facts(spark, sf), spec, box).first()["v_sum"]
    assert asked.first()["v_sum"] == want
    delta = spark.createDataFrame([(2, 300, 17, 1)], "c1 int, c2 int, v_sum bigint, v_cnt bigint")
    k = store.append(update.fan_out(delta, spec))
    assert store.append(update.fan_out(delta, spec), k) == k  # the same layer again
    assert query.range_agg(store.read(), read, box).first()["v_sum"] == want + 17
    assert query.range_agg(store.read([0]), read, box).first()["v_sum"] == want
    store.compact()
    assert len(store.layers()) == 1 and query.range_agg(store.read(), read, box).first()["v_sum"] == want + 17
    some = store.compacted().where("addr < 500").withColumn("v_sum", F.lit(0).cast("bigint"))
    store.overwrite_tiles(some.select("addr", *spec.coords, *spec.values), store.layers()[0])
    assert store.read().where("addr >= 1000").count() == spec.size - 1000
