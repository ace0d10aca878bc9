"""SQL surface, data source, streams, advisor, driver contract."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from axiscube import queries as q
from axiscube import sqlapi
from axiscube.domain import CubeSpec, axes
from axiscube.measures import Measure
from axiscube.operators import advisor, construct, costs, query
from axiscube.operators.base import base_cube, densify
from axiscube.sources import cube_format, facts
from axiscube.sources.facts import CUBES
from axiscube.sources.store import CubeStore
from axiscube.streaming import stream
from axiscube.techniques.core import Anchored, Local, Nested, Prefix, Raw
from helpers import same

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 5 and rows[0]["y1996"] > 0


def plain(v):
    if v is None or v != v:
        return ""
    if isinstance(v, float):
        return f"{v:.9g}"
    return str(v)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        path = f"{sf}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path + ('/*.parquet' if os.path.isdir(path) else '')}'")
    return con


@pytest.mark.parametrize("name", sorted(q.queries()))
def test_query(name, spark, sf, duck):
    df = q.queries()[name](spark, sf)
    rows = sorted(tuple(plain(r[c]) for c in sorted(df.columns)) for r in df.collect())
    text = q.oracle_sql().get(name)
    if text is None:
        assert rows
        return
    cur = duck.execute(text)
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    order = [names.index(c) for c in sorted(names)]
    want = sorted(tuple(plain(r[i]) for i in order) for r in cur.fetchall())
    assert rows == want


def test_table_functions(spark):
    sqlapi.register(spark)
    got = spark.sql("SELECT * FROM needed_cells('anchored', 10, 3, 3, 7)").collect()
    assert {(r["cell"], r["weight"]) for r in got} == {(6, 1), (7, 1), (0, -1), (2, -1)}
    assert {r["cell"] for r in spark.sql("SELECT * FROM touched_cells('nested', 10, 0, 4)").collect()} == {4, 5}


def test_cube_view(spark, sf):
    c = CUBES["c1"]
    spec = c.spec.with_encodings("prefix", "nested")
    cube = construct.build_cube(base_cube(c.facts(spark, sf), spec), spec)
    got = sqlapi.CubeView(cube, spec).between("region", 1, 3).between("order_day", 0, 400).between("region", 2, 4).agg().first()
    assert got["v_sum"] == query.range_agg(cube, spec, [(2, 3), (0, 400)]).first()["v_sum"]


def test_data_source(spark):
    cube_format.register(spark)
    df = spark.read.format("axiscube").options(encoding="anchored", n="100", s="10").load()
    assert df.count() == 100
    some = df.where("j >= 40 and j < 60")
    assert [(r["j"], r["lo"]) for r in some.orderBy("j").collect()] == [(j, Anchored(100, 10).lo(j)) for j in range(40, 60)]


def test_readers(spark, tmp_path):
    spark.range(3).selectExpr("cast(id as int) c1", "id * 10 v").write.csv(str(tmp_path / "x"))
    assert facts.read(spark, "csv", str(tmp_path / "x"), "c1 int, v bigint").agg(F.sum("v")).first()[0] == 30
    with pytest.raises(ValueError):
        facts.read(spark, "json", str(tmp_path / "x"))


def test_stream_of_facts(spark, sf, tmp_path):
    """Micro-batches in any split, one replayed, late rows included, make the cube of all."""
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "ts", "event_type", "user_id", "value")
    for k, part in enumerate([events.where("event_id % 4 = 1"), events.where("event_id % 4 in (0, 3)"), events.where("event_id % 4 = 2")]):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    spec = CUBES["c6"].spec.with_encodings("nested", "prefix", "raw")
    store = CubeStore(spark, str(tmp_path / "cube"))
    none = base_cube(facts.event_cells(events.limit(0)), spec)
    store.create(construct.encode_scatter(none, spec), spec)
    src = stream.file_stream(spark, str(tmp_path / "in"), events.schema)
    run = stream.attach(src, store, spec, facts.event_cells, str(tmp_path / "check")).trigger(availableNow=True).start()
    run.awaitTermination()
    assert len(store.layers()) == 4
    want = construct.build_cube(base_cube(facts.event_cells(events), spec), spec, "window")
    assert same(densify(store.compacted().select("addr", *spec.coords, *spec.values), spec), want)


def test_stream_windows(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet").select("event_id", "ts", "event_type", "user_id", F.round(F.col("value") * 100).cast("bigint").alias("cents"))
    twice = events.unionByName(events.limit(50))
    twice.coalesce(1).write.parquet(str(tmp_path / "in"))
    src = stream.file_stream(spark, str(tmp_path / "in"), events.schema)
    for name, df, mode, want in (
        ("once", stream.once_each(src, "90 days"), "append", events.count()),
        ("totals", stream.running_totals(src), "complete", events.select("event_type").distinct().count()),
        ("hours", stream.hourly(src, "1 hour"), "update", stream.hourly(events).count()),
        ("labels", stream.with_labels(src, spark.createDataFrame([("view", 1)], "event_type string, w int"), "event_type"), "append", twice.count()),
    ):
        run = df.writeStream.format("memory").queryName(f"t_{name}").outputMode(mode).trigger(availableNow=True).start()
        run.awaitTermination()
        assert spark.table(f"t_{name}").count() == want


def test_advice(spark):
    spec = CubeSpec(axes(("day", 64), ("kind", 2)), (Measure("count", None, "n"),))
    reads = advisor.advise(spark, spec, queries_per_update=1000).first()
    writes = advisor.advise(spark, spec, queries_per_update=0.001).first()
    assert reads["query_cost"] < writes["query_cost"] and reads["update_cost"] > writes["update_cost"]
    capped = advisor.advise(spark, spec, max_update=10)
    assert capped.agg(F.max("update_cost")).first()[0] <= 10
    mine = advisor.advise(spark, spec, choices={"day": [Nested(64)]})
    assert {r["choice1"] for r in mine.collect()} == {"nested(64, 2, first)"}
    table = costs.tradeoff_table(spark, [[Raw(16), Prefix(16), Anchored(16), Local(16, 4)], [Raw(2), Prefix(2)]])
    best = costs.pareto(table).collect()
    every = table.collect()
    for r in every:
        beaten = any(x["query_cost"] <= r["query_cost"] and x["update_cost"] <= r["update_cost"] and (x["query_cost"], x["update_cost"]) != (r["query_cost"], r["update_cost"]) for x in every)
        assert beaten == (r not in best)


def test_selection_example():
    from axiscube.workloads import selection_example

    for n, k in ((16, 4), (64, 6)):
        encs = selection_example(n)
        assert (costs.worst_query(encs), costs.worst_update(encs)) == (16 * k * k, n * k * k)


def test_cost_report_holds(spark, sf):
    got = q.queries()["cost_report"](spark, sf)
    assert got.where("not holds").isEmpty() and got.select("axis").distinct().count() == len(q.REPORT)


# A nine by nine grid, and what blocks of three on both axes make of it along rows and then along columns.
SOURCE = [
    [3, 5, 1, 2, 2, 4, 6, 3, 3],
    [7, 3, 2, 6, 8, 7, 1, 2, 4],
    [2, 4, 2, 3, 3, 3, 4, 5, 7],
    [3, 2, 1, 5, 3, 5, 2, 8, 2],
    [4, 2, 1, 3, 3, 4, 7, 1, 3],
    [2, 3, 3, 6, 1, 8, 5, 1, 1],
    [4, 5, 2, 7, 1, 9, 3, 3, 4],
    [2, 4, 2, 2, 3, 1, 9, 1, 3],
    [5, 4, 3, 1, 3, 2, 1, 9, 6],
]
ROWS = [
    [3, 5, 6, 11, 2, 6, 23, 3, 6],
    [7, 3, 5, 18, 8, 15, 34, 2, 6],
    [2, 4, 6, 11, 3, 6, 21, 5, 12],
    [3, 2, 3, 11, 3, 8, 21, 8, 10],
    [4, 2, 3, 10, 3, 7, 24, 1, 4],
    [2, 3, 6, 14, 1, 9, 28, 1, 2],
    [4, 5, 7, 18, 1, 10, 31, 3, 7],
    [2, 4, 6, 10, 3, 4, 23, 1, 4],
    [5, 4, 7, 13, 3, 5, 19, 9, 15],
]
BOTH = [
    [3, 5, 6, 11, 2, 6, 23, 3, 6],
    [7, 3, 5, 18, 8, 15, 34, 2, 6],
    [9, 7, 11, 29, 11, 21, 55, 7, 18],
    [15, 14, 20, 51, 16, 35, 99, 18, 34],
    [4, 2, 3, 10, 3, 7, 24, 1, 4],
    [6, 5, 9, 24, 4, 16, 52, 2, 6],
    [25, 24, 36, 93, 21, 61, 182, 23, 47],
    [2, 4, 6, 10, 3, 4, 23, 1, 4],
    [7, 8, 13, 23, 6, 9, 42, 10, 19],
]


def test_worked_grid(spark):
    """Rows, then columns, one query of 8 cells, one update of 9."""
    from axiscube.operators.baselines import base_range_agg
    from axiscube.operators.update import apply_delta, touched
    from axiscube.workloads import local_cube

    base, spec = local_cube(spark, SOURCE)
    spec = spec.with_encodings(Anchored(9, 3), Anchored(9, 3))
    one = construct.build_cube(base, spec.with_encodings(Raw(9), Anchored(9, 3)), "window")
    two = construct.build_cube(base, spec, "window")
    for cube, want in ((one, ROWS), (two, BOTH)):
        got = {(r["c1"], r["c2"]): r["v_sum"] for r in cube.collect()}
        assert all(got[i, j] == want[i][j] for i in range(9) for j in range(9))
    box = [(4, 6), (2, 5)]
    assert query.query_cost(spec, box) == 8 and query.range_agg(two, spec, box).first()["v_sum"] == 48 == base_range_agg(base, spec, box).first()["v_sum"]
    assert touched(spec, (2, 4)) == 9
    changed = apply_delta(two, spec, (2, 4), {"v_sum": -2})
    assert {(r["c1"], r["c2"]) for r in changed.exceptAll(two).collect()} == {(i, j) for i in (2, 3, 6) for j in (4, 5, 6)}


def test_trials_and_measures(spark, sf):
    rate = stream.rate_events(spark, 50)
    run = rate.writeStream.format("memory").queryName("t_rate").start()
    run.stop()
    assert set(rate.columns) == {"event_id", "ts", "event_type", "user_id", "value"}
    c = CUBES["c3"]
    got = costs.measure_run(base_cube(c.facts(spark, sf), c.spec))
    assert got["rows"] > 0 and got["exchanges"] == 1 and got["files"] >= 1


def test_own_encoders(spark):
    from axiscube.functions import ordinals as o

    df = spark.createDataFrame([("b",), ("a",), (None,), ("c",)], "k string")
    got = o.encode_by(df, "k", o.dictionary(df, "k"), "c1").select("k", "c1", o.by_function(lambda k: len(k or ""))(F.col("k")).alias("n")).collect()
    assert {(r["k"], r["c1"], r["n"]) for r in got} == {("a", 0, 1), ("b", 1, 1), ("c", 2, 1), (None, None, 0)}
    n = spark.createDataFrame([(1,), (2,), (3,), (1023,), (1024,)], "x bigint").select(o.log_band(F.col("x")).alias("b"), o.bucket(F.col("x"), 10, 5).alias("k"), o.bands(F.col("x"), [2, 1000]).alias("c")).collect()
    assert [(r["b"], r["k"], r["c"]) for r in n] == [(0, 0, 0), (1, 0, 1), (1, 0, 1), (9, 4, 2), (10, 4, 2)]
