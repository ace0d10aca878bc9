"""Costs by the facts of given tables: against plain code, and against SQL on tables that were thinned until places are missing."""

import os
from itertools import combinations_with_replacement

import duckdb
import pytest
from pyspark.sql import functions as F

from axiscube import queries as q
from axiscube.domain import CubeSpec, axes
from axiscube.operators import advisor, baselines, costs
from axiscube.operators.base import base_cube, places
from axiscube.sources import facts
from axiscube.techniques.core import Anchored, Local, Nested, Prefix, Raw
from helpers import same

# Rows that the thinned tables keep.
KEPT = {
    "customer": "c_nationkey not in (1, 6, 20) and c_custkey % 3 = 0",
    "events": "hour(ts) in (3, 4, 11, 20) and minute(ts) > 20",
    "part": "p_size % 8 not in (1, 4) and p_brand <> 'Brand#13'",
    "orders": "month(o_orderdate) in (2, 3, 7) and year(o_orderdate) not in (1996, 1997)",
    "lineitem": "day(l_shipdate) <= 9 and month(l_shipdate) in (2, 3, 7) and l_quantity not in (1, 17, 50) and l_discount > 0.02",
}
QUERIES = ["advise_c2", "aligned_vs_unaligned_cost", "avg_cost_axes", "axis_source", "band_costs", "band_touched_c5", "complete_encodings", "cost_local_family", "cost_report", "cost_section5_pairs", "cost_selection_example", "cost_table_1d"]


@pytest.fixture(scope="module")
def thin(spark, sf, tmp_path_factory):
    """The tables with fewer rows: (folder, DuckDB connection)."""
    at, con = str(tmp_path_factory.mktemp("thin")), duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages labels conversations".split():
        df = spark.read.parquet(f"{sf}/{t}.parquet")
        (df.where(KEPT[t]) if t in KEPT else df).write.parquet(f"{at}/{t}.parquet")
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}/{t}.parquet/*.parquet'")
    return at, con


def plain(rows, columns):
    return sorted(tuple(f"{r[c]:.9g}" if isinstance(r[c], float) else str(r[c]) for c in columns) for r in rows)


@pytest.mark.parametrize("name", QUERIES)
def test_results_follow_the_table(spark, sf, thin, name):
    at, con = thin
    out = con.execute(q.oracle_sql()[name])
    columns = [c[0] for c in out.description]
    want = plain([dict(zip(columns, r, strict=True)) for r in out.fetchall()], columns)
    got, whole = (plain(q.queries()[name](spark, d).collect(), columns) for d in (at, sf))
    assert got and got == want and got != whole


def test_met_costs(spark):
    """Places 0, 2, 3 and 7 of ten hold facts, so many that sums of pairs leave a bigint."""
    many = {0: 3, 2: 3_000_000_000, 3: 1, 7: 4_000_000_000}
    held = spark.createDataFrame([("a", c, k) for c, k in many.items()] + [("other", 1, 5)], "axis string, c int, facts bigint")
    encs = [Raw(10), Prefix(10), Anchored(10), Nested(10), Local(10)]
    got = {r["choice"]: r for r in costs.met_costs(held, [("a", e) for e in encs]).collect()}
    assert len(got) == 5
    for e in encs:
        ranges = [(len(e.needed_for(x, y)), many[x] * many[y]) for x, y in combinations_with_replacement(many, 2)]
        changes = [(len(e.touched_by(u)), k) for u, k in many.items()]
        r = got[e.describe()]
        assert (r["worst_query"], r["worst_update"]) == (max(c for c, _ in ranges), max(c for c, _ in changes))
        assert r["avg_query"] == pytest.approx(sum(c * k for c, k in ranges) / sum(k for _, k in ranges), rel=1e-12)
        assert r["avg_update"] == pytest.approx(sum(c * k for c, k in changes) / sum(many.values()), rel=1e-12)


def test_cost_report_has_every_axis(spark, sf):
    """Of each cube, also axes of 720 to 2500 cells, and those of two, where no form is published."""
    got = q.queries()["cost_report"](spark, sf).collect()
    assert {(r["axis"], r["n"]) for r in got} == {(f"{k}.{a.name}", a.n) for k, c in facts.CUBES.items() for a in c.spec.axes}
    assert len(got) == 5 * len({r["axis"] for r in got}) and {r["n"] for r in got if r["holds"] is None} == {2}
    lines = facts.CUBES["c3"].facts(spark, sf).agg(F.min("c1"), F.max("c1")).first()
    assert [(r["worst_query"], r["worst_update"]) for r in got if r["axis"] == "c3.ship_day" and r["technique"] == "raw"] == [(lines[1] - lines[0] + 1, 1)]


def test_met_costs_of_long_axes_in_pieces(spark):
    """Every range of 400 cells is counted, though tasks take two starts each; sums of reads leave a bigint."""
    many = {c: 1 + (c * 7919 % 13) * 200_000_000_000_000 for c in range(400) if c % 3}
    held = spark.createDataFrame([("a", c, k) for c, k in many.items()], "axis string, c int, facts bigint")
    encs = [Raw(400), Prefix(400), Anchored(400), Nested(400), Local(400)]
    got = {r["choice"]: r for r in costs.met_costs(held, [("a", e) for e in encs], entries=802).collect()}
    for e in encs:
        reads, ups, r = e.range_costs(), e.update_costs(), got[e.describe()]
        ranges = [(int(reads[x, y]), many[x] * many[y]) for x, y in combinations_with_replacement(many, 2)]
        assert (r["worst_query"], r["worst_update"]) == (max(c for c, _ in ranges), max(ups[u] for u in many))
        assert r["avg_query"] == pytest.approx(sum(c * k for c, k in ranges) / sum(k for _, k in ranges), rel=1e-12)
        assert r["avg_update"] == pytest.approx(sum(int(ups[u]) * k for u, k in many.items()) / sum(many.values()), rel=1e-12)


def test_places_and_advice_by_facts(spark):
    """Facts on the last day alone: running sums cost one change a fact, though a change of any day costs many on average."""
    spec = CubeSpec(axes(("day", 64), ("kind", 2)), ())
    df = spark.createDataFrame([(63, 0), (63, 1), (63, 1), (None, 1)], "c1 int, c2 int")
    met = places(df, spec)
    assert {tuple(r) for r in met.collect()} == {("day", 63, 3), ("kind", 0, 1), ("kind", 1, 2)}
    choice = advisor.advise(spark, spec, queries_per_update=0.001, choices={"day": [Prefix(64), Anchored(64)]}, met=met).where(F.col("choice1") == Prefix(64).describe())
    assert choice.agg(F.min("update_cost")).first()[0] == 1.0


def test_band_fan_out_adds_up(spark, sf):
    """Changes by all customers, summed by cell, are the band cube; each source cell changes what it is counted to change."""
    c = facts.CUBES["c5"]
    base, bands = base_cube(c.facts(spark, sf), c.spec), baselines.Bands(c.spec, [(5, 5), (1, 5)])
    fan = bands.fan_out(base)
    cube = fan.groupBy("addr", *c.spec.coords).agg(*[F.sum(v).alias(v) for v in c.spec.values])
    assert same(cube, bands.cube(base).where(F.col("addr").isin([r["addr"] for r in cube.collect()])))
    counted = bands.update_costs()
    assert all(counted[r["u1"], r["u2"]] == r["count"] for r in fan.groupBy("u1", "u2").count().collect())
