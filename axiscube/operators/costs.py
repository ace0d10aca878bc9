"""Exact cost measures: cells read, cells changed, cells stored, cells written; counted, with the closed forms beside them."""

from __future__ import annotations

import math
from collections.abc import Sequence
from decimal import Decimal
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..techniques.core import Anchored, AxisEncoding, Local, Nested, Prefix, Raw
from .base import place
from .base import places as places_of

SCHEMA = "technique string, n int, param int, worst_query bigint, avg_query double, worst_update bigint, avg_update double"


def _product(values):
    return reduce(lambda a, b: a * b, values, 1)


def worst_query(encs: Sequence[AxisEncoding]) -> int:
    """The product of the axes' worst cases: ranges of different axes do not depend on each other."""
    return _product(e.worst_query() for e in encs)


def avg_query(encs: Sequence[AxisEncoding], workload: Sequence[Sequence[tuple[int, int]]] | None = None) -> float:
    """Over all boxes; or over a stated workload of boxes, whose axes may depend on each other."""
    if workload is None:
        return _product(e.avg_query() for e in encs)
    return sum(_product(len(e.needed_for(x, y)) for e, (x, y) in zip(encs, box, strict=True)) for box in workload) / len(workload)


def worst_update(encs: Sequence[AxisEncoding]) -> int:
    return _product(e.worst_update() for e in encs)


def avg_update(encs: Sequence[AxisEncoding]) -> float:
    return _product(e.avg_update() for e in encs)


def storage_cells(cube: DataFrame, spec: CubeSpec) -> DataFrame:
    """(stored, cells, overhead) of a cube."""
    return cube.agg(F.count("*").alias("stored")).select("stored", F.lit(spec.size).cast("bigint").alias("cells"), (F.col("stored") - F.lit(spec.size)).alias("overhead"))


def closed_form(enc: AxisEncoding) -> tuple[int, int] | None:
    """Published worst (query, update), which hold from n = 3 on; None where none is published."""
    n = enc.n
    if n < 3:
        return None
    if isinstance(enc, Raw):
        return n, 1
    if isinstance(enc, Prefix):
        return 2, n
    if isinstance(enc, Anchored) and enc.s == max(1, round(math.sqrt(n))) and enc.heads == "first":
        r = math.isqrt(n)
        return 4, 2 * r - 2 if r * r == n else math.floor(2 * math.sqrt(n))
    if isinstance(enc, Nested) and enc.levels is None and enc.fanout == 2:
        h = math.ceil(math.log2(n)) if n > 1 else 0
        return 2 * h, h
    if isinstance(enc, Local) and enc.t and 2 <= enc.t < n:
        return enc.t + 1, -(-n // enc.t)
    return None


def param(enc: AxisEncoding) -> int:
    return int(getattr(enc, "s", None) or getattr(enc, "t", None) or (getattr(enc, "fanout", 0) if isinstance(enc, Nested) else 0) or 0)


def cost_report(places: DataFrame, encs: Sequence[tuple[str, AxisEncoding]]) -> DataFrame:
    """Worst costs that the facts at places (axis, c, facts) meet on axes, given as (axis, encoding), beside the published ones; holds: none exceeds the published bound, null where none is published."""
    forms = places.sparkSession.createDataFrame([(a, e.describe(), *(closed_form(e) or (None, None))) for a, e in encs], "axis string, choice string, form_query bigint, form_update bigint")
    holds = (F.col("worst_query") <= F.col("form_query")) & (F.col("worst_update") <= F.col("form_update"))
    return met_costs(places, encs).join(forms, ["axis", "choice"]).select("axis", "technique", "n", "param", "worst_query", "worst_update", "form_query", "form_update", holds.alias("holds"))


def axis_walks(spark: SparkSession, encs: Sequence[AxisEncoding]) -> DataFrame:
    """(e, technique, n, param, y, cells): the walks of all ends of all encodings; a table of axes."""
    rows = [(i, e.name, e.n, param(e), y, e.chain(y)) for i, e in enumerate(encs) for y in range(-1, e.n)]
    return spark.createDataFrame(rows, "e int, technique string, n int, param int, y int, cells array<int>")


def counted_costs(spark: SparkSession, encs: Sequence[AxisEncoding]) -> DataFrame:
    """Costs of axes counted from coefficient rows: every range's netted walks, and every update's stabbed runs."""
    walks = axis_walks(spark, encs)
    ends = walks.where("y >= 0")
    starts = walks.select(F.col("e").alias("_e"), (F.col("y") + 1).alias("_x"), F.col("cells").alias("_before"))
    reads = F.size(F.array_except("cells", "_before")) + F.size(F.array_except("_before", "cells"))
    ranges = ends.join(starts, (F.col("e") == F.col("_e")) & (F.col("_x") <= F.col("y"))).withColumn("reads", reads.cast("bigint"))
    q = ranges.groupBy("e", "technique", "n", "param").agg(F.max("reads").alias("worst_query"), F.avg("reads").alias("avg_query"))
    runs = ends.select("e", F.col("y").alias("j"), F.when(F.size("cells") > 1, F.element_at("cells", 2) + 1).otherwise(0).alias("lo"))
    changed = runs.select("e", F.explode(F.sequence("lo", "j")).alias("u")).groupBy("e", "u").count()
    u = changed.groupBy(F.col("e").alias("_e")).agg(F.max("count").alias("worst_update"), F.avg("count").alias("avg_update"))
    return q.join(u, F.col("e") == F.col("_e")).select("technique", "n", "param", "worst_query", "avg_query", "worst_update", "avg_update")


STEPS = 1 << 24  # entries of a task's table of steps, 4 bytes each


def met_costs(places: DataFrame, encs: Sequence[tuple[str, AxisEncoding]], entries: int = STEPS) -> DataFrame:
    """Costs of encodings of axes, given as (axis, encoding), by the facts at their places (axis, c, facts): each fact changes its cell, and each two facts ask for the range from the place of one to that of the other.

    Every range is counted, on axes of any length: tasks count those of as many starts as a table of `entries` steps has room for. A range weighs as many as there are pairs of facts at its ends, in exact decimals; places without facts ask and change nothing, and an axis without facts has no row.
    """
    spark = places.sparkSession
    at = places.where(F.col("axis").isin([a for a, _ in encs])).select("axis", "c", "facts").collect()  # as many rows as the axes have cells: facts are scanned once
    asked = [(e.los(), *_held(at, a, e.n)) for a, e in encs]
    sent = spark.sparkContext.broadcast(asked)
    pieces = [(i, k, k + room) for i, (los, c, _) in enumerate(asked) for room in [max(1, entries // (len(los) + 1))] for k in range(0, len(c), room)]

    def steps(los: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """At [y, i], the cells that range starts[i]..y needs: the steps of the walks of both ends, of which cell j's goes on at los[j] - 1, until they meet."""
        out = np.full((len(los) + 1, len(starts)), -1, np.int32)  # row j: the walk of the end before cell j
        on, live, k = starts.copy(), np.arange(len(starts)), 0
        while len(live):
            out[on[live], live] = k
            live, k = live[on[live] > 0], k + 1
            on[live] = los[on[live] - 1]
        for j, up in enumerate(los.tolist(), 1):  # off the starts' own walks, each end is one step further than where it steps to
            out[j] = np.where(out[j] < 0, out[up] + 1, out[j])
        return out[1:]

    def work(batches):
        for batch in batches:
            out = []
            for e, first, last in zip(*[x.to_pylist() for x in batch.columns], strict=True):
                los, c, facts = sent.value[e]
                starts, before, table = c[first:last], facts[first:last], steps(los, c[first:last])
                if (len(los) + 1) * sum(before.tolist()) >= 1 << 63:
                    before = before.astype(object)  # sums may leave a bigint
                worst = reads = ranges = 0
                for y, k in zip(c[first:].tolist(), facts[first:].tolist(), strict=True):
                    m = int(np.searchsorted(starts, y, "right"))
                    row = table[y, :m]
                    worst, reads, ranges = max(worst, int(row.max())), reads + k * int(row.astype(before.dtype) @ before[:m]), ranges + k * int(before[:m].sum())
                out.append({"e": e, "worst": worst, "reads": Decimal(reads), "w": Decimal(ranges)})
            yield pa.RecordBatch.from_pylist(out, pa.schema([("e", pa.int32()), ("worst", pa.int64()), ("reads", pa.decimal128(38, 0)), ("w", pa.decimal128(38, 0))]))

    named = spark.createDataFrame([(i, a, e.describe(), e.name, e.n, param(e)) for i, (a, e) in enumerate(encs)], "e int, axis string, choice string, technique string, n int, param int")
    counted = spark.createDataFrame(pieces, "e int, first int, last int").mapInArrow(work, "e int, worst bigint, reads decimal(38,0), w decimal(38,0)")
    q = counted.groupBy("e").agg(F.max("worst").alias("worst_query"), mean(F.sum("reads"), F.sum("w")).alias("avg_query"))
    changes = [(i, *x) for i, ((_, e), (_, c, facts)) in enumerate(zip(encs, asked, strict=True)) for x in zip(e.update_costs()[c].tolist(), facts.tolist(), strict=True)]
    changed = spark.createDataFrame(changes, "e int, count bigint, facts bigint").withColumn("facts", F.col("facts").cast("decimal(19,0)"))
    u = changed.groupBy("e").agg(F.max("count").alias("worst_update"), weighted("count", "facts").alias("avg_update"))
    return named.join(q, "e").join(u, "e").select("axis", "choice", "technique", "n", "param", "worst_query", "avg_query", "worst_update", "avg_update")


def _held(at: Sequence, axis: str, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The places of an axis of n cells that have facts, in order, and how many."""
    on = np.array(sorted((r["c"], r["facts"]) for r in at if r["axis"] == axis and 0 <= r["c"] < n), np.int64).reshape(-1, 2)
    return on[:, 0], on[:, 1]


def product_costs(df: DataFrame, spec: CubeSpec, choices: Sequence[Sequence[AxisEncoding]]) -> list[tuple[int, float, int, float]]:
    """(worst_query, avg_query, worst_update, avg_update) of each choice of encodings for the first axes of a cube, by its facts df with coordinates c1..cd.

    Ranges of different axes do not depend on each other, so the costs are products of those that facts meet on the axes; the average change is counted over the facts, whose places may depend on each other. Facts are scanned twice. Without facts there is nothing to tell.
    """
    names = [a.name for a in spec.axes]
    every = list({(a, e.describe()): (a, e) for c in choices for a, e in zip(names, c, strict=False)}.values())
    met = {(r["axis"], r["choice"]): r for r in met_costs(places_of(df, spec), every).collect()}
    changed = [[F.element_at(F.array(*map(F.lit, e.update_costs().tolist())), F.col(c) + 1) for c, e in zip(spec.coords, choice, strict=False)] for choice in choices]
    sums = [F.sum(_product(k).cast("decimal(19,0)")).cast("double") for k in changed]
    means = place(df.select(*spec.coords), spec).agg(F.count("*").cast("double").alias("n"), *[x.alias(f"k{i}") for i, x in enumerate(sums)]).first()
    out = []
    for i, choice in enumerate(choices) if means["n"] else ():
        at = [met[a, e.describe()] for a, e in zip(names, choice, strict=False)]
        out.append((_product(r["worst_query"] for r in at), _product(r["avg_query"] for r in at), _product(r["worst_update"] for r in at), means[f"k{i}"] / means["n"]))
    return out


def weighted(value: str, weight: str):
    """A mean of whole numbers by whole weights."""
    return mean(F.sum(F.col(value).cast("decimal(10,0)") * F.col(weight)), F.sum(weight))


def mean(total, of):
    """One division of exact sums."""
    return total.cast("double") / of.cast("double")


def batch_costs(cells: DataFrame) -> DataFrame:
    """(qid, cells) of the coefficient rows of a batch: distinct cells read by each query."""
    return cells.groupBy("qid").agg(F.count_distinct("addr").alias("cells"))


def update_fan(layer: DataFrame) -> DataFrame:
    """(cells): rows of a layer, the stored cells that its changes change."""
    return layer.agg(F.count("*").alias("cells"))


def max_abs_error(a: DataFrame, b: DataFrame, keys: Sequence[str], value: str) -> DataFrame:
    """(max_error): the largest difference between two answers; a row on one side alone counts as against 0."""
    right = b.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col(value).alias("_value"))
    cond = reduce(lambda x, y: x & y, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys])
    both = a.join(right, cond, "full")
    return both.agg(F.coalesce(F.max(F.abs(F.coalesce(F.col(value), F.lit(0)) - F.coalesce(F.col("_value"), F.lit(0)))), F.lit(0)).alias("max_error"))


def candidates(n: int) -> list[AxisEncoding]:
    """Encodings to choose from for an axis: all five, with the tradeoffs of local blocks."""
    out: list[AxisEncoding] = [Raw(n), Prefix(n)]
    if n > 2:
        out += [Anchored(n), Nested(n)]
        out += [Local(n, t) for t in sorted({2, 3, 4, max(2, round(math.sqrt(n))), max(2, n // 4)}) if 2 <= t < n]
    return out


def axis_costs(spark: SparkSession, axes: Sequence[Sequence[AxisEncoding]], met: DataFrame | None = None, names: Sequence[str] = ()) -> list[DataFrame]:
    """For each axis, (choice, q, qa, u, ua) of its candidates: over all ranges and cells, or by the facts at the places `met` of axes of these names."""
    if met is None:
        rows = [[(e.describe(), e.worst_query(), e.avg_query(), e.worst_update(), e.avg_update()) for e in encs] for encs in axes]
    else:
        got = met_costs(met, [(a, e) for a, encs in zip(names, axes, strict=True) for e in encs]).collect()  # a row a candidate
        rows = [[(r["choice"], r["worst_query"], r["avg_query"], r["worst_update"], r["avg_update"]) for r in got if r["axis"] == a] for a in names]
    return [spark.createDataFrame(x, f"choice{i + 1} string, q{i + 1} bigint, qa{i + 1} double, u{i + 1} bigint, ua{i + 1} double") for i, x in enumerate(rows)]


def tradeoff_table(spark: SparkSession, axes: Sequence[Sequence[AxisEncoding]], average: bool = False, met: DataFrame | None = None, names: Sequence[str] = ()) -> DataFrame:
    """Every choice of one encoding an axis with its query and update cost: the product of the axes' cost tables, a few rows each."""
    tables = axis_costs(spark, axes, met, names)
    df = reduce(lambda a, b: a.crossJoin(F.broadcast(b)), tables)
    d = len(tables)
    q = reduce(lambda a, b: a * b, [F.col(f"{'qa' if average else 'q'}{i + 1}") for i in range(d)])
    u = reduce(lambda a, b: a * b, [F.col(f"{'ua' if average else 'u'}{i + 1}") for i in range(d)])
    return df.select(*[f"choice{i + 1}" for i in range(d)], q.alias("query_cost"), u.alias("update_cost"))


def pareto(table: DataFrame, query: str = "query_cost", update: str = "update_cost") -> DataFrame:
    """Choices that no other beats in one cost without losing in the other."""
    best = table.groupBy(query).agg(F.min(update).alias("_u"))
    order = Window.orderBy(query).rowsBetween(Window.unboundedPreceding, -1)  # distinct query costs of a table of choices
    best = best.withColumn("_before", F.min("_u").over(order)).where(F.col("_before").isNull() | (F.col("_u") < F.col("_before")))
    side = best.select(F.col(query).alias("_q"), "_u")
    return table.join(F.broadcast(side), (F.col(query) == F.col("_q")) & (F.col(update) == F.col("_u"))).drop("_q", "_u")


def construction_report(spark: SparkSession, spec: CubeSpec, base: DataFrame, kernel: str = "window") -> DataFrame:
    """(axis, technique, rows): cells that each axis's pass writes, counted as they pass by; their sum is the construction cost."""
    from pyspark.sql import Observation

    from .base import densify
    from .construct import encode_axis

    df, seen = densify(base, spec), []
    for i in range(spec.d):
        seen.append(Observation(f"axis{i + 1}"))
        df = encode_axis(df, spec, i, kernel).observe(seen[-1], F.count(F.lit(1)).alias("rows"))
    df.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(a.name, e.name, o.get["rows"]) for a, e, o in zip(spec.axes, spec.encodings, seen, strict=True)], "axis string, technique string, rows bigint")


def measure_run(df: DataFrame) -> dict:
    """Wall seconds, rows, and what the plan reads and moves of one run into no sink."""
    import time

    from pyspark.sql import Observation

    from ..plans.inspect import exchanges, pushed_filters, read_schema

    seen = Observation("run")
    began = time.perf_counter()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    return {"seconds": time.perf_counter() - began, "rows": seen.get["rows"], "exchanges": exchanges(df), "pushed": pushed_filters(df), "read": read_schema(df), "files": len(df.inputFiles())}
