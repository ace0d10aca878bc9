"""Ablations at $BENCH_SF_DIR: kernels, encodings, layers, updates, streams, with cubes stored before queries are timed. Prints a table."""

from __future__ import annotations

import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def timed(df) -> float:
    """The better of two runs into no sink."""
    best = float("inf")
    for _ in range(2):
        began = time.perf_counter()
        df().write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - began)
    return best


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from axiscube import workloads as w
    from axiscube.operators import baselines, construct, query, update
    from axiscube.operators.base import base_cube
    from axiscube.sources import facts
    from axiscube.sources.facts import CUBES
    from axiscube.sources.store import CubeStore, work_folder

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    folder = work_folder(spark)

    def say(*cells) -> None:
        print("| " + " | ".join(f"{c:.2f}" if isinstance(c, float) else str(c) for c in cells) + " |", flush=True)

    encodings = {"c1": ["prefix", "anchored"], "c2": w.selection_encodings(), "c3": ["anchored"]}
    bases = {}
    for name, encs in encodings.items():
        spec = CUBES[name].spec.with_encodings(*encs)
        base_cube(CUBES[name].facts(spark, SF_DIR), spec).write.parquet(f"{folder}/{name}")
        bases[name] = spark.read.parquet(f"{folder}/{name}")
        say("base", name, "-", timed(lambda n=name, s=spec: base_cube(CUBES[n].facts(spark, SF_DIR), s)))
        for kernel in ("window", "scan", "tile", "scatter"):
            say("build", name, kernel, timed(lambda n=name, s=spec, k=kernel: construct.build_cube(bases[n], s, k)))

    rows = w.q_c1()
    c1 = CUBES["c1"]
    boxes = w.frame(spark, rows)
    say("batch", f"c1, {len(rows)} boxes", "facts by range join", timed(lambda: baselines.base_range_agg_batch(c1.facts(spark, SF_DIR).select("c1", "c2", F.col("v").alias("v_sum"), F.lit(1).alias("v_cnt")), c1.spec, boxes)))
    say("batch", f"c1, {len(rows)} boxes", "base cube", timed(lambda: baselines.base_range_agg_batch(bases["c1"], c1.spec, boxes)))
    for e in ("prefix", "anchored", "nested", "local"):
        spec = c1.spec.with_encodings(e, e)
        store = CubeStore(spark, f"{folder}/cube-{e}")
        store.create(construct.build_cube(bases["c1"], spec), spec)
        say("batch", f"c1, {len(rows)} boxes", f"cube, {e}", timed(lambda s=store, p=spec: query.range_agg_batch(s.read(), p, boxes)))
        say("one box", "c1", f"cube, {e}", timed(lambda s=store, p=spec: query.range_agg(s.read(), p, [(1, 3), (100, 700)])))
    say("one box", "c1", "facts", timed(lambda: baselines.scan_range_agg(c1.facts(spark, SF_DIR), c1.spec, [(1, 3), (100, 700)])))

    spec = c1.spec.with_encodings("prefix", "anchored")
    store = CubeStore(spark, f"{folder}/layers")
    store.create(construct.build_cube(bases["c1"], spec), spec)
    tenth = bases["c1"].where(F.pmod(F.xxhash64("addr"), F.lit(10)) == 0)
    say("update", "c1, a tenth of the cells", "layer", timed(lambda: update.apply_batch(spark.createDataFrame([], tenth.schema), spec, tenth, delta_cells=1200)))
    one = update.fan_out(bases["c1"].where("c1 = 2 and c2 = 700"), spec)
    for layers in (1, 4, 16):
        while len(store.layers()) < layers:
            store.append(one)
        say("batch", f"c1, {layers} layers", "cube, prefix x anchored", timed(lambda: query.range_agg_batch(store.read(), spec, boxes)))
    began = time.perf_counter()
    store.compact()
    say("compact", "c1, 16 layers", "-", time.perf_counter() - began)

    c6 = CUBES["c6"]
    spec6 = c6.spec.with_encodings("nested", "prefix", "raw")
    events = spark.read.parquet(f"{SF_DIR}/events.parquet")
    store6 = CubeStore(spark, f"{folder}/events")
    store6.create(construct.encode_scatter(base_cube(facts.event_cells(events.limit(0)), spec6), spec6), spec6)
    for k in range(3):
        part = events.where(F.pmod("event_id", F.lit(8)) == k)
        began = time.perf_counter()
        store6.append(construct.encode_scatter(base_cube(facts.event_cells(part), spec6), spec6))
        say("micro-batch", "c6, an eighth of the events", "layer", time.perf_counter() - began)


if __name__ == "__main__":
    main()
