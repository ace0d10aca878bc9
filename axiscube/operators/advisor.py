"""Which encoding for which axis: the cheapest choice under caps, by exact costs."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..techniques.core import AxisEncoding
from .costs import candidates, pareto, tradeoff_table, weighted


def advise(
    spark: SparkSession,
    spec: CubeSpec,
    queries_per_update: float = 1.0,
    max_query: float | None = None,
    max_update: float | None = None,
    average: bool = True,
    choices: Mapping[str, Sequence[AxisEncoding]] | None = None,
    met: DataFrame | None = None,
) -> DataFrame:
    """Undominated choices in the order of their cost: `queries_per_update` queries and one update. Caps leave choices out.

    `choices` states an axis's candidates by its name, such as encodings from its hierarchy; other axes have all five kinds.
    `met` (axis, c, facts) has the facts at the places of each axis, by which costs are then weighted: where facts are and what ranges lie between them; without it all ranges and cells count alike.
    """
    per_axis = [list((choices or {}).get(a.name) or candidates(a.cells)) for a in spec.axes]
    table = tradeoff_table(spark, per_axis, average, met, [a.name for a in spec.axes])
    if max_query is not None:
        table = table.where(F.col("query_cost") <= max_query)
    if max_update is not None:
        table = table.where(F.col("update_cost") <= max_update)
    cost = F.col("query_cost") * queries_per_update + F.col("update_cost")
    return pareto(table).withColumn("cost", cost).orderBy("cost", *[f"choice{i + 1}" for i in range(spec.d)])


def aligned_ranges(starts: Sequence[int], n: int, longest: int) -> list[tuple[int, int]]:
    """Ranges of 1 to `longest` whole nodes of a hierarchy level."""
    ends = [*starts[1:], n]
    return [(starts[i], ends[j] - 1) for i in range(len(starts)) for j in range(i, min(len(starts), i + longest))]


def workload_costs(places: DataFrame, encs: Mapping[str, AxisEncoding], workloads: Mapping[str, Sequence[tuple[int, int]]]) -> DataFrame:
    """(encoding, workload, ranges, avg_cells, max_cells, worst_update, avg_update), counted, of encodings of an axis by the facts at its places (c, facts).

    Each fact changes its cell and asks for every range of a workload that it lies in; ranges without facts are not asked.
    """
    spark = places.sparkSession
    held = spark.createDataFrame(places.select("c", "facts").collect(), "c int, facts bigint").withColumn("facts", F.col("facts").cast("decimal(19,0)"))  # a row a cell of the axis
    ranges = spark.createDataFrame([(kind, x, y) for kind, spans in workloads.items() for x, y in dict.fromkeys(spans)], "workload string, x int, y int")
    asked = ranges.join(F.broadcast(held), F.col("c").between(F.col("x"), F.col("y"))).groupBy("workload", "x", "y").agg(F.sum("facts").cast("decimal(27,0)").alias("w"))
    reads = [(name, kind, x, y, len(e.needed_for(x, y))) for name, e in encs.items() for kind, spans in workloads.items() for x, y in dict.fromkeys(spans)]
    cost = spark.createDataFrame(reads, "encoding string, workload string, x int, y int, reads bigint").join(asked, ["workload", "x", "y"])
    q = cost.groupBy("encoding", "workload").agg(F.count("*").alias("ranges"), weighted("reads", "w").alias("avg_cells"), F.max("reads").alias("max_cells"))
    changed = spark.createDataFrame([(name, u, k) for name, e in encs.items() for u, k in enumerate(e.update_costs().tolist())], "encoding string, c int, changed bigint")
    u = changed.join(held, "c").groupBy("encoding").agg(F.max("changed").alias("worst_update"), weighted("changed", "facts").alias("avg_update"))
    return q.join(u, "encoding").select("encoding", "workload", "ranges", "avg_cells", "max_cells", "worst_update", "avg_update")
