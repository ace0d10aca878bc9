"""Facts with coordinates from the given tables: the cubes that workloads use."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..domain import Axis, CubeSpec, axes
from ..functions import ordinals as o
from ..measures import Measure

ORIGIN_YEAR, ORIGIN = 1995, "1995-01-01"


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of a table; the scan reads no others."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, kind: str, path: str, schema: T.StructType | str | None = None, **options) -> DataFrame:
    """Facts of any of Spark's sources: parquet, orc, csv, json, text, jdbc. Text formats take a stated schema rather than a scan to infer one."""
    if kind in ("csv", "json") and schema is None:
        raise ValueError("state the schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def _sum_count(source: str | None) -> tuple[Measure, ...]:
    return (Measure("avg", source, "v"),) if source else (Measure("count", None, "v"),)


def nation_axis(spark, sf_dir) -> DataFrame:
    """Nations ordered by (region, nation), so that each region is a range. The dimension tables have 25 and 5 rows at every scale."""
    n = table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    return o.dictionary(n, "n_nationkey", "n_regionkey")


def c1(spark, d):
    orders = table(spark, d, "orders", "o_custkey", "o_orderdate", "o_totalprice")
    people = table(spark, d, "customer", "c_custkey", "c_nationkey").join(F.broadcast(table(spark, d, "nation", "n_nationkey", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_regionkey")
    df = orders.join(people, F.col("o_custkey") == F.col("c_custkey"))
    return df.select(F.col("n_regionkey").alias("c1"), o.day(F.col("o_orderdate"), ORIGIN).alias("c2"), o.cents(F.col("o_totalprice")).alias("v"))


def c2(spark, d):
    li = table(spark, d, "lineitem", "l_suppkey", "l_quantity", "l_extendedprice", "l_linestatus", "l_shipdate")
    supp = table(spark, d, "supplier", "s_suppkey", "s_nationkey")
    supp = supp.join(F.broadcast(nation_axis(spark, d)), F.col("s_nationkey") == F.col("label")).select("s_suppkey", F.col("ordinal").alias("c2"))
    df = li.join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    return df.select(o.month(F.col("l_shipdate"), ORIGIN_YEAR).alias("c1"), "c2", o.offset(F.col("l_quantity"), 1).alias("c3"), (F.col("l_linestatus") == "O").cast("int").alias("c4"), o.cents(F.col("l_extendedprice")).alias("v"))


def c3(spark, d):
    return table(spark, d, "lineitem", "l_shipdate", "l_extendedprice").select(o.day(F.col("l_shipdate"), ORIGIN).alias("c1"), o.cents(F.col("l_extendedprice")).alias("v"))


def c4(spark, d):
    p = table(spark, d, "part", "p_size", "p_brand", "p_type", "p_retailprice")
    kinds = o.dictionary(p, "p_type").select(F.col("label").alias("_t"), F.col("ordinal").alias("c3"))
    number = F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int")
    ranks = p.select(number.alias("_n")).distinct()
    from pyspark.sql import Window

    ranks = ranks.withColumn("c2", (F.row_number().over(Window.orderBy("_n")) - 1).cast("int"))
    df = p.withColumn("_b", number).join(F.broadcast(ranks), F.col("_b") == F.col("_n")).join(F.broadcast(kinds), F.col("p_type") == F.col("_t"))
    return df.select(o.offset(F.col("p_size"), 1).alias("c1"), "c2", "c3", o.cents(F.col("p_retailprice")).alias("v"))


def c5(spark, d):
    c = table(spark, d, "customer", "c_nationkey", "c_mktsegment", "c_acctbal")
    c = o.encode_by(c, "c_nationkey", nation_axis(spark, d), "c1")
    c = o.encode_by(c, "c_mktsegment", o.dictionary(table(spark, d, "customer", "c_mktsegment"), "c_mktsegment"), "c2")
    return c.select("c1", "c2", o.cents(F.col("c_acctbal")).alias("v"))


def c6(spark, d):
    return event_cells(table(spark, d, "events", "event_id", "ts", "event_type", "user_id", "value"))


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def event_cells(events: DataFrame, *more: Column) -> DataFrame:
    kind = F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type")).cast("int") - 1
    return events.select(o.hour(F.col("ts"), "2024-01-01").alias("c1"), kind.alias("c2"), F.pmod("user_id", F.lit(16)).cast("int").alias("c3"), o.cents(F.col("value")).alias("v"), *more)


def c7(spark, d):
    docs = table(spark, d, "documents", "lang", "source", "n_chars")
    df = o.encode_by(docs, "lang", o.dictionary(docs, "lang"), "c1")
    df = o.encode_by(df, "source", o.dictionary(docs, "source"), "c2")
    return df.select("c1", "c2", o.log_band(F.col("n_chars")).alias("c3"), F.col("n_chars").alias("v"))


def c8(spark, d):
    docs = table(spark, d, "documents", "doc_id", "lang")
    df = table(spark, d, "labels", "doc_id", "quality", "toxic").join(docs, "doc_id")
    return o.encode_by(df, "lang", o.dictionary(docs, "lang"), "c3").select(F.col("quality").alias("c1"), F.col("toxic").alias("c2"), "c3")


def c9(spark, d):
    df = table(spark, d, "conversations", "turn", "role", "text")
    return o.encode_by(df, "role", o.dictionary(df, "role"), "c2").select(F.col("turn").cast("int").alias("c1"), "c2", F.length("text").cast("long").alias("v"))


def c10(spark, d):
    return table(spark, d, "pages", "html").select(o.bucket(F.length("html"), 1000, 32).alias("c1"))


def c11(spark, d):
    e = table(spark, d, "embeddings", "label", "embedding").select("label", F.posexplode("embedding").alias("c2", "x"))
    return e.select(F.col("label").alias("c1"), "c2", F.round(F.col("x").cast("double") * 1_000_000).cast("bigint").alias("v"))


def c12(spark, d):
    li = table(spark, d, "lineitem", "l_discount", "l_tax", "l_quantity", "l_extendedprice")
    return li.select(o.scaled(F.col("l_discount")).alias("c1"), o.scaled(F.col("l_tax")).alias("c2"), o.offset(F.col("l_quantity"), 1).alias("c3"), o.cents(F.col("l_extendedprice")).alias("v"))


@dataclass(frozen=True)
class Cube:
    facts: Callable[[SparkSession, str], DataFrame]
    spec: CubeSpec


CUBES: dict[str, Cube] = {
    "c1": Cube(c1, CubeSpec(axes(("region", 5), ("order_day", 2405)), _sum_count("v"))),
    "c2": Cube(c2, CubeSpec(axes(("ship_month", 83), ("nation", 25), ("quantity", 50), ("linestatus", 2)), _sum_count("v"))),
    "c3": Cube(c3, CubeSpec(axes(("ship_day", 2500)), _sum_count("v"))),
    "c4": Cube(c4, CubeSpec(axes(("size", 50), ("brand", 25), ("type", 6)), _sum_count("v"))),
    "c5": Cube(c5, CubeSpec(axes(("nation", 25), ("segment", 5)), _sum_count("v"))),
    "c6": Cube(c6, CubeSpec((Axis("hour", 720), Axis("event_type", 5), Axis("user", 16)), _sum_count("v"))),
    "c7": Cube(c7, CubeSpec((Axis("lang", 4), Axis("source", 20), Axis("band", 18, outside="clamp")), _sum_count("v"))),
    "c8": Cube(c8, CubeSpec(axes(("quality", 2), ("toxic", 2), ("lang", 4)), _sum_count(None))),
    "c9": Cube(c9, CubeSpec((Axis("turn", 8, outside="clamp"), Axis("role", 3)), _sum_count("v"))),
    "c10": Cube(c10, CubeSpec(axes(("html_band", 32)), _sum_count(None))),
    "c11": Cube(c11, CubeSpec(axes(("label", 10), ("position", 64)), (Measure("sum", "v", "v"),))),
    "c12": Cube(c12, CubeSpec(axes(("discount", 11), ("tax", 9), ("quantity", 50)), _sum_count("v"))),
}
