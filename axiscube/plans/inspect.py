"""What a physical plan says: for tests and reports."""

from __future__ import annotations

import contextlib
import io
import re
from collections import Counter

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    conf, key = df.sparkSession.conf, "spark.sql.maxMetadataStringLength"
    before, out = conf.get(key), io.StringIO()
    conf.set(key, "100000")
    try:
        with contextlib.redirect_stdout(out):
            df.explain("formatted")
    finally:
        conf.set(key, before)
    return out.getvalue()


def operators(df: DataFrame) -> Counter:
    """How often each operator stands in the plan's tree."""
    tree = plan_text(df).split("\n\n")[0]
    return Counter(re.findall(r"[+:* -]*([A-Z]\w+)(?: \w+)? (?:\(\d+\)|\w)", tree))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"^[ :+*-]*Exchange \(", plan_text(df), re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*)\]", plan_text(df))


def read_schema(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (.*)", plan_text(df))
