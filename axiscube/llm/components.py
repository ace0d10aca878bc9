"""Connected components of a link table, in rounds of DataFrame joins; nothing is gathered on the driver."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def forest(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(2, n) star links that connect what the links (a, b) connect: each node to the smallest of its component."""
    nodes, at = np.unique(np.r_[a, b], return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[u], label[v])
        new = label.copy()
        np.minimum.at(new, label[u], low)
        np.minimum.at(new, label[v], low)
        while (new[new] != new).any():
            new = new[new]
        new = new[label]
        if (new == label).all():
            break
        label = new
    moved = label != np.arange(len(nodes))
    return np.stack([nodes[moved], nodes[label[moved]]])


def connected_components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node of links (a, b): the smallest node reachable.

    Alternates two star contractions until nothing changes: neighbours above a node move to its smallest
    neighbour, then neighbours below do. Each round shuffles the links alone and is written to the shared folder.
    """
    edges = materialise(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    if edges.isEmpty():
        return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    for _ in range(max_rounds):
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # Both sides of the joins are written tables, so that a node with very many links is split.
        least = materialise(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")), "least")
        large = materialise(both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct(), "links")
        low = materialise(large.groupBy("a").agg(F.min("b").alias("m")), "least")
        joined = large.join(low, "a")
        small = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        new = materialise(small, "links")
        # Done when every node has one link and no smaller end is itself linked to a smaller one.
        size = new.agg(F.count("*").alias("n"), F.count_distinct("a").alias("d")).first()
        stars = size["n"] == size["d"] and new.select(F.col("b").alias("a")).join(new.select("a"), "a", "left_semi").isEmpty()
        for t in (edges, least, large, low):
            discard(t)
        edges = new
        if stars:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = edges.select(F.col("b").alias("node")).distinct()
    out = materialise(edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots.select("node", F.col("node").alias("component"))), "components")
    discard(edges)
    return out
