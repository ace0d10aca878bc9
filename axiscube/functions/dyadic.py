"""Ranges and places as nodes of a binary tree over an axis, so that "place k lies in lo..hi" is an equi-join.

A range is the disjoint union of at most two nodes a level; a place lies in one node of each level. The two therefore share one key if the place is in the range, and none otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SHIFT = 40  # a key is the level, then the node


def levels(n: int) -> int:
    """Levels of the tree over n places, the root's included."""
    return max(1, n - 1).bit_length() + 1


def _key(level: int, node: Column) -> Column:
    return F.lit(level << SHIFT) + node.cast("long")


def path(k: Column, n: int) -> Column:
    """The keys of the nodes that hold place k, one a level."""
    return F.array(*[_key(v, F.shiftright(k.cast("long"), v)) for v in range(levels(n))])


def cover(lo: Column, hi: Column, n: int) -> Column:
    """The keys of the nodes that make up lo..hi; none for an empty range."""
    out = []
    for v in range(levels(n)):
        left, right = F.shiftright(lo.cast("long") + ((1 << v) - 1), v), F.shiftright(hi.cast("long") + 1, v)
        out.append(F.when((left < right) & (left % 2 == 1), _key(v, left)))
        out.append(F.when((left < right) & (right % 2 == 1), _key(v, right - 1)))
    return F.array_compact(F.array(*out))
