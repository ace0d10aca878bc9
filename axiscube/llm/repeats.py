"""Which of very many 64-bit hashes come more than once: two Bloom filters, for those seen once and those seen twice.

Each partition keeps a pair. The pairs are cut into pieces and merged piece by piece (a bit set in the once-filters of two partitions is a bit of the
twice-filter, so nothing that repeats is missed), and the merged twice-filter, of `max_bits` at most, goes to the executors. For more hashes than that
serves, hashes are dealt into shards, each with a filter of those seen once; what comes again there is a table, as no executor could hold it.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise, sliced, trimmed

PIECE_BYTES = 1 << 16
HASHES = 3
Hashes = Callable[[pa.RecordBatch], tuple[np.ndarray, np.ndarray]]


def _positions(hashes: np.ndarray, bits: int) -> np.ndarray:
    """(HASHES, n) bit positions by double hashing; bits is a power of two."""
    step = (hashes >> np.uint64(33)) | np.uint64(1)
    return np.stack([(hashes + np.uint64(i) * step) & np.uint64(bits - 1) for i in range(HASHES)]).astype(np.int64)


def _get(bitmap: np.ndarray, pos: np.ndarray) -> np.ndarray:
    return ((bitmap[pos >> 3] >> (pos & 7).astype(np.uint8)) & 1).all(axis=0)


def _set(bitmap: np.ndarray, pos: np.ndarray) -> None:
    pos = pos.ravel()
    np.bitwise_or.at(bitmap, pos >> 3, (1 << (pos & 7)).astype(np.uint8))


def _piece_batch(rows) -> pa.RecordBatch:
    a, b, c = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int32()), pa.array(b, pa.binary()), pa.array(c, pa.binary())], names=["piece", "once", "twice"])


def _merge(table: pa.Table) -> pa.Table:
    once = twice = None
    for a, b in zip(table["once"], table["twice"], strict=True):
        a, b = (np.frombuffer(zlib.decompress(x.as_py()), np.uint8) for x in (a, b))
        if once is None:
            once, twice = a.copy(), b.copy()
        else:
            twice |= b | (once & a)
            once |= a
    return pa.Table.from_batches([_piece_batch([(table["piece"][0].as_py(), zlib.compress(once.tobytes(), 1), zlib.compress(twice.tobytes(), 1))])])


def _twice_filter(rows: DataFrame, hashes: Hashes, bits: int) -> np.ndarray:
    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once, twice = np.zeros(bits // 8, np.uint8), np.zeros(bits // 8, np.uint8)
        for batch in batches:
            for part in sliced(batch):
                h, count = hashes(part)
                pos = _positions(h, bits)
                _set(twice, pos[:, (count > 1) | _get(once, pos)])
                _set(once, pos)
        for at in range(0, bits // 8, PIECE_BYTES):
            a, b = once[at : at + PIECE_BYTES], twice[at : at + PIECE_BYTES]
            if a.any():
                yield _piece_batch([(at // PIECE_BYTES, zlib.compress(a.tobytes(), 1), zlib.compress(b.tobytes(), 1))])

    shape = "piece int, once binary, twice binary"
    fan = max(1, math.isqrt(rows.rdd.getNumPartitions()))
    made = rows.mapInArrow(trimmed(build), shape).withColumn("lane", F.pmod(F.spark_partition_id(), F.lit(fan)))
    merged = made.groupBy("piece", "lane").applyInArrow(lambda t: _merge(t.drop_columns(["lane"])), shape)
    if fan > 1:
        merged = merged.groupBy("piece").applyInArrow(_merge, shape)
    out = np.zeros(bits // 8, np.uint8)
    got = merged.select("piece", "twice").toArrow()  # bits / 8 bytes in all at most
    for at, twice in zip(got["piece"].to_pylist(), got["twice"].to_pylist(), strict=True):
        piece = np.frombuffer(zlib.decompress(twice), np.uint8)
        out[at * PIECE_BYTES : at * PIECE_BYTES + len(piece)] = piece
    return out


def _in_shards(rows: DataFrame, hashes: Hashes, shards: int, bits: int) -> DataFrame:
    """(h) of the hashes that may repeat. What comes again in a shard, or was counted more than once in a slice, is passed on, once a batch."""

    def dealt(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in sliced(batch):
                h, count = hashes(part)
                yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(count > 1)], names=["h", "many"])

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once = np.zeros(bits // 8, np.uint8)
        for batch in batches:
            h = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            own, count = np.unique(h, return_counts=True)
            several = count > 1
            several[np.searchsorted(own, h[batch.column(1).to_numpy(zero_copy_only=False)])] = True
            pos = _positions(own, bits)
            pick = several | _get(once, pos)
            _set(once, pos)
            yield pa.RecordBatch.from_arrays([pa.array(own[pick].view(np.int64))], names=["h"])

    return rows.mapInArrow(trimmed(dealt), "h bigint, many boolean").repartition(shards, "h").mapInArrow(trimmed(again), "h bigint").distinct()


class Repeats:
    """The hashes that may come more than once among `expected` of them. `hashes` gives the distinct ones of a slice of rows, and how often each counts."""

    def __init__(self, rows: DataFrame, hashes: Hashes, expected: int, bits_each: int = 4, max_bits: int = 1 << 28) -> None:
        self.held, self.table, self.bits = None, None, 0
        if expected * bits_each <= max_bits:
            self.bits = max(1 << 19, 1 << math.ceil(math.log2(max(1, expected * bits_each))))
            self.held = rows.sparkSession.sparkContext.broadcast(_twice_filter(rows, hashes, self.bits).tobytes())
        else:
            self.table = materialise(_in_shards(rows, hashes, -(-expected * bits_each // max_bits), max_bits), "repeats")

    def mask(self) -> Callable[[np.ndarray], np.ndarray]:
        """For executors: of hashes, which may repeat; all of them where that is a table, which `keep` then joins."""
        held, bits = self.held, self.bits

        def test(hashes: np.ndarray) -> np.ndarray:
            if held is None:
                return np.ones(len(hashes), bool)
            return _get(np.frombuffer(held.value, np.uint8), _positions(hashes, bits))

        return test

    def keep(self, rows: DataFrame, column: str) -> DataFrame:
        """rows, made with `mask`, whose hash (a signed long) may repeat."""
        if self.table is None:
            return rows
        return rows.join(self.table.withColumnRenamed("h", "_repeat"), F.col(column) == F.col("_repeat"), "left_semi")

    def discard(self) -> None:
        discard(self.table)
