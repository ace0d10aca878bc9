"""Removal of lines that repeat across documents.

Pass 1 keeps two Bloom filters of line hashes per partition: seen once, and seen twice or more. They are cut
into pieces, merged piece by piece (a bit set in the once-filters of two partitions is a bit of the
twice-filter, so nothing that repeats is missed) and only the merged twice-filter, whose size is at most
`max_filter_bits`, reaches the executors again. For more lines than that, hashes are dealt into shards with filters of their own, and what they have seen twice is a table.
Pass 2 shuffles the suspected keys alone, as 128-bit digests and pre-aggregated,
and counts the documents of each exactly, with its first occurrence. Pass 3 drops lines: by a packed broadcast of the confirmed
digests where their measured size is under `broadcast_bytes`, else by a join of the suspected occurrences.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import LOWER, discard, map_columns, materialise, sliced, texts_of, trimmed
from .repeats import Repeats


def line_keys(text: bytes | None) -> list[bytes]:
    """A line's key: ASCII white space stripped at both ends, A-Z lower-cased. Null and empty texts are one empty line."""
    return [x.strip() for x in (text or b"").translate(LOWER).split(b"\n")]


def long_enough(key: bytes, min_chars: int) -> bool:
    return len(key) >= min_chars and (min_chars <= 1 or len(key.decode("utf-8", "replace")) >= min_chars)


def digest(key: bytes) -> bytes:
    """What stands for a key: 16 bytes of a cryptographic hash, of which the filters take the first 8."""
    return hashlib.blake2b(key, digest_size=16).digest()


def _halves(digests: list[bytes]) -> np.ndarray:
    """(n, 2) numbers."""
    return np.frombuffer(b"".join(digests), np.uint64).reshape(-1, 2)


def _doc_digests(batch: pa.RecordBatch, text_col: str, min_chars: int) -> Iterator[list[bytes | None]]:
    """Of each document, the digest of each line; None for lines that are never dropped."""
    for text in texts_of(batch, text_col):
        yield [digest(k) if k and long_enough(k, min_chars) else None for k in line_keys(text)]


def _counted(batch: pa.RecordBatch, text_col: str, min_chars: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct filter hashes of some documents' lines, and of how many documents each is."""
    found = [d for ds in _doc_digests(batch, text_col, min_chars) for d in set(ds) if d is not None]
    return np.unique(_halves(found)[:, 0], return_counts=True)


class _Suspects:
    """Which lines may repeat, and the rows made of them."""

    def __init__(self, slim: DataFrame, min_chars: int, bits_per_line: int, max_filter_bits: int) -> None:
        feeds = F.octet_length("_text") - F.octet_length(F.replace("_text", F.lit("\n"), F.lit("")))
        lines = slim.agg(F.sum(feeds + 1).alias("n")).first()["n"] or 0
        self.min_chars = min_chars
        self.repeats = Repeats(slim.select("_text"), lambda part: _counted(part, "_text", min_chars), lines, bits_per_line, max_filter_bits)

    def rows(self, slim: DataFrame, emit: Callable[[pa.RecordBatch, list[list[tuple[int, bytes]]]], pa.RecordBatch | None], schema: T.StructType) -> DataFrame:
        """What `emit` makes of slices of (_id, _text) and of each document's suspected (line, digest); the schema has a column `digest`."""
        mask, min_chars = self.repeats.mask(), self.min_chars

        def work(batches):
            for batch in batches:
                for part in sliced(batch):
                    docs = [[(n, d) for n, d in enumerate(ds) if d is not None] for ds in _doc_digests(part, "_text", min_chars)]
                    hit = iter(mask(_halves([d for ds in docs for _, d in ds])[:, 0]).tolist())
                    out = emit(part, [[x for x in ds if next(hit)] for ds in docs])
                    if out is not None:
                        yield out.append_column("_h", pa.array(_halves(out["digest"].to_pylist())[:, 0].view(np.int64)))

        made = slim.mapInArrow(trimmed(work), T.StructType([*schema.fields, T.StructField("_h", T.LongType())]))
        return self.repeats.keep(made, "_h").drop("_h")


def _slim(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).alias("_id"), F.unhex(F.md5(F.col(text_col))).alias("_md5"), F.col(text_col).alias("_text"))


def _order(place: tuple) -> tuple:
    """Places (id, line) in order; a null id comes last."""
    return place[0] is None, 0 if place[0] is None else place[0], place[1]


def _repeated(slim: DataFrame, suspects: _Suspects, min_docs: int) -> DataFrame:
    def emit(part: pa.RecordBatch, docs: list[list[tuple[int, bytes]]]) -> pa.RecordBatch | None:
        found: dict[bytes, list] = {}
        for i, lines in zip(part.column(0).to_pylist(), docs, strict=True):
            for d, n in {d: n for n, d in reversed(lines)}.items():  # the first line of each digest
                x = found.get(d)
                if x is None:
                    found[d] = [1, (i, n)]
                else:
                    x[0] += 1
                    if _order((i, n)) < _order(x[1]):
                        x[1] = (i, n)
        if not found:
            return None
        values = found.values()
        columns = [pa.array(list(found), pa.binary()), pa.array([x[0] for x in values], pa.int64()), pa.array([x[1][0] for x in values], part.schema.field(0).type), pa.array([x[1][1] for x in values], pa.int64())]
        return pa.RecordBatch.from_arrays(columns, names=["digest", "n", "id", "line"])

    kinds = [("digest", T.BinaryType()), ("n", T.LongType()), ("id", slim.schema["_id"].dataType), ("line", T.LongType())]
    rows = suspects.rows(slim.drop("_md5"), emit, T.StructType([T.StructField(n, t) for n, t in kinds]))
    first = F.min(F.struct(F.col("id").isNull(), "id", "line"))
    made = rows.groupBy("digest").agg(F.sum("n").alias("n_docs"), first.alias("f")).where(F.col("n_docs") >= min_docs)
    return made.select("digest", "n_docs", F.col("f.id").alias("first_id"), F.col("f.line").alias("first_line"))


def repeated_keys(
    docs: DataFrame,
    min_docs: int,
    min_chars: int = 1,
    id_col: str = "doc_id",
    text_col: str = "text",
    bits_per_line: int = 4,
    max_filter_bits: int = 1 << 28,
) -> DataFrame:
    """(digest, n_docs, first_id, first_line) of the keys found in at least `min_docs` documents (rows), exactly counted. Keys are told apart by 128-bit digests."""
    slim = _slim(docs, id_col, text_col)
    return _repeated(slim, _Suspects(slim, min_chars, bits_per_line, max_filter_bits), min_docs)


KEY_BYTES = 64  # of a confirmed key as executors hold it: its digest, its first place, and as much again while it is made


def drop_repeated_lines(
    docs: DataFrame,
    min_docs: int = 2,
    keep: str = "first",
    min_chars: int = 1,
    id_col: str = "doc_id",
    text_col: str = "text",
    broadcast_bytes: int = 64 << 20,
    bits_per_line: int = 4,
    max_filter_bits: int = 1 << 28,
) -> DataFrame:
    """docs with `text` less its repeated lines, and n_lines, n_dropped (long).

    A key found in at least `min_docs` documents (rows) loses all its lines (keep="none") or all but the first line
    of the document with the smallest id (keep="first"; rows that repeat that id all keep theirs). Null texts stay
    null: one line, none dropped. Empty keys are never dropped. Columns named n_lines or n_dropped are replaced.
    """
    if keep not in ("first", "none"):
        raise ValueError("keep is 'first' or 'none'")
    slim = _slim(docs, id_col, text_col)
    suspects = _Suspects(slim, min_chars, bits_per_line, max_filter_bits)
    found = materialise(_repeated(slim, suspects, min_docs), "repeated-lines")
    if found.count() * KEY_BYTES <= broadcast_bytes:
        held = docs.sparkSession.sparkContext.broadcast(_Confirmed(found.select("digest", "first_id", "first_line").toArrow()))
        discard(found)
        suspects.repeats.discard()
        return _drop_by_lookup(docs, held, keep, min_chars, id_col, text_col)
    return _drop_by_join(docs, slim, suspects, found, keep, id_col, text_col)


class _Confirmed:
    """Digests in order, with the first place of each, packed."""

    def __init__(self, found: pa.Table) -> None:
        halves = _halves(found["digest"].to_pylist())
        order = np.lexsort((halves[:, 1], halves[:, 0]))
        self.high, self.low = halves[order, 0], halves[order, 1]
        self.first_id = found["first_id"].combine_chunks().take(pa.array(order))
        self.first_line = found["first_line"].to_numpy()[order]
        starts = np.flatnonzero(np.r_[True, self.high[1:] != self.high[:-1]]) if len(order) else np.zeros(0, np.int64)
        self.longest = int(np.diff(np.r_[starts, len(order)]).max(initial=0))  # digests that share their first half

    def find(self, digests: list[bytes]) -> np.ndarray:
        """The place of each digest, or -1."""
        out = np.full(len(digests), -1)
        if digests and len(self.high):
            halves = _halves(digests)
            at = np.searchsorted(self.high, halves[:, 0])
            for k in range(self.longest):
                near = np.minimum(at + k, len(self.high) - 1)
                out = np.where((self.high[near] == halves[:, 0]) & (self.low[near] == halves[:, 1]), near, out)
        return out


ADDED = {"n_lines": T.LongType(), "n_dropped": T.LongType()}


def _result(text_col: str, texts: list[bytes | None], gone: list[set[int]]) -> dict[str, pa.Array]:
    """The columns of texts less the lines of given numbers."""
    lines = [1 + (t or b"").count(b"\n") for t in texts]
    left = [b"\n".join([x for n, x in enumerate(t.split(b"\n")) if n not in g]) if g else t for t, g in zip(texts, gone, strict=True)]
    return {
        text_col: pa.array(left, pa.binary()).cast(pa.string()),
        "n_lines": pa.array(lines, pa.int64()),
        "n_dropped": pa.array([len(g) for g in gone], pa.int64()),
    }


def _drop_by_lookup(docs: DataFrame, held, keep: str, min_chars: int, id_col: str, text_col: str) -> DataFrame:
    def work(batch: pa.RecordBatch):
        confirmed = held.value
        flat = [(r, n, d) for r, ds in enumerate(_doc_digests(batch, text_col, min_chars)) for n, d in enumerate(ds) if d is not None]
        at = confirmed.find([d for *_, d in flat])
        gone: list[set[int]] = [set() for _ in range(batch.num_rows)]
        hits = np.flatnonzero(at >= 0)
        if keep == "first":
            ids = batch.column(batch.schema.get_field_index(id_col)).to_pylist()
            firsts = confirmed.first_id.take(pa.array(at[hits])).to_pylist()
            for k, first, line in zip(hits.tolist(), firsts, confirmed.first_line[at[hits]].tolist(), strict=True):
                r, n, _ = flat[k]
                if (ids[r], n) != (first, line):
                    gone[r].add(n)
        else:
            for k in hits.tolist():
                gone[flat[k][0]].add(flat[k][1])
        return _result(text_col, texts_of(batch, text_col), gone)

    return map_columns(docs, work, ADDED | {text_col: T.StringType()})


def _drop_by_join(docs: DataFrame, slim: DataFrame, suspects: _Suspects, found: DataFrame, keep: str, id_col: str, text_col: str) -> DataFrame:
    """For more confirmed keys than may be broadcast: the suspected occurrences meet their keys in a shuffle that adaptive execution splits where a key is hot, and documents meet the numbers of their lines that go."""

    def emit(part: pa.RecordBatch, rows: list[list[tuple[int, bytes]]]) -> pa.RecordBatch | None:
        flat = [(r, n, d) for r, ds in enumerate(rows) for n, d in ds]
        if not flat:
            return None
        at, lines, digests = zip(*flat, strict=True)
        take = pa.array(at, pa.int64())
        return pa.RecordBatch.from_arrays([part.column(0).take(take), part.column(1).take(take), pa.array(lines, pa.int64()), pa.array(digests, pa.binary())], names=["_id", "_md5", "line", "digest"])

    kinds = [("_id", slim.schema["_id"].dataType), ("_md5", T.BinaryType()), ("line", T.LongType()), ("digest", T.BinaryType())]
    hit = suspects.rows(slim.where("_text is not null"), emit, T.StructType([T.StructField(n, t) for n, t in kinds])).join(found, "digest")
    if keep == "first":
        hit = hit.where(~(F.col("_id").eqNullSafe(F.col("first_id")) & (F.col("line") == F.col("first_line"))))
    gone = hit.groupBy("_id", "_md5").agg(F.collect_set("line").alias("_gone")).withColumnsRenamed({"_id": "_gid", "_md5": "_gmd5"})
    names = [c for c in docs.columns if c not in ADDED]
    shape = F.struct(*[F.col(c) for c in names]).alias("_doc")  # in one column, so that no name of docs clashes
    keyed = docs.select(shape, F.col(id_col).alias("_id"), F.unhex(F.md5(F.col(text_col))).alias("_md5"))
    keyed = keyed.join(gone, F.col("_id").eqNullSafe(F.col("_gid")) & (F.col("_md5") == F.col("_gmd5")), "left").select(F.col("_gone").alias("_lines"), "_doc")

    def work(batch: pa.RecordBatch):
        doc = batch.column(batch.schema.get_field_index("_doc"))
        texts = doc.field(names.index(text_col)).cast(pa.binary()).to_pylist()
        gone = [set(x or ()) for x in batch.column(batch.schema.get_field_index("_lines")).to_pylist()]
        made = _result("_out", texts, gone)
        return {"_out": made["_out"], "_n": made["n_lines"], "_k": made["n_dropped"]}

    made = map_columns(keyed, work, {"_out": T.StringType(), "_n": T.LongType(), "_k": T.LongType()})
    counts = {"n_lines": "_n", "n_dropped": "_k"}
    order = [*docs.columns, *[c for c in ADDED if c not in docs.columns]]
    return made.select(*[F.col("_out" if c == text_col else counts[c] if c in counts else f"_doc.`{c}`").alias(c) for c in order])
