"""Shared helpers: byte tables, tables in the shared folder, Arrow maps that keep the other columns."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

UPPER = bytes(range(65, 91))
LOWER = bytes.maketrans(UPPER, UPPER.lower())
#: Lower-cases A-Z and turns every ASCII byte but letters and digits into a space; bytes from 128 stay.
WORD_BYTES = bytes(
    ord(chr(b).lower()) if b < 128 and chr(b).isalnum() else b if b >= 128 else 32 for b in range(256)
)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. A temporary one is set only in a local session where none is configured; on a cluster, executors would write to their own disks."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="axiscube-")
        atexit.register(shutil.rmtree, base, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/axiscube/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._axiscube_path = path  # type: ignore[attr-defined]
    _written.append(path)
    return out


_written: list[str] = []


def _delete(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


def release(spark: SparkSession) -> None:
    """Delete all tables that materialise made in this process and that are still there. For when the results that read them have been written."""
    while _written:
        _delete(spark, _written.pop())


def discard(df: DataFrame | None) -> None:
    """Delete a table made by materialise that nothing reads any more."""
    path = getattr(df, "_axiscube_path", None)
    if path:
        _delete(df.sparkSession, path)
        if path in _written:
            _written.remove(path)


def fresh(df: DataFrame, name: str) -> str:
    """A column name that df does not have."""
    while name.lower() in map(str.lower, df.columns):
        name += "_"
    return name


def texts_of(batch: pa.RecordBatch, name: str) -> list[bytes | None]:
    return batch.column(batch.schema.get_field_index(name)).cast(pa.binary()).to_pylist()


def put(batch: pa.RecordBatch, name: str, values: pa.Array) -> pa.RecordBatch:
    at = batch.schema.get_field_index(name)
    if at < 0:
        return batch.append_column(name, values)
    return batch.set_column(at, name, values)


def give_back() -> None:
    """Return freed memory to the system: Python workers stay alive between tasks and would keep it from the JVM beside them."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no malloc_trim
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def trimmed(work: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """A batch function that gives memory back when its partition ends."""

    def run(batches: Iterator) -> Iterator:
        try:
            yield from work(batches)
        finally:
            give_back()

    return run


def map_columns(
    df: DataFrame, work: Callable[[pa.RecordBatch], dict[str, pa.Array]], added: dict[str, T.DataType], limit: int = 4 << 20
) -> DataFrame:
    """df with columns computed a batch at a time; all others pass through as Arrow. A column of a name in `added` is replaced."""
    fields = [T.StructField(f.name, added.get(f.name, f.dataType), True) for f in df.schema.fields]
    have = {f.name for f in fields}
    fields += [T.StructField(n, t, True) for n, t in added.items() if n not in have]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in sliced(batch, limit):
                out = part
                for name, values in work(part).items():
                    out = put(out, name, values)
                yield out

    return df.mapInArrow(trimmed(run), T.StructType(fields))


def sliced(batch: pa.RecordBatch, limit: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Parts of about `limit` bytes, a row at least: very long texts never pile up in one step."""
    n = batch.num_rows
    step = max(1, n if batch.nbytes <= limit else int(n * limit / batch.nbytes))
    for at in range(0, n, step):
        yield batch.slice(at, step)


def held_out(doc_id) -> F.Column:
    """The rows that no label is learnt from."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, rows: int, id_col: str, text_col: str) -> DataFrame:
    """(id, text, y) of at most `rows` labelled documents outside the held-out part, chosen by a hash of the id.

    Labels that are null or conflict between rows of one id are left out. Only ids and labels are ranked, and
    the chosen ids (at most `rows`, a bounded parameter) are broadcast to the scan of the texts. Of rows that repeat an id, the least text counts.
    """
    ids = (
        labels.where(F.col(id_col).isNotNull() & F.col(label).isNotNull() & ~held_out(F.col(id_col)))
        .groupBy(F.col(id_col).alias("_id"))
        .agg(F.min(label).cast("int").alias("_y"), F.max(label).cast("int").alias("_y2"))
        .where("_y = _y2")
        .select("_id", "_y")
        .orderBy(F.xxhash64("_id"), "_id")
        .limit(rows)
    )
    return one_text_each(docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(ids), "_id"))


def one_text_each(sample: DataFrame) -> DataFrame:
    """(id, text, ...) with one row of each id, so that a bound of ids is one of rows."""
    return sample.groupBy("_id").agg(F.min("_text").alias("_text"), *[F.min(c).alias(c) for c in sample.columns if c not in ("_id", "_text")])
