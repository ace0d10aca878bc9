"""A cube store: layers of cells as Parquet, by layer and tile, sorted by address within files."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..domain import CubeSpec
from ..measures import combine

TILE = 1 << 20  # cells of a tile: neighbouring addresses share files


def _fs(spark: SparkSession, path: str):
    sc = spark.sparkContext
    p = sc._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(sc._jsc.hadoopConfiguration()), p


def work_folder(spark: SparkSession) -> str:
    """A new folder for intermediate tables, under the shared folder of the session; without one, a local session gets a temporary folder, and others are refused."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="axiscube-")
        atexit.register(shutil.rmtree, base, ignore_errors=True)
    return f"{base.rstrip('/')}/axiscube-{uuid.uuid4().hex}"


class CubeStore:
    """A cube in a folder. Readers add layers up; a layer's folder is written whole or not at all, and again over itself if its batch is replayed."""

    def __init__(self, spark: SparkSession, path: str, tile: int = TILE) -> None:
        self.spark, self.path, self.tile = spark, path.rstrip("/"), tile

    def create(self, cube: DataFrame, spec: CubeSpec) -> None:
        text = spec.to_json()
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{self.path}/meta")
        self.write_layer(cube, 0)

    @property
    def spec(self) -> CubeSpec:
        return CubeSpec.from_json(self.spark.read.text(f"{self.path}/meta", wholetext=True).first()["value"].strip())

    def write_layer(self, cells: DataFrame, layer: int) -> None:
        """One layer, dealt by address and sorted, so that row groups hold narrow ranges of addresses; a Bloom filter serves single addresses."""
        out = cells.withColumn("tile", ((F.col("addr") - F.pmod(F.col("addr"), F.lit(self.tile))) / F.lit(self.tile)).cast("int"))
        dealt = out.repartitionByRange("addr").sortWithinPartitions("tile", "addr")
        writer = dealt.write.mode("overwrite").partitionBy("tile").option("parquet.bloom.filter.enabled#addr", "true")
        writer.parquet(f"{self.path}/layers/layer={layer}")

    def layers(self) -> list[int]:
        fs, p = _fs(self.spark, f"{self.path}/layers")
        found = [s.getPath() for s in fs.listStatus(p) if s.isDirectory()]
        done = [x for x in found if fs.exists(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(x, "_SUCCESS"))]
        return sorted(int(x.getName().split("=")[1]) for x in done)

    def read(self, layers: list[int] | None = None) -> DataFrame:
        """The cells of all finished layers, as of now: queries over them add up; compacted() has a row for each cell."""
        which = self.layers() if layers is None else layers
        return self.spark.read.option("basePath", f"{self.path}/layers").parquet(*[f"{self.path}/layers/layer={k}" for k in which])

    def compacted(self) -> DataFrame:
        spec = self.spec
        return self.read().groupBy("addr", *spec.coords).agg(*[combine(v, spec.group(v)).alias(v) for v in spec.values])

    def append(self, cells: DataFrame, layer: int | None = None) -> int:
        number = (max(self.layers(), default=-1) + 1) if layer is None else layer
        self.write_layer(cells, number)
        return number

    def compact(self) -> None:
        """Sum all layers into the next one, then drop the old: a reader between the two steps must pin its layers."""
        old = self.layers()
        spec = self.spec
        self.write_layer(self.compacted().select("addr", *spec.coords, *spec.values), max(old) + 1)
        fs, _ = _fs(self.spark, self.path)
        for k in old:
            fs.delete(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/layers/layer={k}"), True)

    def overwrite_tiles(self, cells: DataFrame, layer: int) -> None:
        """Replace the tiles of a layer that `cells` has, and no others."""
        out = cells.withColumn("tile", ((F.col("addr") - F.pmod(F.col("addr"), F.lit(self.tile))) / F.lit(self.tile)).cast("int"))
        writer = out.repartitionByRange("addr").sortWithinPartitions("tile", "addr").write.mode("overwrite").option("partitionOverwriteMode", "dynamic")
        writer.partitionBy("tile").parquet(f"{self.path}/layers/layer={layer}")
