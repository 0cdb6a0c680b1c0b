"""What the operators of this subpackage share: shared-folder tables, shipped code, small helpers."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import ship_package

#: ASCII white space that separates words, as a Java character-class body.
BLANK = r"\x20\x09-\x0D"


def return_memory() -> None:
    """Let this worker give memory back to the system, now and once Arrow's buffers are free: workers live on
    between tasks."""
    import ctypes

    import pyarrow as pa

    pa.set_memory_pool(pa.system_memory_pool())
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a local one only for a local master without any."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir names no folder that the driver and the executors share")
        folder = Path(tempfile.mkdtemp(prefix="pathviews-")).as_uri()
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def stored(frame: DataFrame, name: str) -> DataFrame:
    """The frame written as a Parquet table in the shared folder and read again.

    Parquet rather than a checkpoint where the frame is large: it is compressed and prunes columns.
    """
    return frame.sparkSession.read.schema(frame.schema).parquet(store(frame, name))


def store(frame: DataFrame, name: str) -> str:
    path = f"{shared_folder(frame.sparkSession)}/{name}-{uuid.uuid4().hex}"
    frame.write.parquet(path)
    return path


class Tables:
    """Tables that one run of an operator writes, each removed when nothing reads it any more."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, {}

    def keep(self, frame: DataFrame, name: str) -> DataFrame:
        path = store(frame, name)
        table = self.spark.read.schema(frame.schema).parquet(path)
        self.paths[id(table)] = (table, path)
        return table

    def drop(self, *tables: DataFrame) -> None:
        for table in tables:
            remove(self.spark, self.paths.pop(id(table))[1])

    def drop_all(self, but: DataFrame | None = None) -> None:
        for table, _ in list(self.paths.values()):
            if table is not but:
                self.drop(table)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a table that ``store`` wrote and that no later read needs."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def shielded(frame: DataFrame, run: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """What ``run`` makes of the frame, with the frame's columns that begin as operators' own ones do out of its way."""
    mark = uuid.uuid4().hex
    away = {c: f"c{i}_{mark}" for i, c in enumerate(frame.columns) if c.startswith("__")}
    out = run(frame.withColumnsRenamed(away)) if away else run(frame)
    return out.withColumnsRenamed({v: k for k, v in away.items()}) if away else out


def one_text(rows: DataFrame) -> DataFrame:
    """One row (doc_id, __y, text) of each labelled document, by the text's hash: repeated ids do not add up."""
    return rows.groupBy("doc_id", "__y").agg(F.min_by("text", F.xxhash64("text")).alias("text"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
