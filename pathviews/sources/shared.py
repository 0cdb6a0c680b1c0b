"""Reliable intermediate results in the folder that the session names for checkpoints, and code for Python workers."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Give Python workers this package, so that executors need no copy of their own."""
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    root = Path(__file__).resolve().parents[2]
    archive = os.path.join(tempfile.mkdtemp(), "pathviews_code.zip")
    with zipfile.ZipFile(archive, "w") as out:
        for source in sorted((root / "pathviews").rglob("*.py")):
            out.write(source, source.relative_to(root))
    context.addPyFile(archive)
    _SHIPPED.add(context.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; a local one only where the session names none."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        folder = Path(tempfile.mkdtemp(prefix="pathviews-")).as_uri()
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def settled_and_counted(frame: DataFrame) -> tuple[DataFrame, int]:
    """The frame written once as a table in the shared folder and read again, and its number of rows.

    A written table cuts lineage and survives lost executors as a reliable checkpoint does, but is
    computed once instead of twice; the rows are counted on the way.
    """
    spark = frame.sparkSession
    path = f"{shared_folder(spark)}/settled-{uuid.uuid4().hex}"
    seen = Observation()
    frame.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(path)
    return spark.read.schema(frame.schema).parquet(path), int(seen.get["n"])


def settled(frame: DataFrame) -> DataFrame:
    return settled_and_counted(frame)[0]
