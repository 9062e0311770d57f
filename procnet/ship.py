"""Sends this package to executors that do not share the driver's file system."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SENT: set[str] = set()
#: What a Python worker is sent at a time: texts differ in length by orders of magnitude, so a batch is bounded by bytes as well.
BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": "2000", "spark.sql.execution.arrow.maxBytesPerBatch": str(4 << 20)}


def ship(spark: SparkSession) -> None:
    """Adds a zip of the package to the session's context, once; Spark's own file server delivers it."""
    sc = spark.sparkContext
    for key, value in BATCHES.items():
        spark.conf.set(key, value)
    if sc.applicationId in _SENT:
        return
    root = Path(__file__).resolve().parent
    path = os.path.join(tempfile.mkdtemp(), f"{root.name}_code.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, str(Path(root.name) / f.relative_to(root)))
    sc.addPyFile(path)
    _SENT.add(sc.applicationId)


def checkpoints(spark: SparkSession) -> None:
    """Keeps the cluster's checkpoint folder; sets one only where none is set, as in tests."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        given = spark.conf.get("spark.checkpoint.dir", None)
        if not given and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(given or os.path.join(tempfile.gettempdir(), "procnet-checkpoints"))


def stored(df: DataFrame) -> DataFrame:
    """The frame as a table in the shared checkpoint folder, read again.

    Unlike a checkpoint it has the size of its files as its estimate; a checkpoint keeps the estimate of its plan, which
    joins multiply, so that it grows without bound over the levels of a recursion.
    """
    path = f"{df.sparkSession.sparkContext.getCheckpointDir()}/stored-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
