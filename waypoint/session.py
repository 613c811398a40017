"""Session helpers: the engine never needs settings that are fixed at start."""

from __future__ import annotations

import io
import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()

#: Rows of an Arrow batch: rows can be whole texts, and a batch is held several times over on its way to Python.
_BATCH, _BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", "2000"


def ship(spark: SparkSession) -> SparkSession:
    """Give every executor this package's code, once per application, whatever their search path is.

    It also lowers the rows of an Arrow batch, a setting that may change at any time, if it is the default.
    """
    context = spark.sparkContext
    if context.applicationId not in _shipped:
        root = Path(__file__).resolve().parent
        packed = io.BytesIO()
        with zipfile.ZipFile(packed, "w", zipfile.ZIP_DEFLATED) as z:
            for file in sorted(root.rglob("*.py")):
                z.write(file, str(file.relative_to(root.parent)))
        folder = tempfile.mkdtemp(prefix="code-")
        target = os.path.join(folder, "waypoint_code.zip")
        Path(target).write_bytes(packed.getvalue())
        context.addPyFile(target)
        if spark.conf.get(_BATCH) == "10000":  # the default; a value of the user's stays
            spark.conf.set(_BATCH, _BATCH_ROWS)
        _shipped.add(context.applicationId)
    return spark


def local_session(cores: str = "2", partitions: int = 4) -> SparkSession:
    """A small session for tests and the benchmark."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``, which all executors share.

    Where there is none, in local mode (as in tests) a folder of this machine serves; on a cluster that
    would be lost to the executors, so it is an error.
    """
    context = spark.sparkContext
    configured = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not configured:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        configured = tempfile.mkdtemp(prefix="shared-")
    if not context.getCheckpointDir():
        context.setCheckpointDir(configured)
    return (context.getCheckpointDir() if not spark.conf.get("spark.checkpoint.dir", None) else configured).rstrip("/")


def keep(df):
    """Cut the lineage of ``df`` in the shared checkpoint folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()
