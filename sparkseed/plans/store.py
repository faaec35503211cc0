"""The folder that driver and executors share, and the package shipped to executors."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (spark.checkpoint.dir); a temporary one on a single machine where it is unset, as in tests."""
    there = spark.conf.get("spark.checkpoint.dir", None)
    if not there:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            there = held.get()
        elif spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
            there = "file://" + tempfile.mkdtemp(prefix="sparkseed-")
            spark.sparkContext.setCheckpointDir(there)
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
    return there.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh folder below the shared one."""
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors, once per application, so that workers import it whatever their path is."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parents[1]
    path = Path(tempfile.mkdtemp(prefix="sparkseed-")) / "sparkseed.zip"
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f.relative_to(root.parent))
    spark.sparkContext.addPyFile(str(path))
    _SHIPPED.add(app)
