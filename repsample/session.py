"""A local session for tests and the benchmark; a cluster brings its own."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path
from threading import Lock

from pyspark.sql import SparkSession


def local_session(cpus: str | int = "*", partitions: int = 8, memory: str = "8g") -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", memory)
        .config("spark.ui.enabled", "false")
        .config("spark.checkpoint.dir", "file://" + tempfile.mkdtemp(prefix="repsample-"))
        .getOrCreate()
    )


def scratch_dir(spark: SparkSession) -> str:
    """The folder that all executors share: ``spark.checkpoint.dir``; a temporary one where it is unset."""
    there = spark.conf.get("spark.checkpoint.dir", None)
    return (there or "file://" + tempfile.mkdtemp(prefix="repsample-")).rstrip("/")


_shipped: set[str] = set()
_shipping = Lock()


def ship_package(spark: SparkSession) -> None:
    """Send this repository's modules to the workers of a session that others started, once: their
    path need not hold it."""
    context = spark.sparkContext
    with _shipping:
        _ship(context)


def _ship(context) -> None:
    if context.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parents[1]
    path = Path(tempfile.mkdtemp(prefix="repsample-code-")) / "repsample_code.zip"
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as out:
        for file in sorted([*root.glob("*.py"), *(root / "repsample").rglob("*.py")]):
            out.write(file, file.relative_to(root))
    context.addPyFile(str(path))
    _shipped.add(context.applicationId)
