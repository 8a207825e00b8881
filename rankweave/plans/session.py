"""Session helpers: shipping the package to Python workers, and the recommended settings."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship_package(spark: SparkSession) -> SparkSession:
    """Give the session's Python workers this package, once per application.

    Workers that already import it from their path keep doing so; the archive only adds a place to look.
    """
    context = spark.sparkContext
    if getattr(context, "_rankweave_shipped", False):
        return spark
    root = Path(__file__).resolve().parents[1]
    handle, name = tempfile.mkstemp(prefix="rankweave-", suffix=".zip")
    os.close(handle)
    with zipfile.ZipFile(name, "w", zipfile.ZIP_DEFLATED) as packed:
        for source in sorted(root.rglob("*.py")):
            packed.write(source, source.relative_to(root.parent))
    context.addPyFile(name)
    context._rankweave_shipped = True
    return spark


def local_session(threads: int = 8, partitions: int = 8) -> SparkSession:
    """A session for tests and benchmarks on one machine."""
    return (
        SparkSession.builder.master(f"local[{threads}]").appName("rankweave")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", os.environ.get("RANKWEAVE_DRIVER_MEMORY", "6g"))
        .getOrCreate()
    )
