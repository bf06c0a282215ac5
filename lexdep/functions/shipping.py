"""Giving Python workers this package where the cluster has not installed it."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

PACKAGE = Path(__file__).resolve().parent.parent


def ship(spark: SparkSession) -> None:
    """Adds the package's sources to the session's Python files, once a Spark application."""
    context = spark.sparkContext
    if getattr(context, "_lexdep_shipped", None) == context.applicationId:
        return
    context._lexdep_shipped = context.applicationId
    if str(PACKAGE.parent) in os.environ.get("PYTHONPATH", "").split(os.pathsep) or "site-packages" in PACKAGE.parts:
        return  # the workers have it
    shared = (spark.conf.get("spark.checkpoint.dir", None) or "").removeprefix("file://")
    folder = tempfile.mkdtemp(prefix="lexdep-", dir=shared if shared.startswith("/") and os.path.isdir(shared) else None)
    target = os.path.join(folder, f"{PACKAGE.name}.zip")  # executors fetch it from the driver, wherever it lies
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as archive:
        for source in sorted(PACKAGE.rglob("*.py")):
            archive.write(source, source.relative_to(PACKAGE.parent))
    context.addPyFile(target)
