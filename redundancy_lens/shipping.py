"""Hands the package's source to the executors, so that batch functions can be imported wherever they run."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> SparkSession:
    """Add the package to the session's Python files, once a Spark context. No setting is changed."""
    context = spark.sparkContext
    if not getattr(context, "_package_shipped", False):
        package = Path(__file__).resolve().parent
        if package.is_dir():
            target = Path(tempfile.mkdtemp()) / f"{package.name}.zip"
            with zipfile.ZipFile(target, "w") as z:
                for source in sorted(package.rglob("*.py")):
                    z.write(source, source.relative_to(package.parent))
            context.addPyFile(str(target))
        context._package_shipped = True
    return spark
