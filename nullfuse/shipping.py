"""Make this package importable on the executors."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package with the application, once: executors need no installed copy."""
    context = spark.sparkContext
    if context.applicationId in _shipped:
        return
    _shipped.add(context.applicationId)
    home = Path(__file__).parent
    to = f"{tempfile.mkdtemp(prefix='nullfuse-')}/nullfuse.zip"
    with zipfile.ZipFile(to, "w") as out:
        for file in sorted(home.rglob("*.py")):
            out.write(file, f"nullfuse/{file.relative_to(home)}")
    context.addPyFile(to)
