"""Sends this package to the executors of a session that was started without it."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SENT: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Add the package to the executors' path, once for each application."""
    app = spark.sparkContext.applicationId
    if app not in _SENT:
        home = Path(__file__).resolve().parent
        target = Path(tempfile.mkdtemp(prefix="package-")) / "weighted_sketch_package.zip"
        with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as out:
            for path in sorted(home.rglob("*.py")):
                out.write(path, path.relative_to(home.parent))
        spark.sparkContext.addPyFile(str(target))
        _SENT.add(app)
    return spark
