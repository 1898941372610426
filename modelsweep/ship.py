"""Makes the package importable in the Python workers of a session that is already running."""

from __future__ import annotations

import io
import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_done: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Send the package to the executors, once for each application."""
    app = spark.sparkContext.applicationId
    if app not in _done:
        top = Path(__file__).resolve().parent
        made = io.BytesIO()
        with zipfile.ZipFile(made, "w") as z:
            for f in sorted(top.rglob("*.py")):
                z.write(f, f"{top.name}/{f.relative_to(top)}")
        path = os.path.join(tempfile.mkdtemp(), f"{top.name}.zip")
        Path(path).write_bytes(made.getvalue())
        spark.sparkContext.addPyFile(path)
        _done.add(app)
    return spark
