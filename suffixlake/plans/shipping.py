"""The package as a zip file for executors that have no copy of it."""

from __future__ import annotations

import os
import tempfile
import threading
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_sent: set[str] = set()
_lock = threading.Lock()


def ship(spark: SparkSession) -> None:
    """Adds the package to the executors' path, once per application."""
    with _lock:
        app = spark.sparkContext.applicationId
        if app in _sent:
            return
        root = Path(__file__).resolve().parent.parent
        target = os.path.join(tempfile.mkdtemp(), f"{root.name}.zip")
        with zipfile.ZipFile(target, "w") as z:
            for p in sorted(root.rglob("*.py")):
                z.write(p, p.relative_to(root.parent))
        spark.sparkContext.addPyFile(target)
        _sent.add(app)
