"""Make this package importable in Python workers of any cluster."""

from __future__ import annotations

import tempfile
import threading
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()
_one = threading.Lock()


def ship(spark: SparkSession) -> None:
    """Send the package's sources to the executors, once per application."""
    with _one:  # runs may go side by side
        _ship(spark.sparkContext)


def _ship(context) -> None:
    if context.applicationId in _shipped:
        return
    root = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="graphlattice-src-")) / "graphlattice_src.zip"
    with zipfile.ZipFile(target, "w") as archive:
        for path in sorted(root.rglob("*.py")):
            archive.write(path, path.relative_to(root.parent))
    context.addPyFile(str(target))
    _shipped.add(context.applicationId)
