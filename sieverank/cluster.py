"""Makes this package importable in the Python workers of any cluster."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import threading
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()
_one_at_a_time = threading.Lock()


def ship(spark: SparkSession) -> None:
    """Send the package's sources to the workers, once per application.

    Workers fetch them from the driver, which keeps its copy until it ends.
    """
    context = spark.sparkContext
    with _one_at_a_time:
        if context.applicationId in _shipped:
            return
        root = Path(__file__).resolve().parent
        folder = tempfile.mkdtemp(prefix="sieverank-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        target = Path(folder) / "sieverank_sources.zip"
        with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as archive:
            for path in sorted(root.rglob("*.py")):
                archive.write(path, path.relative_to(root.parent))
        context.addPyFile(str(target))
        _shipped.add(context.applicationId)
