"""Getting this package's code to the Python workers."""

from __future__ import annotations

import os
import sysconfig
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

PACKAGE = Path(__file__).resolve().parents[1]
_shipped: set[str] = set()
_folder: tempfile.TemporaryDirectory | None = None


def workers_find_it() -> bool:
    """Whether workers import the package from where the driver does: an installed one, or one on PYTHONPATH, which they inherit."""
    known = [*os.environ.get("PYTHONPATH", "").split(os.pathsep), sysconfig.get_paths()["purelib"]]
    return any(p and Path(p).resolve() == PACKAGE.parent for p in known)


def ship(spark: SparkSession) -> None:
    """Sends the package to the workers through Spark, once an application, if they would not find it."""
    global _folder
    context = spark.sparkContext
    if workers_find_it() or context.applicationId in _shipped:
        return
    # the driver serves the archive from here as long as it lives
    _folder = _folder or tempfile.TemporaryDirectory()
    archive = os.path.join(_folder.name, f"{PACKAGE.name}.zip")
    if not os.path.exists(archive):
        with zipfile.ZipFile(archive, "w") as z:
            for path in sorted(PACKAGE.rglob("*.py")):
                z.write(path, path.relative_to(PACKAGE.parent))
    context.addPyFile(archive)
    _shipped.add(context.applicationId)
